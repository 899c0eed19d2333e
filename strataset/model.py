"""Specification of a groupwise synopsis query."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strataset.functions import weights


@dataclass(frozen=True)
class SynopsisSpec:
    """k records per group: lowest ('bottom') or highest ('top') weight, or a uniform sample ('sample').

    A null weight cannot rank and is left out; a null group is a group of its own.
    rid must be unique; it breaks ties and seeds the sample. With overlap the one
    group_by column is an array of keys, and a record belongs to the group of each of its
    distinct elements (of none, where the array is null or empty).
    """

    group_by: list = field(default_factory=list)
    weight: object = None
    rid: list = field(default_factory=list)
    k: int = 10
    order: str = "bottom"
    seed: object = 7
    where: object = None
    overlap: bool = False

    def validate(self, columns) -> SynopsisSpec:
        if self.k < 1 or self.order not in ("bottom", "top", "sample"):
            raise ValueError("k must be positive and order one of bottom, top, sample")
        names = [c for c in [*self.group_by, *self.rid, self.weight] if isinstance(c, str)]
        if unknown := set(names) - set(columns):
            raise ValueError(f"unknown columns {sorted(unknown)}")
        return self

    def with_k(self, k: int) -> SynopsisSpec:
        return replace(self, k=k)

    def weigh(self, df: DataFrame) -> DataFrame:
        """df with gkey (text of the group) and w."""
        self.validate(df.columns)
        df = df if self.where is None else df.where(self.where)
        if self.overlap:
            (key,) = self.group_by
            df = df.withColumn("_soft", F.explode(F.array_distinct(F.col(key) if isinstance(key, str) else key)))
        keys = [F.col("_soft")] if self.overlap else [F.col(c) if isinstance(c, str) else c for c in self.group_by]
        gkey = F.concat_ws("\x1f", *[F.coalesce(k.cast("string"), F.lit("\x00")) for k in keys]) if keys else F.lit("")
        if self.order == "sample":
            w = weights.hashed(self.rid, self.seed)
        else:
            w = F.col(self.weight) if not isinstance(self.weight, Column) else self.weight
            w = -w.cast("double") if self.order == "top" else w.cast("double")
        return df.withColumns({"gkey": gkey, "w": w}).drop("_soft").where(F.col("w").isNotNull() & ~F.isnan("w"))
