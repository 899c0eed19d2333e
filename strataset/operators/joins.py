"""Joins that Spark has no single operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def salted(left: DataFrame, right: DataFrame, on: str, salt: int) -> DataFrame:
    """Equi-join in which each key of left is dealt to `salt` tasks; right, the smaller side, is repeated that often.

    The salt is a hash of the row, so a task that runs again deals its rows as before.
    """
    l2 = left.withColumn("_salt", F.pmod(F.xxhash64(*[c for c, t in left.dtypes if not t.startswith("map")]), F.lit(salt)).cast("int"))
    r2 = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    return l2.join(r2, [on, "_salt"]).drop("_salt")


def interval(left: DataFrame, right: DataFrame, by: str, lo: str, ro: str, width: float) -> DataFrame:
    """Pairs of one key whose orders differ by at most width: an equi-join on buckets of that width, neighbours included."""
    l2 = left.withColumn("_b", F.explode(F.array(*[F.floor(F.col(lo) / width) + d for d in (-1, 0, 1)])))
    r2 = right.withColumn("_b", F.floor(F.col(ro) / width))
    return l2.join(r2, [by, "_b"]).where(F.abs(F.col(lo) - F.col(ro)) <= width).drop("_b")


def asof(left: DataFrame, right: DataFrame, by: str, order: str, value: str) -> DataFrame:
    """Latest value of right at or before each row of left, by union and a running last."""
    both = left.withColumn(value, F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1)).unionByName(right.select(by, order, value).withColumn("_side", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(order, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").drop("_side")
