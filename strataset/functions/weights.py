"""Weights: columns, deterministic hashes, split-bound random streams, distances."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UNIT = float(1 << 48)


def hash48(*parts) -> Column:
    """A 48-bit integer from md5 of the parts as text; the same in any engine and layout."""
    cols = [p if isinstance(p, Column) else F.col(p) for p in parts]
    text = F.concat_ws("|", *[c.cast("string") for c in cols])
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long")


def hashed(rid: list[str], seed) -> Column:
    """Uniform on the unit interval, independent of scan order: a replayed task sees the same weights."""
    return hash48(*rid, F.lit(str(seed))) / F.lit(UNIT)


def uniformity(df: DataFrame, rid: list[str], seed, by: str, bins: int) -> DataFrame:
    """Rows of each part and bin of the weights: parts of a good weight have like counts in all bins, whatever the other parts hold."""
    return df.groupBy(by, F.floor(hashed(rid, seed) * bins).alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def chi_square(counts) -> float:
    """Of counts that should be equal."""
    counts = np.asarray(counts, float)
    mean = counts.mean()
    return float(((counts - mean) ** 2 / mean).sum())


def hash48_sql(rid: list[str], salt) -> str:
    return f"cast('0x' || substr(md5(concat_ws('|', {', '.join(rid)}, '{salt}')), 1, 12) AS BIGINT)"


def l2(vector: str, query: list[float]) -> Column:
    pairs = F.zip_with(F.col(vector), F.array(*[F.lit(float(x)) for x in query]), lambda a, b: (a.cast("double") - b) * (a.cast("double") - b))
    return F.sqrt(F.aggregate(pairs, F.lit(0.0), lambda s, x: s + x))


def substream(seed: int, split: int, n: int) -> np.ndarray:
    """n numbers of the stream that belongs to a split; streams of different splits are disjoint."""
    return np.random.Generator(np.random.Philox(key=seed, counter=[0, 0, 0, split])).random(n)


def with_substream(df: DataFrame, split: str, seed: int) -> DataFrame:
    """Add w from the substream of each row's split, in row order; each split must lie in one partition."""
    at = df.columns.index(split)
    schema = df.withColumn("w", F.lit(0.0)).schema

    def run(batches):
        streams: dict[int, np.random.Generator] = {}
        for b in batches:
            splits, w = b.column(at).to_numpy(), np.zeros(b.num_rows)
            for s in np.unique(splits):
                g = streams.setdefault(int(s), np.random.Generator(np.random.Philox(key=seed, counter=[0, 0, 0, int(s)])))
                w[splits == s] = g.random(int((splits == s).sum()))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(w)], names=[*b.schema.names, "w"])

    return df.mapInArrow(run, schema)
