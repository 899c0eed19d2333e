"""Exact top-k search by exhaustive term-at-a-time accumulation.

Vectors become sparse integer rows. A candidate batch keeps one posting list per
dimension, of the rows whose weight is not zero; each query row scatters its weighted
postings into a dense score array, k of which survive a partition selection. A task keeps
a running best k of each query over all its batches, and tasks are merged per query.

Queries go in blocks of a fixed number of rows; a block's hits are staged and its queries
freed before the next, so neither the driver nor a plan holds more than one block,
however many there are. Each block scans all rows: the work is queries times rows.

Defined cases: vectors that are null or hold null, NaN or infinite components
take no part; missing trailing dimensions count as zero; rows sharing a query's
id are its own; ties go to the smaller id; a repeated row is returned once for each
copy; empty input gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strataset import runtime

HITS = "query_id long, vec_id long, score long"


def quantised(df: DataFrame, scale: int = 1024) -> DataFrame:
    x = F.transform("embedding", lambda v: v.cast("double"))
    fine = F.col("embedding").isNotNull() & F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) != float("inf")))
    return df.where(F.col("vec_id").isNotNull() & F.coalesce(fine, F.lit(False))).select(F.col("vec_id").cast("long"), F.transform(x, lambda v: F.floor(v * scale)).alias("v"))


def matrix(column: pa.Array, dims: int = 0) -> np.ndarray:
    """Rows of a list column as a dense matrix, short rows padded with zeros."""
    offsets = column.offsets.to_numpy() if len(column) else np.zeros(1, np.int64)
    flat, sizes = column.values.to_numpy(zero_copy_only=False), np.diff(offsets)
    out = np.zeros((len(column), max(dims, int(sizes.max(initial=0)))), np.int64)
    row = np.repeat(np.arange(len(column)), sizes)
    out[row, np.arange(len(row)) - np.repeat(offsets[:-1] - offsets[:1], sizes)] = flat[offsets[0] : offsets[-1]]
    return out


def postings(rows: np.ndarray) -> list[tuple[np.ndarray | None, np.ndarray]]:
    """Per dimension the rows with a weight (None: all) and their weights."""
    out = []
    for column in np.ascontiguousarray(rows.T):
        at = np.flatnonzero(column)
        out.append((None, column) if len(at) == len(column) else (at, column[at]))
    return out


def accumulate(row: np.ndarray, lists, n: int) -> np.ndarray:
    scores = np.zeros(n, np.int64)
    for t in np.flatnonzero(row[: len(lists)]):
        at, w = lists[t]
        if at is None:
            scores += row[t] * w
        else:
            scores[at] += row[t] * w
    return scores


def best_of(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k highest scores, ties to the smaller id."""
    at = np.arange(len(ids))
    if len(at) > k:
        floor = np.partition(scores, len(at) - k)[len(at) - k]
        at = at[scores >= floor]
    return at[np.lexsort((ids[at], -scores[at]))[:k]]


def scan(query_ids: np.ndarray, query_rows: np.ndarray, k: int):
    """A mapInArrow function: the task's k best rows for each query."""

    def run(batches):
        best = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(query_ids)
        for b in batches:
            ids, rows = b.column(0).to_numpy(), matrix(b.column(1))
            for at in range(0, len(ids), 8192):
                part = ids[at : at + 8192]
                lists = postings(rows[at : at + 8192])
                for i, (q, row) in enumerate(zip(query_ids, query_rows, strict=True)):
                    scores = accumulate(row, lists, len(part))
                    mine = np.flatnonzero(part != q)
                    if len(best[i][0]) >= k:  # only what beats or ties the k-th so far
                        mine = mine[scores[mine] >= best[i][1][-1]]
                    if len(mine):
                        mine = mine[best_of(part[mine], scores[mine], k)]
                        v, s = np.concatenate((best[i][0], part[mine])), np.concatenate((best[i][1], scores[mine]))
                        top = best_of(v, s, k)
                        best[i] = v[top], s[top]
        sizes = [len(v) for v, _ in best]
        if sum(sizes):
            cols = (np.repeat(query_ids, sizes), np.concatenate([v for v, _ in best]), np.concatenate([s for _, s in best]))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["query_id", "vec_id", "score"])

    return run


def top_k(df: DataFrame, is_query: Column, k: int = 10, scale: int = 1024, block: int = 4096) -> DataFrame:
    """For each row of df that is_query selects: its k highest inner products among all other rows."""
    spark = df.sparkSession
    rows = quantised(df, scale)
    queries, path = runtime.stage(quantised(df.where(is_query), scale).distinct(), "queries")
    n_blocks = max(1, -(-queries.count() // block))
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    found = None
    for at in range(n_blocks):
        part = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)) == at).toArrow()  # about `block` rows
        ids = part.column(0).to_numpy()
        q = matrix(part.column(1).combine_chunks() if part.num_rows else pa.array([], pa.list_(pa.int64())))
        shared = spark.sparkContext.broadcast((ids, q))

        def run(batches, shared=shared):
            yield from scan(*shared.value, k)(batches)

        ranked = rows.mapInArrow(run, HITS).withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
        hits, _ = runtime.stage(ranked.select("query_id", "rank", "vec_id", "score"), "hits")
        shared.destroy()
        found = hits if found is None else found.unionByName(hits)
    runtime.drop(spark, path)
    return found
