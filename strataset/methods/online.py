"""Stratified estimates from samples, strata sizes, and online aggregation over waves."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strataset.methods import synopses
from strataset.model import SynopsisSpec


def estimate(sample: DataFrame, counts: DataFrame, value: str, z: float = 1.96) -> DataFrame:
    """Per group: mean, half-width of its confidence interval with the finite-population factor, estimated total."""
    got = sample.groupBy("gkey").agg(F.avg(value).alias("mean"), F.coalesce(F.stddev_samp(value), F.lit(0.0)).alias("sd"), F.count(F.lit(1)).alias("got"))
    j = got.join(counts, "gkey")
    half = z * F.col("sd") / F.sqrt("got") * F.sqrt(F.greatest(F.lit(0.0), 1 - F.col("got") / F.col("n")))
    return j.select("gkey", "mean", half.alias("half_width"), (F.col("mean") * F.col("n")).alias("total"), "got", "n")


def accuracy(sample: DataFrame, counts: DataFrame, value: str) -> DataFrame:
    """Per group: records sampled and the standard error of the mean they give; equal k gives groups of any size like errors."""
    return estimate(sample, counts, value, 1.0).select("gkey", "got", "n", F.col("half_width").alias("se"))


def per_group_model(sample: DataFrame, features: list[str], label: str) -> DataFrame:
    """(gkey, coefficients, intercept, n): a least-squares line of each group's sample; groups whose features do not vary have none.

    A call holds the at most k records of one group of a synopsis.
    """
    width = len(features)

    def fit(pdf: pd.DataFrame) -> pd.DataFrame:
        x, y = pdf[features].to_numpy(float), pdf[label].to_numpy(float)
        xc = x - x.mean(axis=0)
        if len(x) <= width or np.linalg.matrix_rank(xc) < width:
            return pd.DataFrame({"gkey": [], "coefficients": [], "intercept": [], "n": []})
        beta = np.linalg.lstsq(xc, y - y.mean(), rcond=None)[0]
        return pd.DataFrame({"gkey": [pdf["gkey"].iloc[0]], "coefficients": [beta.tolist()], "intercept": [float(y.mean() - x.mean(axis=0) @ beta)], "n": [len(x)]})

    return sample.select("gkey", *features, label).dropna().groupBy("gkey").applyInPandas(fit, "gkey string, coefficients array<double>, intercept double, n long")


def allocate(counts: DataFrame, budget: int, rule: str = "proportional", spread: str | None = None) -> DataFrame:
    """(gkey, k): equal, proportional, or variance-based (n times the spread column) shares of a budget, at least 1, at most n."""
    size = {"equal": F.lit(1.0), "proportional": F.col("n").cast("double"), "neyman": F.col("n") * F.col(spread or "n")}[rule]
    c = counts.withColumn("size", size)
    total = c.agg(F.sum("size").alias("all"))
    return c.join(F.broadcast(total)).select("gkey", F.greatest(F.lit(1), F.least("n", F.floor(budget * F.col("size") / F.col("all")))).cast("long").alias("k"))  # one row


def sketch_sizes(df: DataFrame, spec: SynopsisSpec, groups: DataFrame, width: int = 1 << 14, depth: int = 4) -> DataFrame:
    """(gkey, n) of the groups asked for, from a count-min table of at most width * depth cells: never below the true size, however many groups there are."""
    cell = lambda i: F.pmod(F.xxhash64("gkey", F.lit(i)), F.lit(width))
    cells = lambda df: df.select("gkey", F.explode(F.array(*[F.struct(F.lit(i).alias("i"), cell(i).alias("at")) for i in range(depth)])).alias("c")).select("gkey", "c.*")
    table = cells(spec.weigh(df).select("gkey")).groupBy("i", "at").agg(F.count(F.lit(1)).alias("n"))
    return cells(groups.select("gkey").distinct()).join(F.broadcast(table), ["i", "at"], "left").groupBy("gkey").agg(F.coalesce(F.min("n"), F.lit(0)).alias("n"))  # width * depth rows at most


def varying_k(df: DataFrame, spec: SynopsisSpec, ks: DataFrame) -> DataFrame:
    """k differs by group; spec.k bounds it, so the per-task limit stays."""
    return synopses.localk(df, spec).join(ks.select("gkey", F.col("k").alias("own_k")), "gkey").where(F.col("rank") <= F.col("own_k")).drop("own_k")


def online(df: DataFrame, spec: SynopsisSpec, split, value: str, rel_err: float, min_k: int = 2) -> tuple[DataFrame, float]:
    """Scan waves of splits in random order until every group's interval is within rel_err of its mean; (estimates, share scanned)."""
    table, splits = synopses.layout(df, split)
    done: list[int] = []
    for wave in synopses.waves_of(splits, 1, 2.0, 7):
        done += wave
        rows = spec.weigh(table.where(F.col("split").isin(done)))
        seen = rows.groupBy("gkey").agg(F.count(F.lit(1)).alias("seen"))
        scale = len(splits) / len(done)
        est = estimate(rows, seen.select("gkey", (F.col("seen") * scale).alias("n")), value)
        worst = est.agg(F.max(F.when(F.col("got") < min_k, F.lit(float("inf"))).otherwise(F.col("half_width") / F.abs("mean"))).alias("e")).first()[0]
        if worst is not None and worst <= rel_err:
            break
    return est, len(done) / len(splits)


def running_minimum(df: DataFrame, by: str, order: str, value: str) -> DataFrame:
    w = Window.partitionBy(by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumn("running_min", F.min(value).over(w))
