"""What a run cost: rows and bytes shuffled, spills, time of tasks and waits, read from Spark's own status store."""

from __future__ import annotations

import time
import uuid
from contextlib import contextmanager

import numpy as np
from pyspark import AccumulatorParam
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strataset.functions import weights
from strataset.methods import online, synopses
from strataset.model import SynopsisSpec


class Counts(AccumulatorParam):
    """Named counters that tasks add to; 'peak' keeps the largest. A task that runs again adds again, so they are no data."""

    def zero(self, value):
        return {}

    def addInPlace(self, a, b):  # noqa: N802 - Spark's name
        for name, n in b.items():
            a[name] = max(a.get(name, 0), n) if name.startswith("peak") else a.get(name, 0) + n
        return a


def counters(spark: SparkSession):
    """An accumulator whose add() takes a dict of counts, to be given as `note` to a scan."""
    return spark.sparkContext.accumulator({}, Counts())


def shortfall(got: DataFrame, sizes: DataFrame, k: int) -> DataFrame:
    """(gkey, missing) of the groups that hold fewer than min(k, n) records. got (gkey, got), sizes (gkey, n)."""
    j = sizes.join(got, "gkey", "left").withColumn("missing", F.least("n", F.lit(k)) - F.coalesce("got", F.lit(0)))
    return j.where("missing > 0").select("gkey", "missing")


def missed_groups(sample: DataFrame, sizes: DataFrame, k: int) -> DataFrame:
    """(missed, thin): groups without a record, and groups with some but fewer than min(k, n)."""
    got = sample.groupBy("gkey").agg(F.count(F.lit(1)).alias("got"))
    j = sizes.join(got, "gkey", "left")
    return j.agg(F.count_if(F.col("got").isNull()).alias("missed"), F.count_if(F.col("got") < F.least("n", F.lit(k))).alias("thin"))


def false_positives(shipped: DataFrame, sizes: DataFrame, k: int) -> DataFrame:
    """(shipped, ideal, extra) rows over all groups; extra / ideal is the overhead."""
    got = shipped.groupBy("gkey").agg(F.count(F.lit(1)).alias("got"))
    ideal = F.least("n", F.lit(k))
    return sizes.join(got, "gkey", "left").agg(F.sum("got").alias("shipped"), F.sum(ideal).alias("ideal"), F.sum(F.coalesce("got", F.lit(0)) - ideal).alias("extra"))


def overhead(shipped: int, ideal: int) -> float:
    return (shipped - ideal) / ideal if ideal else 0.0


def tightness(job: synopses.Coordinator, table: DataFrame) -> DataFrame:
    """(step, gkey, thr, known, width, ratio): each wave's cut over the exact k-th weight of all data."""
    kth = synopses.localk(table, job.spec).groupBy("gkey").agg(F.max("w").alias("kth"), F.count(F.lit(1)).alias("n")).where(F.col("n") >= job.spec.k)
    return job.history().join(kth.drop("n"), "gkey").withColumn("ratio", F.col("thr") / F.col("kth")).drop("kth")


def coverage(df: DataFrame, by: str, rid: list[str], k: int, value: str, seeds) -> DataFrame:
    """(seed, groups, covered): groups whose interval of a sample of k holds the mean of all their rows."""
    spec = SynopsisSpec([by], None, rid, k, "sample", 0)
    rows = spec.weigh(df)
    true = rows.groupBy("gkey").agg(F.avg(value).alias("true"), F.count(F.lit(1)).alias("n"))
    out = None
    for seed in seeds:
        est = online.estimate(synopses.localk(df, SynopsisSpec([by], None, rid, k, "sample", seed)), true.select("gkey", "n"), value)
        hit = est.join(true.select("gkey", "true"), "gkey").agg(F.lit(int(seed)).alias("seed"), F.count(F.lit(1)).alias("groups"), F.count_if(F.abs(F.col("mean") - F.col("true")) <= F.col("half_width")).alias("covered"))
        out = hit if out is None else out.unionByName(hit)
    return out


def inclusion(df: DataFrame, spec_of, method, rid: str, seeds) -> tuple[float, int]:
    """(chi-square of how often each row is drawn, rows) over many seeds."""
    drawn: dict = {}
    for r in df.select(rid).collect():  # a small table, as a device of measure
        drawn[r[0]] = 0
    for seed in seeds:
        for r in method(df, spec_of(seed)).select(rid).collect():
            drawn[r[0]] += 1
    return weights.chi_square(list(drawn.values())), len(drawn)


def task_times(spark: SparkSession, stage: int) -> dict:
    """Median and longest task of a stage in seconds, and their ratio: what a barrier at its end waits for."""
    tasks = spark.sparkContext._jsc.sc().statusStore().taskList(stage, 0, 10_000)
    ms = np.array([tasks.apply(i).duration().get() for i in range(tasks.size()) if tasks.apply(i).duration().isDefined()], float)
    if not len(ms):
        return {"tasks": 0, "median": 0.0, "longest": 0.0, "wait": 0.0}
    return {"tasks": len(ms), "median": float(np.median(ms)) / 1e3, "longest": float(ms.max()) / 1e3, "wait": float((ms.max() - ms).sum()) / 1e3}


@contextmanager
def measured(spark: SparkSession):
    """with measured(spark) as m: ...; afterwards m holds the sums over all stages of the jobs started inside."""
    sc, tag, out = spark.sparkContext, "measured-" + uuid.uuid4().hex, {}
    sc.addJobTag(tag)
    began = time.time()
    try:
        yield out
    finally:
        sc.removeJobTag(tag)
        out["seconds"] = round(time.time() - began, 3)
        tracker, store = sc._jsc.sc().statusTracker(), sc._jsc.sc().statusStore()
        stages = {i for job in tracker.getJobIdsForTag(tag) if (info := sc.statusTracker().getJobInfo(job)) for i in info.stageIds}
        names = ("shuffleWriteRecords", "shuffleWriteBytes", "memoryBytesSpilled", "diskBytesSpilled", "executorRunTime", "shuffleFetchWaitTime", "inputRecords", "inputBytes")
        out.update(dict.fromkeys(names, 0), stages=0, tasks=0, barrier_wait=0.0)
        for stage in stages:
            try:
                data = store.lastStageAttempt(stage)
            except Exception:  # noqa: BLE001, S112 - a stage that was skipped has no attempt
                continue
            out["stages"] += 1
            out["tasks"] += data.numCompleteTasks()
            out["barrier_wait"] += task_times(spark, stage)["wait"]
            for n in names:
                out[n] += getattr(data, n)()
