"""Incremental and streaming maintenance of a synopsis: append-only data can only lower the cuts."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import kernels
from strataset.methods import synopses
from strataset.model import SynopsisSpec


def append(previous: DataFrame | None, new: DataFrame, spec: SynopsisSpec) -> DataFrame:
    """The synopsis of previous data and new rows; groups that were full filter the new rows by their last cut."""
    rows = spec.weigh(new)
    if previous is None:
        return synopses.rank_final(rows, spec)
    cuts = previous.groupBy("gkey").agg(F.max("w").alias("thr"), F.count(F.lit(1)).alias("n")).where(F.col("n") >= spec.k).select("gkey", "thr")
    fresh = synopses.threshold_filter(rows, cuts)
    return synopses.rank_final(previous.drop("rank").unionByName(fresh), spec)


def replay(spark: SparkSession, path: str, schema, spec: SynopsisSpec, per_batch: int = 1) -> DataFrame:
    """Read the files of path as a stream and keep the synopsis; returns it after the last batch."""
    state: dict[str, tuple[DataFrame, str]] = {}

    def batch(df: DataFrame, _epoch: int) -> None:
        before = state.get("now")
        after = runtime.stage(append(before[0] if before else None, df, spec), "synopsis")
        state["now"] = after
        if before:
            runtime.drop(df.sparkSession, before[1])

    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).parquet(path)
    query = stream.writeStream.foreachBatch(batch).option("checkpointLocation", runtime.new_path(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    return state["now"][0]


def final_state(spark: SparkSession, result: DataFrame, mode: str = "complete") -> DataFrame:
    """Run a streaming query to the end of its source. A complete result replaces the one before, which is deleted;
    appended rows go to a folder of their batch, so a batch that runs again writes the same folder."""
    folder, last = runtime.new_path(spark, "results"), {}

    def batch(df: DataFrame, epoch: int) -> None:
        path = f"{folder}/batch={epoch}"
        df.write.mode("overwrite").parquet(path)
        if mode == "complete" and last:
            runtime.drop(df.sparkSession, last["path"])
        last["path"] = path

    query = result.writeStream.outputMode(mode).foreachBatch(batch).option("checkpointLocation", runtime.new_path(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    schema = result.schema
    return spark.read.schema(schema).parquet(f"{folder}/batch=*") if last else spark.createDataFrame([], schema)


def merge_cogroup(previous: DataFrame, new: DataFrame, spec: SynopsisSpec) -> DataFrame:
    """The old synopsis and new rows of a group meet in one call; new rows are cut by task first, so a call holds few."""
    rows = spec.weigh(new)
    rows = rows.mapInArrow(kernels.local_cut(spec.k), rows.schema)
    old = previous.select(*rows.columns)
    order = ["w", *spec.rid]

    def merge(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        both = pd.concat([x for x in (a, b) if len(x)]).sort_values(order).head(spec.k)
        return both.assign(rank=range(1, len(both) + 1))

    return old.groupBy("gkey").cogroup(rows.groupBy("gkey")).applyInPandas(merge, old.withColumn("rank", F.lit(0)).schema)


def keyed_state(stream: DataFrame, group: str, weight: str, rid: str, k: int) -> DataFrame:
    """At most k (weight, rid) pairs of each group as state; each batch gives the whole set of the groups it touched, with a version."""

    def update(key, pdfs, state):
        version, ws, ids = state.get if state.exists else (0, [], [])
        for pdf in pdfs:
            pdf = pdf.dropna(subset=[weight])
            both = pd.DataFrame({"w": [*ws, *pdf[weight]], "id": [*ids, *pdf[rid]]}).sort_values(["w", "id"]).head(k)
            ws, ids = [float(w) for w in both["w"]], [int(i) for i in both["id"]]
        state.update((version + 1, ws, ids))
        yield pd.DataFrame({"gkey": key[0], "version": version + 1, "w": ws, "id": ids, "rank": range(1, len(ws) + 1)})

    return stream.groupBy(group).applyInPandasWithState(update, "gkey string, version long, w double, id long, rank int", "version long, ws array<double>, ids array<long>", "append", "NoTimeout")


def window_bottom_k(stream: DataFrame, ts: str, width: str, delay: str, group: str, weight: str, rid: str, k: int) -> DataFrame:
    """The k lowest of each window and group, once, when the watermark passes the window's end; state is at most k pairs."""
    rows = zoned(stream, ts).where(F.col(weight).isNotNull() & ~F.isnan(weight)).withWatermark(ts, delay)
    span = F.window(ts, width)
    keyed = rows.select(ts, F.unix_millis(span.start).alias("_from"), F.unix_millis(span.end).alias("_to"), F.col(group).alias("_g"), F.col(weight).cast("double").alias("_w"), F.col(rid).cast("long").alias("_id"))

    def update(key, pdfs, state):
        ws, ids = state.get if state.exists else ([], [])
        if not state.hasTimedOut:
            for pdf in pdfs:
                both = pd.DataFrame({"w": [*ws, *pdf["_w"]], "id": [*ids, *pdf["_id"]]}).sort_values(["w", "id"]).head(k)
                ws, ids = [float(w) for w in both["w"]], [int(i) for i in both["id"]]
            if key[1] > state.getCurrentWatermarkMs():
                state.update((ws, ids))
                state.setTimeoutTimestamp(int(key[1]))
                return
        if state.exists:
            state.remove()
        yield pd.DataFrame({"start_ms": key[0], "gkey": key[2], "w": ws, "id": ids, "rank": range(1, len(ws) + 1)})

    return keyed.groupBy("_from", "_to", "_g").applyInPandasWithState(update, "start_ms long, gkey string, w double, id long, rank int", "ws array<double>, ids array<long>", "append", "EventTimeTimeout")


def latest(updates: DataFrame) -> DataFrame:
    newest = updates.groupBy("gkey").agg(F.max("version").alias("version"))
    return updates.join(newest, ["gkey", "version"], "left_semi")


def zoned(df: DataFrame, ts: str) -> DataFrame:
    """Watermarks need a time with a zone: the session's."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def interval_join(left: DataFrame, right: DataFrame, by: str, lts: str, rts: str, width: str, delay: str) -> DataFrame:
    """Inner join of two streams whose times differ by at most width; the watermarks bound the rows kept on both sides."""
    l2 = zoned(left, lts).withWatermark(lts, delay)
    r2 = zoned(right, rts).withColumnRenamed(by, "_by").withWatermark(rts, delay)
    near = f"{rts} BETWEEN {lts} - INTERVAL {width} AND {lts} + INTERVAL {width}"
    return l2.join(r2, (F.col(by) == F.col("_by")) & F.expr(near)).drop("_by")


def late_dropped(spark: SparkSession, stream: DataFrame, ts: str, width: str, delay: str) -> DataFrame:
    """Windowed counts under a watermark, and how many (pre-aggregated) rows came too late for it: (kept, dropped)."""
    counts = zoned(stream, ts).withWatermark(ts, delay).groupBy(F.window(ts, width)).agg(F.count(F.lit(1)).alias("n"))
    kept: list[int] = []

    def batch(df: DataFrame, _epoch: int) -> None:
        kept.append(df.agg(F.sum("n")).first()[0] or 0)

    query = counts.writeStream.outputMode("append").foreachBatch(batch).option("checkpointLocation", runtime.new_path(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    dropped = sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in p["stateOperators"])
    return spark.createDataFrame([(sum(kept), dropped)], "kept long, dropped long")
