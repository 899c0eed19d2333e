"""Registered queries of the carriers, buffers, table functions, keyed streams and monitors."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import beta, buffers, kernels, surface, weights
from strataset.methods import carriers, online, synopses
from strataset.model import SynopsisSpec
from strataset.plans import monitor, queries, simulate
from strataset.plans.queries import COLS, EV, LI, OUT, PRICE, SAMPLE, SPLIT, laid_out, li, register, split_of
from strataset.sources.tables import split_stream, table
from strataset.streaming import maintain

TIES = SynopsisSpec(["event_type"], "value", EV, 25)
TIES_OUT = ["event_id", "event_type", "value", "rank"]


register("coord_live_bottomk", lambda s, d: carriers.coord_live(laid_out(s, d), PRICE, update_batch=28).select(OUT), queries.PRICE_SQL)
register("coord_rounds_bottomk", lambda s, d: carriers.coord_rounds(laid_out(s, d), PRICE, F.expr(SPLIT)).select(OUT), queries.PRICE_SQL)
register("coord_live_sample", lambda s, d: carriers.coord_live(laid_out(s, d), SAMPLE, update_batch=28).select(OUT), queries.SAMPLE_SQL)
register("coord_within_pct", lambda s, d: carriers.coord_within_pct(li(s, d), SynopsisSpec(["l_partkey"], "l_extendedprice", LI), F.expr(SPLIT), 5.0).select(COLS), queries.ORACLES["within5pct_price_by_part"])
register("coord_varying_k", lambda s, d: carriers.coord_varying_k(li(s, d), PRICE.with_k(7), F.expr(SPLIT), li(s, d).select(F.col("l_suppkey").cast("string").alias("gkey"), (1 + F.col("l_suppkey") % 7).alias("k")).distinct()).select(OUT), queries.ORACLES["bottomk_varying_k"])


def buffered(keep_threshold):
    def query(s, d):
        rows = PRICE.weigh(laid_out(s, d))
        return synopses.rank_final(rows.mapInArrow(buffers.buffered_cut(PRICE.k, 2000, 500, keep_threshold), rows.schema), PRICE).select(OUT)

    return query


register("buffers_keep_thresholds", buffered(True), queries.PRICE_SQL)
register("buffers_drop_thresholds", buffered(False), queries.PRICE_SQL)


def cached_counts(s, d):
    rows = PRICE.weigh(li(s, d)).select("gkey")
    return rows.mapInArrow(buffers.cached_counts(50), "gkey string, n long").groupBy(F.col("gkey").cast("long").alias("l_suppkey")).agg(F.sum("n").alias("n"))


register("combiner_cache_counts", cached_counts, "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1")


def empirical(s, d):
    events = table(s, d, "events")
    return synopses.ostat(events, TIES, 0.05, repair=True, inverse=synopses.empirical(events, TIES)).select(TIES_OUT)


register("ostat_empirical_repaired", empirical, queries.ORACLES["bottomk_ties_events"])
register("udtf_bottomk", lambda s, d: (surface.register(s), s.sql("SELECT o_orderkey, o_custkey, rank FROM groupwise_bottomk(TABLE({o}) PARTITION BY o_custkey ORDER BY (o_totalprice, o_orderkey), 10)", o=table(s, d, "orders")))[1], queries.ORACLES["bottomk_small_groups"])
register("sql_surface_bottomk", lambda s, d: surface.synopsis_sql(s, f"LOWEST 10 OF l_extendedprice FROM lineitem BY l_suppkey KEY {', '.join(LI)} USING late", lineitem=li(s, d)).select(OUT), queries.PRICE_SQL)
register("sql_surface_flagged", lambda s, d: surface.synopsis_sql(s, f"HIGHEST 5 OF l_extendedprice FROM lineitem WHERE l_returnflag = 'R' BY l_suppkey KEY {', '.join(LI)}", lineitem=li(s, d)).select(OUT), queries.ORACLES["topk_flagged_only"])


def cogrouped(s, d):
    df, out = li(s, d), synopses.localk(li(s, d).where(F.year("l_shipdate") <= 1995), PRICE)
    for lo, hi in ((1996, 1997), (1998, 9999)):
        out, _ = runtime.stage(maintain.merge_cogroup(out, df.where(F.year("l_shipdate").between(lo, hi)), PRICE), "merged")
    return out.select(OUT)


register("cogroup_merge", cogrouped, queries.PRICE_SQL)


# functions of the Arrow and pandas kind
def grouped_kernel(s, d):
    def lowest(pdf: pd.DataFrame) -> pd.DataFrame:
        heap = kernels.BottomK(25)
        for w, i in zip(pdf["w"], pdf["event_id"], strict=True):
            heap.offer(w, i)
        return pd.DataFrame([(pdf["gkey"].iloc[0], w) for w, _ in heap.items()], columns=["event_type", "value"])

    rows = TIES.weigh(table(s, d, "events")).select("event_id", "gkey", "w")
    return rows.mapInArrow(kernels.local_cut(25), rows.schema).groupBy("gkey").applyInPandas(lowest, "event_type string, value double")


register("udf_grouped_bottomk", grouped_kernel, "SELECT event_type, value FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY value) AS r FROM events) WHERE r <= 25")


def kth(s, d):
    @F.pandas_udf("double")
    def kth_smallest(w: pd.Series) -> float:
        return float(np.partition(w, 9)[9]) if len(w) >= 10 else None

    return table(s, d, "events").groupBy("user_id").agg(kth_smallest("value").alias("cut"))


register("udaf_kth_smallest", kth, "SELECT user_id, max(CASE WHEN r = 10 THEN value END) AS cut FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY value) AS r FROM events) GROUP BY user_id")


def quantiles(s, d):
    @F.pandas_udf("double")
    def cut(n: pd.Series) -> pd.Series:
        return n.map({v: beta.cutoff(int(v), 10, 0.01) for v in n.unique()})

    return table(s, d, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", cut("n").alias("cut"))


register("udf_beta_quantile", quantiles)
register("fn_array", lambda s, d: table(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.array_max("embedding").cast("double").alias("m"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos")), "SELECT vec_id, len(embedding) AS n, cast(list_max(embedding) AS DOUBLE) AS m, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings")
register("fn_explode", lambda s, d: table(s, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "x")).select("vec_id", F.col("pos").cast("long").alias("pos"), F.col("x").cast("double").alias("x")), "SELECT vec_id, cast(unnest(range(len(embedding))) AS BIGINT) AS pos, cast(unnest(embedding) AS DOUBLE) AS x FROM embeddings")
register("fn_map", lambda s, d: table(s, d, "events").select("event_id", F.element_at(F.from_json("props", "map<string,bigint>"), "k").alias("k")), queries.ORACLES["fn_json"])
register("agg_approx_top_k", lambda s, d: table(s, d, "events").selectExpr("approx_top_k(event_type, 3) AS top").select(F.explode("top").alias("t")).select("t.item", "t.count"))


# streams
def ordered_files(s, d, parts=3):
    """events by time in `parts` files, written one after the other."""
    path, events = runtime.new_path(s, "ordered"), table(s, d, "events")
    cuts = events.agg(F.percentile_approx("event_id", [i / parts for i in range(1, parts)], 10_000)).first()[0]
    edges = [-1, *cuts, 1 << 62]
    for lo, hi in zip(edges, edges[1:], strict=False):
        events.where(F.col("event_id").between(lo + 1, hi)).coalesce(1).write.mode("append").parquet(path)
    return path


def keyed(s, d):
    stream = split_stream(s, queries.event_files(s, d), table(s, d, "events").schema, 2)
    out = maintain.latest(maintain.final_state(s, maintain.keyed_state(stream, "event_type", "value", "event_id", 25), "append"))
    return out.select(F.col("id").alias("event_id"), F.col("gkey").alias("event_type"), F.col("w").alias("value"), "rank")


register("stream_keyed_bottomk", keyed, queries.ORACLES["bottomk_ties_events"])


def stream_pairs(s, d):
    path, schema = ordered_files(s, d), table(s, d, "events").schema
    left = split_stream(s, path, schema).where("event_type = 'error'").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ats"))
    right = split_stream(s, path, schema).where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("bts"))
    return maintain.final_state(s, maintain.interval_join(left, right, "user_id", "ats", "bts", "2 HOURS", "1 day").select("user_id", "a", "b"), "append")


register("stream_interval_join", stream_pairs, "SELECT x.user_id, x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts BETWEEN x.ts - INTERVAL 2 HOUR AND x.ts + INTERVAL 2 HOUR WHERE x.event_type = 'error' AND y.event_type = 'purchase'")


def late(s, d):
    """The later half of events in two files, then the whole earlier half, long after its time (a batch's late rows are judged by the watermark of the batch before it)."""
    path, events = runtime.new_path(s, "late"), table(s, d, "events")
    cut, mid = events.agg(F.percentile_approx("event_id", [0.5, 0.75], 10_000)).first()[0]
    for part in (F.col("event_id").between(cut + 1, mid), F.col("event_id") > mid, F.col("event_id") <= cut):
        events.where(part).coalesce(1).write.mode("append").parquet(path)
    return maintain.late_dropped(s, split_stream(s, path, events.schema), "ts", "1 hour", "1 hour")


register("stream_late_dropped", late)


def by_board(s, d):
    events = table(s, d, "events")
    board = synopses.localk(events, TIES).groupBy("gkey").agg(F.max("w").alias("thr"))
    stream = split_stream(s, queries.event_files(s, d), events.schema, 2)
    return maintain.final_state(s, synopses.threshold_filter(TIES.weigh(stream), runtime.sized_broadcast(board, "board")[0]).select("event_id", "event_type", "value"), "append")


register("stream_threshold_filter", by_board, "SELECT event_id, event_type, value FROM (SELECT *, nth_value(value, 25) OVER (PARTITION BY event_type ORDER BY value ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS thr FROM events) WHERE thr IS NULL OR value <= thr")


# measures
def messages(s, d):
    """Messages of the synchronous baseline and of the asynchronous protocol on the same groups and sites (16 sites, k = 10); push tells every site of a new cut, pull only the site that reports."""
    rows = li(s, d, stratum=queries.strata(400, False), site=split_of(LI, 16))
    spec = SynopsisSpec(["stratum"], None, LI, 10, "sample", 7)
    sync = synopses.syncmsg(rows, spec, F.col("site")).groupBy("gkey").agg(F.max("messages").alias("sync_messages"))

    def replay(pdf: pd.DataFrame) -> pd.DataFrame:
        tasks = [g["w"].tolist() for _, g in pdf.sort_values("ref").groupby("site")]
        push, pull = (simulate.simulate(tasks, 10, batch=simulate_batch, push=p) for p in (True, False))
        return pd.DataFrame({"gkey": [pdf["gkey"].iloc[0]], "push_messages": [push["messages"]], "pull_messages": [pull["messages"]], "push_shipped": [push["shipped"]], "pull_shipped": [pull["shipped"]]})

    simulate_batch = round(simulate.update_batch(500_000, 90_000))
    ours = spec.weigh(rows).select("gkey", "site", "w", F.concat_ws("|", *LI).alias("ref")).groupBy("gkey").applyInPandas(replay, "gkey string, push_messages long, pull_messages long, push_shipped long, pull_shipped long")
    return sync.join(ours, "gkey")


register("w11_sync_vs_async_msgs", messages)


def monitored(s, d):
    """The r = 5 largest users of a running stream at 8 sites, replayed in order of event_id on the driver's simulator: one site and key a record, as a device of measure."""
    records = ((r.site, r.user_id) for r in table(s, d, "events").where("event_type = 'purchase'").select("event_id", F.pmod(weights.hash48("event_id", F.lit("site")), F.lit(8)).cast("int").alias("site"), F.col("user_id").cast("string")).orderBy("event_id").toLocalIterator())
    watch = monitor.replay(records, 8, 5, 4)
    return s.createDataFrame([(int(g),) for g in watch.members], "user_id long")


register("topr_monitor_constraints", monitored)
register("estimate_total_by_flag", lambda s, d: online.estimate(synopses.localk(li(s, d), SynopsisSpec(["l_returnflag"], None, LI, 200, "sample", 7)), synopses.sizes(li(s, d), SynopsisSpec(["l_returnflag"], "l_extendedprice", LI)), "l_extendedprice").select("gkey", F.round("total", 2).alias("total")))
