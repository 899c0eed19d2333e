"""Registered queries of the synopsis engine and the SQL that states their results."""

from __future__ import annotations

from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import kernels, weights
from strataset.methods import online, synopses
from strataset.model import SynopsisSpec
from strataset.operators import joins
from strataset.sources.tables import roundtrip, table
from strataset.streaming import maintain

LI = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate"]
LI4 = LI[:4]
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def register(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def rank_sql(source: str, group: list[str], weight: str, rid: list[str], k: int, cols: list[str], where: str = "rank <= {k}") -> str:
    by = f"PARTITION BY {', '.join(group)} " if group else ""
    return f"SELECT {', '.join(cols)}, cast(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER ({by}ORDER BY {weight}, {', '.join(rid)}) AS rank FROM {source}) WHERE {where.format(k=k)}"


def li(spark, d, **extra):
    df = table(spark, d, "lineitem", [*LI, "l_extendedprice", "l_quantity", "l_discount", "l_returnflag", "l_linestatus"])
    return df.withColumns(extra) if extra else df


def split_of(rid, m):
    return F.pmod(weights.hash48(*rid, F.lit("split")), F.lit(m)).cast("int")


SPLIT = f"cast(pmod(cast(conv(substring(md5(concat_ws('|', {', '.join(LI)}, 'split')), 1, 12), 16, 10) AS BIGINT), 8) AS INT)"
PRICE = SynopsisSpec(["l_suppkey"], "l_extendedprice", LI, 10)
SAMPLE = SynopsisSpec(["l_suppkey"], None, LI, 10, "sample", 7)
COLS = [*LI, "l_extendedprice"]
OUT = [*COLS, "rank"]
PRICE_SQL = rank_sql("lineitem", ["l_suppkey"], "l_extendedprice", LI, 10, COLS)
TOP_SQL = rank_sql("lineitem", ["l_suppkey"], "-l_extendedprice", LI, 10, COLS)
H = weights.hash48_sql(LI, "7")
SAMPLE_SQL = rank_sql(f"(SELECT *, {H} AS h FROM lineitem)", ["l_suppkey"], "h", LI, 10, COLS)
TOP = SynopsisSpec(["l_suppkey"], "l_extendedprice", LI, 10, "top")



def laid_out(s, d, m=8):
    """lineitem in m splits, so that a scan has more than one task."""
    return synopses.layout(li(s, d), split_of(LI, m))[0].drop("split")


# one answer, many methods
register("full_shuffle_bottomk", lambda s, d: synopses.full(li(s, d), PRICE).select(OUT), PRICE_SQL)
register("bottomk_price_by_supp", lambda s, d: synopses.localk(li(s, d), PRICE).select(OUT), PRICE_SQL)
register("localk_kernel_bottomk", lambda s, d: synopses.localk(li(s, d), PRICE, "kernel").select(OUT), PRICE_SQL)
register("localk_tree_bottomk", lambda s, d: synopses.localk(li(s, d), PRICE, "tree").select(OUT), PRICE_SQL)
register("coord_waves_bottomk", lambda s, d: synopses.coord(li(s, d), PRICE, F.expr(SPLIT)).select(OUT), PRICE_SQL)
register("coord_exact_bins", lambda s, d: synopses.coord(li(s, d), PRICE, F.expr(SPLIT), bins=10**6).select(OUT), PRICE_SQL)
register("topk_price_by_supp", lambda s, d: synopses.localk(li(s, d), TOP).select(OUT), TOP_SQL)
register("coord_topk", lambda s, d: synopses.coord(li(s, d), TOP, F.expr(SPLIT)).select(OUT), TOP_SQL)
register("coord_lanes_bottomk", lambda s, d: synopses.coord_lanes(li(s, d), PRICE, F.expr(SPLIT)).select(OUT), PRICE_SQL)
register("late_materialise_bottomk", lambda s, d: synopses.late(li(s, d), PRICE).select(OUT), PRICE_SQL)
register("indexed_bottomk", lambda s, d: synopses.indexed(s, synopses.build_index(li(s, d), PRICE), 10).select(OUT), PRICE_SQL)
register("auto_bottomk", lambda s, d: synopses.auto(li(s, d), PRICE, F.expr(SPLIT)).select(OUT), PRICE_SQL)
register("sample_k_by_supp", lambda s, d: synopses.localk(li(s, d), SAMPLE).select(OUT), SAMPLE_SQL)
register("coord_sample", lambda s, d: synopses.coord(li(s, d), SAMPLE, F.expr(SPLIT)).select(OUT), SAMPLE_SQL)
register("ostat_sample_repaired", lambda s, d: synopses.ostat(li(s, d), SAMPLE, 0.01, repair=True).select(OUT), SAMPLE_SQL)
register("ostat_sample", lambda s, d: synopses.ostat(li(s, d), SAMPLE, 0.01).select(OUT))
register("exact_threshold_filter", lambda s, d: synopses.exact_threshold(li(s, d), PRICE).select(COLS),
         f"SELECT {', '.join(COLS)} FROM (SELECT *, nth_value(l_extendedprice, 10) OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS thr FROM lineitem) WHERE thr IS NULL OR l_extendedprice <= thr")
register("quota_shipped", lambda s, d: synopses.quota(laid_out(s, d), SAMPLE).agg(F.count(F.lit(1)).alias("shipped")), "SELECT cast(sum(n) AS BIGINT) AS shipped FROM (SELECT least(10, count(*)) AS n FROM lineitem GROUP BY l_suppkey)")
register("quota_sizes", lambda s, d: synopses.quota(laid_out(s, d), SAMPLE).groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")), "SELECT l_suppkey, least(10, count(*)) AS n FROM lineitem GROUP BY l_suppkey")
register("syncmsg_bottomk", lambda s, d: synopses.syncmsg(li(s, d), PRICE, F.expr(SPLIT)).select(F.col("gkey").cast("long").alias("l_suppkey"), F.col("w").alias("l_extendedprice")),
         "SELECT l_suppkey, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice) AS r FROM lineitem) WHERE r <= 10")
register("syncmsg_messages", lambda s, d: synopses.syncmsg(li(s, d), PRICE, F.expr(SPLIT)).groupBy("gkey").agg(F.max("messages").alias("messages")))
register("naive_sample_groups", lambda s, d: synopses.naive_sample(li(s, d), SAMPLE, 0.01).groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")),
         f"SELECT l_suppkey, count(*) AS n FROM lineitem WHERE {H} / 281474976710656.0 < 0.01 GROUP BY l_suppkey")
register("within5pct_price_by_part", lambda s, d: synopses.within_pct_of_min(li(s, d), SynopsisSpec(["l_partkey"], "l_extendedprice", LI), 5.0).select(COLS),
         f"SELECT {', '.join(COLS)} FROM (SELECT *, min(l_extendedprice) OVER (PARTITION BY l_partkey) AS m FROM lineitem) WHERE l_extendedprice <= m + abs(m) * 5.0 / 100")
register("localk_shuffle_rows", lambda s, d: li(s, d).groupBy(split_of(LI, 16).alias("split"), "l_suppkey").agg(F.count(F.lit(1)).alias("n")).agg(F.sum(F.least("n", F.lit(10))).alias("bound")),
         f"SELECT cast(sum(least(n, 10)) AS BIGINT) AS bound FROM (SELECT {weights.hash48_sql(LI, 'split')} % 16 AS split, l_suppkey, count(*) AS n FROM lineitem GROUP BY ALL)")


def paused(s, d):
    job = synopses.Coordinator(synopses.split_table(li(s, d), F.expr(SPLIT))[0], PRICE).run([[0, 1], [2, 3]])
    return job.answer().select(OUT)


def resumed(s, d):
    job = synopses.Coordinator(synopses.split_table(li(s, d), F.expr(SPLIT))[0], PRICE).run([[5, 1], [2]])
    return job.run([[x for x in range(8) if x not in job.done]]).answer().select(OUT)


register("paused_prefix_synopsis", paused, rank_sql(f"(SELECT * FROM lineitem WHERE {weights.hash48_sql(LI, 'split')} % 8 < 4)", ["l_suppkey"], "l_extendedprice", LI, 10, COLS))
register("resume_equals_full", resumed, PRICE_SQL)


def appended(s, d):
    df, out = li(s, d), None
    for lo, hi in ((0, 1995), (1996, 1997), (1998, 9999)):
        out, _ = runtime.stage(maintain.append(out, df.where(F.year("l_shipdate").between(lo, hi)), PRICE), "appended")
    return out.select(OUT)


register("incremental_append_bottomk", appended, PRICE_SQL)


def by_year(s, d):
    """lineitem arrives year by year; each step reads the year's rows, filtered by the cuts so far."""
    df, out = li(s, d), None
    years = sorted(r[0] for r in df.select(F.year("l_shipdate")).distinct().collect() if r[0] is not None)  # a row per year
    for y in [None, *years]:
        step = df.where(F.year("l_shipdate") == y) if y else df.where("l_shipdate IS NULL")
        out, _ = runtime.stage(maintain.append(out, step, SAMPLE), "years")
    return out.select(OUT)


register("w21_append_by_year", by_year, SAMPLE_SQL)

# query forms
register("sample_k_by_returnflag", lambda s, d: synopses.localk(li(s, d), SynopsisSpec(["l_returnflag", "l_linestatus"], None, LI, 20, "sample", 7)).select(*COLS, "l_returnflag", "l_linestatus", "rank"),
         rank_sql(f"(SELECT *, {H} AS h FROM lineitem)", ["l_returnflag", "l_linestatus"], "h", LI, 20, [*COLS, "l_returnflag", "l_linestatus"]))
GLOBAL = SynopsisSpec([], "l_extendedprice", LI, 10)
GLOBAL_SQL = f"SELECT {', '.join(COLS)} FROM lineitem ORDER BY l_extendedprice, {', '.join(LI)} LIMIT 10"
register("global_bottomk", lambda s, d: synopses.localk(li(s, d), GLOBAL).select(COLS), GLOBAL_SQL)
register("global_kernel_bottomk", lambda s, d: synopses.localk(laid_out(s, d), GLOBAL, "kernel").select(COLS), GLOBAL_SQL)
register("global_coord_bottomk", lambda s, d: synopses.coord(li(s, d), GLOBAL, F.expr(SPLIT)).select(COLS), GLOBAL_SQL)
register("topk_flagged_only", lambda s, d: synopses.localk(li(s, d), SynopsisSpec(["l_suppkey"], "l_extendedprice", LI, 5, "top", where="l_returnflag = 'R'")).select(OUT),
         rank_sql("(SELECT * FROM lineitem WHERE l_returnflag = 'R')", ["l_suppkey"], "-l_extendedprice", LI, 5, COLS))
KS = "1 + l_suppkey % 7"
register("bottomk_varying_k", lambda s, d: online.varying_k(li(s, d), PRICE.with_k(7), li(s, d).select(F.col("l_suppkey").cast("string").alias("gkey"), (1 + F.col("l_suppkey") % 7).alias("k")).distinct()).select(OUT),
         rank_sql("lineitem", ["l_suppkey"], "l_extendedprice", LI, 7, COLS, f"rank <= {KS}"))
register("multi_group_one_scan", lambda s, d: synopses.multi(li(s, d), {"supp": PRICE.with_k(3), "flag": SynopsisSpec(["l_returnflag"], "l_extendedprice", LI, 3)}).select("qid", *OUT),
         f"SELECT 'supp' AS qid, * FROM ({rank_sql('lineitem', ['l_suppkey'], 'l_extendedprice', LI, 3, COLS)}) UNION ALL SELECT 'flag' AS qid, * FROM ({rank_sql('lineitem', ['l_returnflag'], 'l_extendedprice', LI, 3, COLS)})")
EV = ["event_id"]
register("bottomk_ties_events", lambda s, d: synopses.localk(table(s, d, "events"), SynopsisSpec(["event_type"], "value", EV, 25)).select("event_id", "event_type", "value", "rank"), rank_sql("events", ["event_type"], "value", EV, 25, ["event_id", "event_type", "value"]))
register("bottomk_small_groups", lambda s, d: synopses.localk(table(s, d, "orders"), SynopsisSpec(["o_custkey"], "o_totalprice", ["o_orderkey"], 10)).select("o_orderkey", "o_custkey", "rank"), rank_sql("orders", ["o_custkey"], "o_totalprice", ["o_orderkey"], 10, ["o_orderkey", "o_custkey"]))
register("hash_weights", lambda s, d: li(s, d).select(*LI, weights.hash48(*LI, F.lit("7")).alias("h")), f"SELECT {', '.join(LI)}, {H} AS h FROM lineitem")
register("weight_deciles", lambda s, d: li(s, d).groupBy(F.floor(weights.hashed(LI, 7) * 10).alias("decile")).agg(F.count(F.lit(1)).alias("n")), f"SELECT cast(floor({H} / 281474976710656.0 * 10) AS BIGINT) AS decile, count(*) AS n FROM lineitem GROUP BY 1")
register("stratified_estimate", lambda s, d: online.estimate(synopses.localk(li(s, d), SAMPLE.with_k(50)), synopses.sizes(li(s, d), SAMPLE), "l_extendedprice").select(F.col("gkey").cast("long").alias("l_suppkey"), F.round("mean", 4).alias("mean"), F.round("half_width", 4).alias("half_width")),
         f"WITH s AS ({rank_sql(f'(SELECT *, {H} AS h FROM lineitem)', ['l_suppkey'], 'h', LI, 50, COLS)}), n AS (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1) SELECT l_suppkey, round(avg(l_extendedprice), 4) AS mean, round(1.96 * coalesce(stddev_samp(l_extendedprice), 0) / sqrt(count(*)) * sqrt(greatest(0.0, 1 - count(*) / any_value(n))), 4) AS half_width FROM s JOIN n USING (l_suppkey) GROUP BY l_suppkey")
register("allocate_proportional", lambda s, d: online.allocate(synopses.sizes(li(s, d), PRICE), 500).select(F.col("gkey").cast("long").alias("l_suppkey"), "k"),
         "SELECT l_suppkey, cast(greatest(1, least(count(*), floor(500 * cast(count(*) AS DOUBLE) / (SELECT count(*) FROM lineitem)))) AS BIGINT) AS k FROM lineitem GROUP BY 1")
register("online_agg_waves", lambda s, d: online.online(li(s, d), SynopsisSpec(["l_returnflag"], "l_extendedprice", LI), split_of(LI, 8), "l_extendedprice", 0.02)[0])
register("equi_depth_hist_by_type", lambda s, d: synopses.histograms(table(s, d, "events").select(F.col("event_type").alias("gkey"), F.lit(0).alias("split"), F.col("value").alias("w")), 10).select(F.col("gkey").alias("event_type"), "t", "c"),
         "SELECT event_type, max(value) AS t, count(*) AS c FROM (SELECT event_type, value, row_number() OVER (PARTITION BY event_type ORDER BY value) AS i, count(*) OVER (PARTITION BY event_type) AS n FROM events) GROUP BY event_type, floor((i - 1) / ceil(n / 10))")
# workloads
UNIT_SQL = f"({weights.hash48_sql(LI4, 'skew')} / 281474976710656.0)"


def strata(g: int, skew: bool):
    h = weights.hash48(*LI4, F.lit("skew"))
    u = h / F.lit(weights.UNIT)
    return F.floor(F.lit(float(g)) * u * u * u) if skew else h % g


def strata_sql(g: int, skew: bool) -> str:
    return f"cast(floor(cast({g} AS DOUBLE) * {UNIT_SQL} * {UNIT_SQL} * {UNIT_SQL}) AS BIGINT)" if skew else f"{weights.hash48_sql(LI4, 'skew')} % {g}"


def workload(g, skew, k, method):
    spec = SynopsisSpec(["stratum"], None, LI, k, "sample", 7)
    return lambda s, d: method(li(s, d, stratum=strata(g, skew)), spec).select("stratum", *LI, "rank")


def workload_sql(g, skew, k):
    return rank_sql(f"(SELECT *, {strata_sql(g, skew)} AS stratum, {H} AS h FROM lineitem)", ["stratum"], "h", LI, k, ["stratum", *LI])


WORKLOADS = {"w1_skew362": (362, True, 10), "w2_skew854": (854, True, 5), "w3_skew13961": (13961, True, 5), "w4_unif400": (400, False, 10), "w5_unif2000": (2000, False, 5), "w6_unif10000": (10000, False, 2)}
for _name, (_g, _skew, _k) in WORKLOADS.items():
    register(_name, workload(_g, _skew, _k, synopses.localk), workload_sql(_g, _skew, _k))
register("w1_skew362_coord", workload(362, True, 10, lambda df, sp: synopses.coord(df, sp, F.expr(SPLIT))), workload_sql(362, True, 10))
register("w4_unif400_ostat", workload(400, False, 10, lambda df, sp: synopses.ostat(df, sp, repair=True)), workload_sql(400, False, 10))
W8_SQL = f"WITH s AS ({workload_sql(854, True, 100)}), t AS (SELECT {strata_sql(854, True)} AS stratum FROM lineitem GROUP BY 1 ORDER BY count(*) DESC, cast({strata_sql(854, True)} AS VARCHAR) LIMIT 10) SELECT * FROM s WHERE stratum IN (SELECT stratum FROM t)"
register("w8_top10_groups", workload(854, True, 100, lambda df, sp: synopses.topgrp(df, sp, F.expr(SPLIT), 10, 1e-9)), W8_SQL)
register("w8_top10_two_pass", workload(854, True, 100, lambda df, sp: synopses.topgrp_two_pass(df, sp, 10)), W8_SQL)
CUST = table
register("w13_marketing_cells", lambda s, d: synopses.localk(table(s, d, "customer").withColumn("band", F.floor(F.col("c_acctbal") / 2000)), SynopsisSpec(["c_nationkey", "band", "c_mktsegment"], None, ["c_custkey"], 5, "sample", 7)).select("c_custkey", "band", "rank"),
         rank_sql(f"(SELECT *, cast(floor(c_acctbal / 2000) AS BIGINT) AS band, {weights.hash48_sql(['c_custkey'], '7')} AS h FROM customer)", ["c_nationkey", "band", "c_mktsegment"], "h", ["c_custkey"], 5, ["c_custkey", "band"]))


def fraud(s, d):
    supp = table(s, d, "supplier", ["s_suppkey", "s_nationkey"])
    nation = table(s, d, "nation", ["n_nationkey", "n_name"])
    df = li(s, d).where("l_returnflag = 'R'").join(supp, F.col("l_suppkey") == F.col("s_suppkey")).join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
    return synopses.localk(df, SynopsisSpec(["n_name"], "l_extendedprice", LI, 10, "top")).select("n_name", *OUT)


register("w14_fraud_topk", fraud, rank_sql("(SELECT * FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey WHERE l_returnflag = 'R')", ["n_name"], "-l_extendedprice", LI, 10, ["n_name", *COLS]))
register("w15_root_cause", lambda s, d: synopses.localk(table(s, d, "events"), SynopsisSpec(["user_id"], "value", EV, 3, "top", where="event_type = 'error'")).select("event_id", "user_id", "rank"), rank_sql("(SELECT * FROM events WHERE event_type = 'error')", ["user_id"], "-value", EV, 3, ["event_id", "user_id"]))
register("w16_wealthy", lambda s, d: synopses.localk(table(s, d, "customer"), SynopsisSpec(["c_nationkey"], "c_acctbal", ["c_custkey"], 10, "top")).select("c_custkey", "c_nationkey", "rank"), rank_sql("customer", ["c_nationkey"], "-c_acctbal", ["c_custkey"], 10, ["c_custkey", "c_nationkey"]))
register("w16_costly", lambda s, d: synopses.localk(table(s, d, "orders"), SynopsisSpec(["o_orderpriority"], "o_totalprice", ["o_orderkey"], 10, "top")).select("o_orderkey", "o_orderpriority", "rank"), rank_sql("orders", ["o_orderpriority"], "-o_totalprice", ["o_orderkey"], 10, ["o_orderkey", "o_orderpriority"]))
ORIGIN = "sqrt(list_sum(list_transform(embedding, lambda x: cast(x AS DOUBLE) * cast(x AS DOUBLE))))"
register("w17_knn_per_label", lambda s, d: synopses.localk(table(s, d, "embeddings"), SynopsisSpec(["label"], F.round(weights.l2("embedding", [0.5] + [0.0] * 63), 6), ["vec_id"], 5)).select("vec_id", "label", "rank"),
         rank_sql("(SELECT *, round(sqrt(list_sum(list_transform(embedding, lambda x, i: (cast(x AS DOUBLE) - CASE WHEN i = 1 THEN 0.5 ELSE 0 END) * (cast(x AS DOUBLE) - CASE WHEN i = 1 THEN 0.5 ELSE 0 END)))), 6) AS dist FROM embeddings)", ["label"], "dist", ["vec_id"], 5, ["vec_id", "label"]))
register("w18_value_strata", lambda s, d: synopses.localk(table(s, d, "events").withColumn("v", F.floor("value")), SynopsisSpec(["v"], None, EV, 10, "sample", 7)).select("event_id", "v", "rank"), rank_sql(f"(SELECT *, cast(floor(value) AS BIGINT) AS v, {weights.hash48_sql(EV, '7')} AS h FROM events)", ["v"], "h", EV, 10, ["event_id", "v"]))
for _name, _by in (("w19_docs_by_lang", ["lang"]), ("w19_docs_by_source_lang", ["source", "lang"])):
    register(_name, lambda s, d, by=_by: synopses.localk(table(s, d, "documents", ["doc_id", "lang", "source"]), SynopsisSpec(by, None, ["doc_id"], 10, "sample", 7)).select("doc_id", "rank"), rank_sql(f"(SELECT *, {weights.hash48_sql(['doc_id'], '7')} AS h FROM documents)", _by, "h", ["doc_id"], 10, ["doc_id"]))
register("w19_labels", lambda s, d: synopses.localk(table(s, d, "labels"), SynopsisSpec(["quality", "toxic"], None, ["doc_id"], 10, "sample", 7)).select("doc_id", "rank"), rank_sql(f"(SELECT *, {weights.hash48_sql(['doc_id'], '7')} AS h FROM labels)", ["quality", "toxic"], "h", ["doc_id"], 10, ["doc_id"]))
register("w20_small_groups", lambda s, d: synopses.localk(table(s, d, "conversations"), SynopsisSpec(["conv_id"], "turn", ["turn"], 10)).select("conv_id", "turn", "rank"), rank_sql("conversations", ["conv_id"], "turn", ["turn"], 10, ["conv_id", "turn"]))
register("w23_pages_by_host", lambda s, d: synopses.localk(table(s, d, "pages", ["page_id", "url"]).withColumn("host", F.regexp_extract("url", "://([^/?#]*)", 1)), SynopsisSpec(["host"], None, ["page_id"], 5, "sample", 7)).select("page_id", "host", "rank"),
         rank_sql(f"(SELECT *, regexp_extract(url, '://([^/?#]*)', 1) AS host, {weights.hash48_sql(['page_id'], '7')} AS h FROM pages)", ["host"], "h", ["page_id"], 5, ["page_id", "host"]))


# streams
def event_files(s, d):
    path = runtime.new_path(s, "events")
    table(s, d, "events").withColumn("part", F.pmod(F.xxhash64("event_id"), F.lit(4))).write.partitionBy("part").parquet(path)
    return path


def stream_bottomk(s, d):
    schema = table(s, d, "events").schema
    return maintain.replay(s, event_files(s, d), schema, SynopsisSpec(["event_type"], "value", EV, 25)).select("event_id", "event_type", "value", "rank")


def stream(s, d):
    return s.readStream.schema(table(s, d, "events").schema).option("maxFilesPerTrigger", 2).parquet(event_files(s, d))


register("stream_replay_bottomk", stream_bottomk, ORACLES["bottomk_ties_events"])
register("stream_tumbling", lambda s, d: maintain.final_state(s, stream(s, d).groupBy(F.window("ts", "1 hour").start.alias("hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))), "SELECT date_trunc('hour', ts) AS hour, event_type, count(*) AS n FROM events GROUP BY ALL")
def ostat_exponential(s, d):
    events = table(s, d, "events")
    mean = events.agg(F.avg("value")).first()[0]
    return synopses.ostat(events, SynopsisSpec(["event_type"], "value", EV, 25), 0.05, repair=True, inverse=synopses.exponential(mean)).select("event_id", "event_type", "value", "rank")


register("ostat_exponential_repaired", ostat_exponential, ORACLES["bottomk_ties_events"])
register("join_salted", lambda s, d: joins.salted(table(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_suppkey"]), table(s, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_name"), "l_suppkey", 4), "SELECT l_orderkey, l_linenumber, l_suppkey, s_name FROM lineitem JOIN supplier ON l_suppkey = s_suppkey")
register("join_interval", lambda s, d: (lambda e: joins.interval(e.where("event_type = 'error'").select("user_id", F.col("event_id").alias("a")), e.select("user_id", F.col("event_id").alias("b")), "user_id", "a", "b", 500.0))(table(s, d, "events")), "SELECT x.user_id, x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND abs(x.event_id - y.event_id) <= 500 WHERE x.event_type = 'error'")
register("join_asof", lambda s, d: (lambda e: joins.asof(e.where("event_type <> 'error'").select("event_id", "user_id"), e.where("event_type = 'error'").select("event_id", "user_id", "value"), "user_id", "event_id", "value"))(table(s, d, "events")), "SELECT x.event_id, x.user_id, y.value FROM (SELECT event_id, user_id FROM events WHERE event_type <> 'error') x ASOF LEFT JOIN (SELECT event_id, user_id, value FROM events WHERE event_type = 'error') y ON x.user_id = y.user_id AND x.event_id >= y.event_id")
register("stream_session", lambda s, d: maintain.final_state(s, stream(s, d).groupBy(F.session_window("ts", "1 hour").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")),
         "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g")
register("stream_sliding", lambda s, d: maintain.final_state(s, stream(s, d).groupBy(F.window("ts", "2 hours", "1 hour").start.alias("start"), "event_type").agg(F.count(F.lit(1)).alias("n"))),
         "SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS start FROM events) GROUP BY ALL")
register("stream_dedup", lambda s, d: maintain.final_state(s, stream(s, d).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]), "append"), "SELECT DISTINCT user_id, event_type FROM events")


register("fn_json", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, cast(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
register("fn_hash", lambda s, d: table(s, d, "documents").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s")), "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
register("scan_pruned", lambda s, d: table(s, d, "lineitem", ["l_orderkey", "l_quantity"], "l_quantity > 40"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 40")
for _fmt in ("csv", "json", "orc"):
    register(f"scan_{_fmt}_roundtrip", lambda s, d, f=_fmt: roundtrip(table(s, d, "customer"), f), "SELECT * FROM customer")
register("asof_last_value", lambda s, d: table(s, d, "events").selectExpr("event_id", "last(CASE WHEN event_type = 'error' THEN value END, true) OVER (PARTITION BY user_id ORDER BY event_id) AS last_error"), "SELECT event_id, last_value(CASE WHEN event_type = 'error' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY event_id) AS last_error FROM events")
