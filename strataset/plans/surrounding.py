"""Registered queries of the surrounding operators, of measures, and of the remaining query forms."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import weights
from strataset.methods import online, synopses
from strataset.model import SynopsisSpec
from strataset.operators import joins
from strataset.operators import relational as ops
from strataset.plans import measures, queries, simulate
from strataset.plans.queries import COLS, EV, H, LI, LI4, OUT, PRICE, PRICE_SQL, SAMPLE, SPLIT, laid_out, li, rank_sql, register, split_of
from strataset.sources import sinks
from strataset.sources.tables import FileSplits, roundtrip, split_stream, table
from strataset.streaming import maintain

N = "count(*)"


def t(name, *cols):
    return lambda s, d: table(s, d, name, list(cols) or None)


lineitem, orders, events, documents, labels = (t(x) for x in ("lineitem", "orders", "events", "documents", "labels"))
customer, supplier, nation, region, part, pages = (t(x) for x in ("customer", "supplier", "nation", "region", "part", "pages"))


def on(*tables):
    """Registers a function of the named tables."""

    def made(name, query, sql):
        register(name, lambda s, d: query(*[x(s, d) for x in tables]), sql)

    return made


# rows
on(lineitem)("project_net_price", lambda x: ops.project(x, l_orderkey="l_orderkey", l_linenumber="l_linenumber", net=(ops.decimal("l_extendedprice") * (1 - ops.decimal("l_discount"))).cast("double")),
             "SELECT l_orderkey, l_linenumber, cast(cast(l_extendedprice AS DECIMAL(18,2)) * (1 - cast(l_discount AS DECIMAL(4,2))) AS DOUBLE) AS net FROM lineitem")
on(orders)("filter_predicates", lambda x: ops.where(x, F.col("o_totalprice").between(1000, 200000), F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"), F.col("o_orderstatus").isNotNull() & ~F.col("o_orderstatus").startswith("P")).select("o_orderkey"),
           "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderstatus IS NOT NULL AND NOT o_orderstatus LIKE 'P%'")
on(events)("case_bands", lambda x: x.select("event_id", ops.bands("value", {"low": 10, "mid": 50}, "high").alias("band"), F.coalesce(F.nullif("event_type", F.lit("error")), F.lit("none")).alias("kind"), F.greatest("value", F.lit(5.0)).alias("g")),
           "SELECT event_id, CASE WHEN value < 10 THEN 'low' WHEN value < 50 THEN 'mid' WHEN value IS NOT NULL THEN 'high' END AS band, coalesce(nullif(event_type, 'error'), 'none') AS kind, greatest(value, 5.0) AS g FROM events")
on(lineitem)("bernoulli_hash", lambda x: ops.bernoulli(x, LI, 0.05).select(COLS), f"SELECT {', '.join(COLS)} FROM lineitem WHERE {H} / 281474976710656.0 < 0.05")
on(lineitem)("sample_by_flag", lambda x: ops.sample_by(x, "l_returnflag", {"R": 0.2, "A": 0.01}, LI).select(*COLS, "l_returnflag"),
             f"SELECT {', '.join(COLS)}, l_returnflag FROM lineitem WHERE {H} / 281474976710656.0 < CASE l_returnflag WHEN 'R' THEN 0.2 WHEN 'A' THEN 0.01 ELSE 0 END")

# joins
on(supplier, nation)("join_broadcast", lambda x, y: ops.join(x, y, [("s_nationkey", "n_nationkey")], hint="broadcast").select("s_suppkey", "n_name"), "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
on(lineitem, orders)("join_sort_merge", lambda x, y: ops.join(x, y, [("l_orderkey", "o_orderkey")], hint="merge").select("l_orderkey", "l_linenumber", "o_custkey"), "SELECT l_orderkey, l_linenumber, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
on(orders, customer)("join_shuffle_hash", lambda x, y: ops.join(x, y, [("o_custkey", "c_custkey")], hint="shuffle_hash").select("o_orderkey", "c_name"), "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
on(nation, region)("join_theta", lambda x, y: ops.theta(x, y, "n_regionkey < r_regionkey").select("n_name", "r_name"), "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey")
on(documents, labels)("join_full_outer", lambda x, y: ops.join(x, y.withColumnRenamed("doc_id", "label_id"), [("doc_id", "label_id")], "full_outer").select("doc_id", "label_id", "quality"),
                      "SELECT d.doc_id AS doc_id, l.doc_id AS label_id, l.quality FROM documents d FULL OUTER JOIN labels l ON d.doc_id = l.doc_id")


def null_safe(x):
    q = x.select("doc_id", F.nullif("quality", F.lit(1)).alias("q"))
    per = q.groupBy(F.col("q").alias("key")).agg(F.count(F.lit(1)).alias("others"))
    return ops.join(q, per, [("q", "key")], null_safe=True).select("doc_id", "others")


on(labels)("join_null_safe", null_safe, "SELECT a.doc_id, b.others FROM (SELECT doc_id, nullif(quality, 1) AS q FROM labels) a JOIN (SELECT nullif(quality, 1) AS q, count(*) AS others FROM labels GROUP BY 1) b ON a.q IS NOT DISTINCT FROM b.q")


def weight_bins(x):
    """Every event with the upper edge of its bin of 20; the bins are those its type's values need, the lowest open below."""
    up = F.greatest(F.ceil(F.col("value") / 20) * 20, F.lit(20)).cast("double")
    bins = x.where("value IS NOT NULL").select("event_type", up.alias("hi")).distinct().withColumn("lo", F.when(F.col("hi") > 20, F.col("hi") - 20).otherwise(F.lit(float("-inf"))))
    return ops.bin_join(x, bins, "event_type", "value").select("event_id", "hi")


on(events)("join_weight_bins", weight_bins, "SELECT event_id, CASE WHEN value <= 20 THEN 20.0 ELSE cast(ceil(value / 20) * 20 AS DOUBLE) END AS hi FROM events WHERE value IS NOT NULL")
on(lineitem)("semi_top_groups", lambda x: ops.join(x, ops.largest_groups(x, "l_suppkey", 5).select("l_suppkey"), ["l_suppkey"], "left_semi", "broadcast").select("l_orderkey", "l_linenumber", "l_suppkey"),
             "SELECT l_orderkey, l_linenumber, l_suppkey FROM lineitem WHERE l_suppkey IN (SELECT l_suppkey FROM lineitem GROUP BY l_suppkey ORDER BY count(*) DESC, l_suppkey LIMIT 5)")
on(customer, orders)("anti_uncovered_groups", lambda x, y: ops.join(x, y.where("o_totalprice > 200000"), [("c_custkey", "o_custkey")], "left_anti").select("c_custkey"),
                     "SELECT c_custkey FROM customer c WHERE NOT EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 200000)")

# aggregates
on(lineitem)("agg_by_flag", lambda x: ops.agg(x, ["l_returnflag", "l_linestatus"], qty=F.sum(ops.decimal("l_quantity")).cast("double"), n=N), "SELECT l_returnflag, l_linestatus, cast(sum(cast(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS qty, count(*) AS n FROM lineitem GROUP BY l_returnflag, l_linestatus")
on(events)("agg_count_distinct", lambda x: ops.ndv(x, ["event_type"], "user_id").withColumnRenamed("distinct", "users"), "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
for _kind, _sets, _sql in (("rollup", None, "ROLLUP (l_returnflag, l_linestatus)"), ("cube", None, "CUBE (l_returnflag, l_linestatus)"), ("sets", [["l_returnflag"], ["l_linestatus"]], "GROUPING SETS ((l_returnflag), (l_linestatus))")):
    on(lineitem)("agg_grouping_sets" if _sets else f"agg_{_kind}", lambda x, k=_kind, g=_sets: ops.grouping(x, k, ["l_returnflag", "l_linestatus"], g, n=N).select("l_returnflag", "l_linestatus", "n"), f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {_sql}")
on(orders)("agg_pivot_status", lambda x: ops.pivot(x, "o_orderpriority", "o_orderstatus", ["F", "O"], N).select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o")),
           "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o FROM orders GROUP BY o_orderpriority")
on(orders)("agg_groups_at_least_k", lambda x: ops.groups_with(x, ["o_custkey"], 10), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 10")
on(events)("agg_median", lambda x: ops.quantiles(x, ["event_type"], "value", 0.5).select("event_type", F.round("q", 6).alias("med")), "SELECT event_type, round(percentile_cont(0.5) WITHIN GROUP (ORDER BY value), 6) AS med FROM events GROUP BY event_type")
on(events)("agg_kll", lambda x: ops.quantiles(x, ["event_type"], "value", 0.5, "kll").withColumnRenamed("q", "med"), None)
on(events)("agg_approx_quantile", lambda x: ops.quantiles(x, ["event_type"], "value", 0.5, "approx").withColumnRenamed("q", "med"), None)
on(events)("agg_approx_distinct", lambda x: ops.ndv(x, ["event_type"], "user_id", False).withColumnRenamed("distinct", "users"), None)
on(events)("agg_moments", lambda x: ops.moments(x, ["event_type"], "value").select("event_type", F.round("var", 4).alias("v"), F.round("sd", 4).alias("s")), "SELECT event_type, round(var_samp(value), 4) AS v, round(stddev_samp(value), 4) AS s FROM events GROUP BY event_type")
on(lineitem)("agg_correlation", lambda x: ops.moments(x, ["l_returnflag"], "l_quantity", "l_extendedprice").select("l_returnflag", F.round("corr", 6).alias("corr")), "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS corr FROM lineitem GROUP BY 1")
on(orders)("agg_min_by", lambda x: ops.arg_min(x, ["o_custkey"], "o_totalprice", "o_orderkey").withColumnRenamed("o_orderkey", "cheapest"), "SELECT o_custkey, first(o_orderkey ORDER BY o_totalprice, o_orderkey) AS cheapest FROM orders GROUP BY o_custkey")
on(events)("agg_mode", lambda x: ops.mode(x, ["user_id"], "event_type"), "SELECT user_id, event_type AS mode FROM (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY count(*) DESC, event_type) AS r FROM events GROUP BY user_id, event_type) WHERE r = 1")
on(lineitem)("topr_groups", lambda x: ops.largest_groups(x, "l_suppkey", 10), "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey ORDER BY n DESC, l_suppkey LIMIT 10")


def as_array(x):
    ranked = synopses.localk(x, SynopsisSpec(["o_custkey"], "o_totalprice", ["o_orderkey"], 5))
    return ops.kset_array(ranked, ["o_custkey"], ["o_orderkey"]).select("o_custkey", F.array_join(F.col("records.o_orderkey").cast("array<string>"), ",").alias("keys"))


on(orders)("bottomk_as_array", as_array, "SELECT o_custkey, string_agg(cast(o_orderkey AS VARCHAR), ',' ORDER BY r) AS keys FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS r FROM orders) WHERE r <= 5 GROUP BY 1")

# windows
on(orders)("win_ranking", lambda x: ops.rank(x, ["o_orderpriority"], ["o_totalprice", "o_orderkey"], r=F.rank(), dr=F.dense_rank(), q=F.ntile(4)).select("o_orderkey", *[F.col(c).cast("long") for c in ("r", "dr", "q")]),
           "SELECT o_orderkey, cast(rank() OVER w AS BIGINT) AS r, cast(dense_rank() OVER w AS BIGINT) AS dr, cast(ntile(4) OVER w AS BIGINT) AS q FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)")
on(events)("win_analytic", lambda x: ops.rank(x, ["user_id"], ["event_id"], p=F.lag("value"), n=F.lead("value"), f=F.first("value")).select("event_id", "p", "n", "f"), "SELECT event_id, lag(value) OVER w AS p, lead(value) OVER w AS n, first_value(value) OVER w AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
on(events)("win_running_sum", lambda x: ops.running(x, ["user_id"], "event_id", s=F.sum(F.col("value").cast("decimal(18,4)"))).select("event_id", F.col("s").cast("double").alias("running")), "SELECT event_id, cast(sum(cast(value AS DECIMAL(18,4))) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS DOUBLE) AS running FROM events")
on(orders)("win_range_7days", lambda x: ops.running(x, ["o_custkey"], F.unix_date(F.col("o_orderdate").cast("date")), (-7, 0), "range", n=F.count(F.lit(1))).select("o_orderkey", "n"), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW) AS n FROM orders")
on(events)("win_running_min", lambda x: online.running_minimum(x, "event_type", "event_id", "value").select("event_id", F.col("running_min").alias("m")), "SELECT event_id, min(value) OVER (PARTITION BY event_type ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS m FROM events")


def event_triples(x, splits=4):
    rows = x.select(F.col("event_type").alias("gkey"), F.pmod("event_id", F.lit(splits)).alias("split"), F.col("value").alias("w"))
    return synopses.fold(synopses.histograms(rows, 10), 25).select(F.col("gkey").alias("event_type"), "thr")


on(events)("fold_threshold_window", event_triples, """
WITH r AS (SELECT event_type, event_id % 4 AS split, value, row_number() OVER (PARTITION BY event_type, event_id % 4 ORDER BY value) AS i, count(*) OVER (PARTITION BY event_type, event_id % 4) AS n FROM events),
h AS (SELECT event_type, max(value) AS t, count(*) AS c FROM r GROUP BY event_type, split, floor((i - 1) / ceil(n / 10))),
f AS (SELECT *, sum(c) OVER (PARTITION BY event_type ORDER BY t RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS known FROM h)
SELECT event_type, min(t) AS thr FROM f WHERE known >= 25 GROUP BY 1""")

# order and sets
on(orders)("topk_orders", lambda x: ops.top(x, [F.desc("o_totalprice"), "o_orderkey"], 20).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
on(orders)("topk_orders_offset", lambda x: ops.top(x, [F.desc("o_totalprice"), "o_orderkey"], 20, 10).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")


def sorted_rows(s, d):
    """The place of each customer in a total order with nulls last: ranks within range partitions, shifted by the partitions before."""
    rows = ops.sort(customer(s, d).select("c_custkey", F.nullif("c_nationkey", F.lit(3)).alias("n"), "c_acctbal"), ("n", "asc", "last"), ("c_acctbal", "desc", "last"), ("c_custkey", "asc", "last"))
    placed, _ = runtime.stage(rows.select("c_custkey", F.monotonically_increasing_id().alias("id")).select("c_custkey", F.shiftright("id", 33).alias("part"), F.col("id").bitwiseAND((1 << 33) - 1).alias("at")), "sorted")
    before = placed.groupBy("part").count().withColumn("shift", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))  # a row per partition
    return placed.join(F.broadcast(before), "part").select("c_custkey", (F.col("at") + F.col("shift") + 1).alias("place"))


register("sort_multi_key", sorted_rows, "SELECT c_custkey, row_number() OVER (ORDER BY nullif(c_nationkey, 3) ASC NULLS LAST, c_acctbal DESC NULLS LAST, c_custkey) AS place FROM customer")
on(nation, region)("set_union", lambda x, y: ops.union(x.select(F.col("n_regionkey").alias("k")), y.select(F.col("r_regionkey").alias("k")), distinct=True), "SELECT n_regionkey AS k FROM nation UNION SELECT r_regionkey AS k FROM region")
on(customer, orders)("set_intersect", lambda x, y: ops.intersect(x.select(F.col("c_custkey").alias("k")), y.select("o_custkey")), "SELECT c_custkey AS k FROM customer INTERSECT SELECT o_custkey AS k FROM orders")
on(part, lineitem)("set_except", lambda x, y: ops.except_(x.select(F.col("p_partkey").alias("k")), y.where("l_quantity > 45").select("l_partkey")), "SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 45")

# values
on(documents)("fn_string", lambda x: x.select("doc_id", F.concat_ws("-", "lang", "source").alias("a"), F.substring("source", 2, 3).alias("b"), F.upper("lang").alias("c"), F.levenshtein("lang", "source").alias("dist").cast("long").alias("dist")), "SELECT doc_id, concat_ws('-', lang, source) AS a, substr(source, 2, 3) AS b, upper(lang) AS c, levenshtein(lang, source) AS dist FROM documents")
on(pages)("fn_url_host", lambda x: x.select("page_id", ops.url_host("url").alias("host")), "SELECT page_id, lower(regexp_extract(url, '://([^/?#]*)', 1)) AS host FROM pages")
on(orders)("fn_date", lambda x: x.select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").alias("m"), F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("mo"), F.datediff(F.add_months("o_orderdate", 1), "o_orderdate").cast("long").alias("days")),
           "SELECT o_orderkey, cast(date_trunc('month', o_orderdate) AS DATE) AS m, cast(year(o_orderdate) AS BIGINT) AS y, cast(month(o_orderdate) AS BIGINT) AS mo, date_diff('day', cast(o_orderdate AS DATE), cast(o_orderdate + INTERVAL 1 MONTH AS DATE)) AS days FROM orders")
on(lineitem)("fn_math", lambda x: x.select("l_orderkey", "l_linenumber", F.round(F.ln("l_extendedprice"), 6).alias("a"), F.round(F.sqrt("l_quantity"), 6).alias("b"), F.floor(F.col("l_extendedprice") / 7).alias("c"), F.abs(F.col("l_discount") - 0.05).alias("e")),
             "SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS a, round(sqrt(l_quantity), 6) AS b, cast(floor(l_extendedprice / 7) AS BIGINT) AS c, abs(l_discount - 0.05) AS e FROM lineitem")
on(lineitem)("fn_decimal", lambda x: x.select("l_orderkey", "l_linenumber", (ops.decimal("l_extendedprice") * 2).cast("double").alias("twice"), F.expr("try_divide(l_extendedprice, l_linenumber - 1)").alias("ratio")),
             "SELECT l_orderkey, l_linenumber, cast(cast(l_extendedprice AS DECIMAL(18,2)) * 2 AS DOUBLE) AS twice, CASE WHEN l_linenumber <> 1 THEN l_extendedprice / (l_linenumber - 1) END AS ratio FROM lineitem")

# query forms
register("equal_k_accuracy", lambda s, d: online.accuracy(synopses.localk(li(s, d, stratum=queries.strata(362, True)), SynopsisSpec(["stratum"], None, LI, 30, "sample", 7)), synopses.sizes(li(s, d, stratum=queries.strata(362, True)), SynopsisSpec(["stratum"], None, LI, 30, "sample", 7)), "l_quantity").select(F.col("gkey").cast("long").alias("stratum"), "got", F.round("se", 4).alias("se")),
         f"WITH b AS (SELECT *, {queries.strata_sql(362, True)} AS stratum, {H} AS h FROM lineitem), s AS (SELECT *, row_number() OVER (PARTITION BY stratum ORDER BY h, {', '.join(LI)}) AS r, count(*) OVER (PARTITION BY stratum) AS n FROM b) SELECT stratum, count(*) AS got, round(coalesce(stddev_samp(l_quantity), 0) / sqrt(count(*)) * sqrt(greatest(0.0, 1 - count(*) / any_value(n))), 4) AS se FROM s WHERE r <= 30 GROUP BY 1")
register("overlap_lang_source", lambda s, d: synopses.localk(table(s, d, "documents", ["doc_id", "lang", "source"]), SynopsisSpec([F.array("lang", "source")], None, ["doc_id"], 10, "sample", 7, overlap=True)).select("gkey", "doc_id", "rank"),
         f"SELECT gkey, doc_id, cast(rank AS INTEGER) AS rank FROM (SELECT gkey, doc_id, row_number() OVER (PARTITION BY gkey ORDER BY h, doc_id) AS rank FROM (SELECT DISTINCT coalesce(unnest([lang, source]), chr(0)) AS gkey, doc_id, {weights.hash48_sql(['doc_id'], '7')} AS h FROM documents)) WHERE rank <= 10")


def nation_flag(s, d):
    j = ops.join(ops.join(li(s, d), table(s, d, "supplier", ["s_suppkey", "s_nationkey"]), [("l_suppkey", "s_suppkey")], hint="broadcast"), table(s, d, "nation", ["n_nationkey", "n_name"]), [("s_nationkey", "n_nationkey")], hint="broadcast")
    return synopses.localk(j, SynopsisSpec(["n_name", "l_returnflag"], "l_extendedprice", LI, 10, "top")).select("n_name", "l_returnflag", *OUT)


register("topk_price_by_nation_flag", nation_flag, rank_sql("(SELECT * FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)", ["n_name", "l_returnflag"], "-l_extendedprice", LI, 10, ["n_name", "l_returnflag", *COLS]))


def neyman(s, d):
    rows = PRICE.weigh(li(s, d))
    counts = rows.groupBy("gkey").agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.stddev_samp("l_extendedprice"), F.lit(0.0)).alias("sd"))
    return online.allocate(counts, 500, "neyman", "sd").select(F.col("gkey").cast("long").alias("l_suppkey"), "k")


register("allocate_neyman", neyman, "WITH g AS (SELECT l_suppkey, count(*) AS n, coalesce(stddev_samp(l_extendedprice), 0) AS sd FROM lineitem GROUP BY 1) SELECT l_suppkey, cast(greatest(1, least(n, floor(500 * (n * sd) / (SELECT sum(n * sd) FROM g)))) AS BIGINT) AS k FROM g")
register("allocate_equal", lambda s, d: online.allocate(synopses.sizes(li(s, d), PRICE), 500, "equal").select(F.col("gkey").cast("long").alias("l_suppkey"), "k"), "SELECT l_suppkey, cast(greatest(1, least(count(*), floor(500 * cast(1 AS DOUBLE) / (SELECT count(DISTINCT l_suppkey) FROM lineitem)))) AS BIGINT) AS k FROM lineitem GROUP BY 1")


def models(s, d):
    """A line of price on quantity for each supplier, fitted on its sample of 30."""
    return online.per_group_model(synopses.localk(li(s, d), SAMPLE.with_k(30)), ["l_quantity"], "l_extendedprice").select(F.col("gkey").cast("long").alias("l_suppkey"), F.round(F.col("coefficients")[0], 3).alias("slope"), F.round("intercept", 3).alias("intercept"))


register("per_group_model", models, f"SELECT l_suppkey, round(regr_slope(l_extendedprice, l_quantity), 3) AS slope, round(regr_intercept(l_extendedprice, l_quantity), 3) AS intercept FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY {H}, {', '.join(LI)}) AS r FROM lineitem) WHERE r <= 30 GROUP BY 1 HAVING count(DISTINCT l_quantity) > 1")
register("weight_split_independence", lambda s, d: weights.uniformity(li(s, d, split=F.expr(SPLIT)), LI, 7, "split", 4),
         f"SELECT {weights.hash48_sql(LI, 'split')} % 8 AS split, cast(floor({H} / 281474976710656.0 * 4) AS BIGINT) AS bin, count(*) AS n FROM lineitem GROUP BY 1, 2")

# methods
register("full_reservoir_sizes", lambda s, d: synopses.full_reservoir(li(s, d), SAMPLE).groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.count_distinct(*LI).alias("kinds")), "SELECT l_suppkey, least(10, count(*)) AS n, least(10, count(*)) AS kinds FROM lineitem GROUP BY 1")
register("ostat_overestimate", lambda s, d: synopses.exact_threshold(li(s, d), SAMPLE, 1.5).groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")),
         f"WITH r AS (SELECT l_suppkey, {H} AS h FROM lineitem), k AS (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY h) AS i FROM r), c AS (SELECT l_suppkey, CASE WHEN count(*) >= 10 THEN max(CASE WHEN i = 10 THEN h END) * 1.5 ELSE 1e300 END AS thr FROM k GROUP BY 1) SELECT r.l_suppkey, count(*) AS n FROM r JOIN c ON r.l_suppkey = c.l_suppkey AND r.h <= c.thr GROUP BY 1")


def short_groups(s, d):
    """Groups that a cut of half the exact size leaves with fewer than k records."""
    got = synopses.exact_threshold(li(s, d), SAMPLE, 0.5).groupBy("gkey").agg(F.count(F.lit(1)).alias("got"))
    return measures.shortfall(got, synopses.sizes(li(s, d), SAMPLE), 10).select(F.col("gkey").cast("long").alias("l_suppkey"), "missing")


register("ostat_underestimate_short", short_groups, f"WITH r AS (SELECT l_suppkey, {H} AS h FROM lineitem), k AS (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY h) AS i FROM r), c AS (SELECT l_suppkey, count(*) AS n, CASE WHEN count(*) >= 10 THEN max(CASE WHEN i = 10 THEN h END) * 0.5 ELSE 1e300 END AS thr FROM k GROUP BY 1), g AS (SELECT c.l_suppkey, any_value(n) AS n, count(r.h) AS got FROM c LEFT JOIN r ON r.l_suppkey = c.l_suppkey AND r.h <= c.thr GROUP BY 1) SELECT l_suppkey, least(10, n) - got AS missing FROM g WHERE got < least(10, n)")
register("ostat_sketched_sizes", lambda s, d: synopses.ostat(li(s, d), SAMPLE, 0.01, online.sketch_sizes(li(s, d), SAMPLE, synopses.sizes(li(s, d), SAMPLE)), repair=True, exact=synopses.sizes(li(s, d), SAMPLE)).select(OUT), queries.SAMPLE_SQL)
MISSED = f"SELECT count(*) FILTER (WHERE got IS NULL) AS missed, count(*) FILTER (WHERE got < least(10, n)) AS thin FROM (SELECT stratum, count(*) AS n FROM (SELECT {queries.strata_sql(13961, True)} AS stratum FROM lineitem) GROUP BY 1) LEFT JOIN (SELECT stratum, count(*) AS got FROM (SELECT {queries.strata_sql(13961, True)} AS stratum, {H} AS h FROM lineitem) WHERE h / 281474976710656.0 < 0.05 GROUP BY 1) USING (stratum)"
W3 = SynopsisSpec(["stratum"], None, LI, 10, "sample", 7)


def missed(s, d):
    df = li(s, d, stratum=queries.strata(13961, True))
    return measures.missed_groups(synopses.naive_sample(df, W3, 0.05), synopses.sizes(df, W3), 10)


register("naive_sample_missing_groups", missed, MISSED)


def simulated(s, d):
    """The protocol's simulator on every supplier: (supplier, ten lowest prices); one group a call, as a device of measure."""
    rows = PRICE.weigh(li(s, d, site=split_of(LI, 8))).select("gkey", "site", "w", F.concat_ws("|", *LI).alias("ref"))

    def replay(pdf: pd.DataFrame) -> pd.DataFrame:
        got = simulate.simulate([g["w"].tolist() for _, g in pdf.sort_values("ref").groupby("site")], 10, batch=5)
        return pd.DataFrame({"l_suppkey": int(pdf["gkey"].iloc[0]), "l_extendedprice": got["answer"]})

    return rows.groupBy("gkey").applyInPandas(replay, "l_suppkey long, l_extendedprice double")


register("coord_sim_bottomk", simulated, queries.ORACLES["syncmsg_bottomk"])
for _name, _g, _skew in (("w8_top10_w2_direct", 854, True), ("w8_top10_w3", 13961, True), ("w8_top10_w4", 400, False)):
    _sql = f"WITH s AS ({queries.workload_sql(_g, _skew, 1000)}), t AS (SELECT {queries.strata_sql(_g, _skew)} AS stratum FROM lineitem GROUP BY 1 ORDER BY count(*) DESC, cast({queries.strata_sql(_g, _skew)} AS VARCHAR) LIMIT 10) SELECT * FROM s WHERE stratum IN (SELECT stratum FROM t)"
    _method = (lambda df, sp: synopses.topgrp_direct(df, sp, F.expr(SPLIT), 10)) if _name.endswith("direct") else (lambda df, sp: synopses.topgrp(df, sp, F.expr(SPLIT), 10, 0.01))
    register(_name, queries.workload(_g, _skew, 1000, _method), _sql)
register("leftover_quota_sizes", lambda s, d: synopses.coord(li(s, d, stratum=queries.strata(2000, True)), SynopsisSpec(["stratum"], None, LI, 50, "sample", 7), F.expr(SPLIT), leftover="quota").groupBy("stratum").agg(F.count(F.lit(1)).alias("n")),
         f"SELECT {queries.strata_sql(2000, True)} AS stratum, least(50, count(*)) AS n FROM lineitem GROUP BY 1")


# splits, sinks, state
def by_files(s, d):
    """Splits are the input's own files: nothing is laid out anew."""
    path = runtime.new_path(s, "files")
    li(s, d).repartition(6, *LI4).write.parquet(path)
    splits = FileSplits(s, path)
    return synopses.Coordinator(splits, PRICE).run(synopses.waves_of(splits.splits, 2, 2.0, 7)).answer().select(OUT)


register("coord_file_splits", by_files, PRICE_SQL)
register("split_counts", lambda s, d: synopses.split_table(li(s, d), F.expr(SPLIT))[0].groupBy("split").agg(F.count(F.lit(1)).alias("n")), f"SELECT cast({weights.hash48_sql(LI, 'split')} % 8 AS INTEGER) AS split, count(*) AS n FROM lineitem GROUP BY 1")
register("sink_roundtrip", lambda s, d: s.read.schema("o_orderkey long, rank int, o_orderstatus string").parquet(sinks.write(synopses.localk(orders(s, d), SynopsisSpec(["o_custkey"], "o_totalprice", ["o_orderkey"], 10)).select("o_orderkey", "rank", "o_orderstatus"), "parquet", runtime.new_path(s, "sink"), ["o_orderstatus"])),
         rank_sql("orders", ["o_custkey"], "o_totalprice", ["o_orderkey"], 10, ["o_orderkey", "o_orderstatus"]))


def reloaded(s, d):
    """Half of the splits, then the job as another process would find it, then the rest."""
    job, (rows, splits) = runtime.new_path(s, "job"), synopses.split_table(li(s, d), F.expr(SPLIT))
    half = sorted(splits)[: len(splits) // 2]
    synopses.Coordinator(rows, PRICE, job=job).run([half])
    again = synopses.Coordinator.load(rows, PRICE, job)
    return again.run([[x for x in sorted(splits) if x not in again.done]]).answer().select(OUT)


register("state_roundtrip", reloaded, PRICE_SQL)
register("source_split_stream", lambda s, d: maintain.final_state(s, split_stream(s, queries.event_files(s, d), events(s, d).schema, 2).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))), "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
register("threshold_filter", lambda s, d: synopses.threshold_filter(PRICE.weigh(li(s, d)), synopses.sizes(li(s, d), PRICE).where("gkey < '5'").select("gkey", F.lit(20000.0).alias("thr"))).select(COLS), f"SELECT {', '.join(COLS)} FROM lineitem WHERE cast(l_suppkey AS VARCHAR) >= '5' OR l_extendedprice <= 20000")


# measures
def false_positives(s, d):
    rows = li(s, d, stratum=queries.strata(400, False))
    spec = SynopsisSpec(["stratum"], None, LI, 20, "sample", 7)
    return measures.false_positives(synopses.exact_threshold(rows, spec, 1.25), synopses.sizes(rows, spec), 20)


register("measure_false_positives", false_positives, f"WITH r AS (SELECT {queries.strata_sql(400, False)} AS g, {H} AS h FROM lineitem), k AS (SELECT *, row_number() OVER (PARTITION BY g ORDER BY h) AS i FROM r), c AS (SELECT g, count(*) AS n, CASE WHEN count(*) >= 20 THEN max(CASE WHEN i = 20 THEN h END) * 1.25 ELSE 1e300 END AS thr FROM k GROUP BY 1), x AS (SELECT c.g, any_value(n) AS n, count(*) AS got FROM c JOIN r ON r.g = c.g AND r.h <= c.thr GROUP BY 1) SELECT cast(sum(got) AS BIGINT) AS shipped, cast(sum(least(20, n)) AS BIGINT) AS ideal, cast(sum(got - least(20, n)) AS BIGINT) AS extra FROM x")


def tightness(s, d):
    """Every cut of every wave against the exact k-th weight: never below it."""
    rows, splits = synopses.split_table(li(s, d, stratum=queries.strata(400, False)), F.expr(SPLIT))
    spec = SynopsisSpec(["stratum"], None, LI, 5, "sample", 7)
    job = synopses.Coordinator(rows, spec).run(synopses.waves_of(splits, 2, 2.0, 7))
    return measures.tightness(job, rows).agg(F.count_if(F.col("ratio") < 1).alias("below"), (F.min("step") == 0).alias("from_first"))


register("measure_tightness", tightness, "SELECT cast(0 AS BIGINT) AS below, true AS from_first")


def uncovered(s, d):
    """Groups that coordination gave no cut: none has so many rows that every task must have published it."""
    rows, splits = synopses.split_table(li(s, d, stratum=queries.strata(2000, True)), F.expr(SPLIT))
    spec = SynopsisSpec(["stratum"], None, LI, 20, "sample", 7)
    job = synopses.Coordinator(rows, spec, least=1).run(synopses.waves_of(splits, 2, 3.0, 7))
    return job.uncoordinated().select(F.col("gkey").cast("long").alias("stratum"), "n")


register("measure_uncoordinated", uncovered, f"SELECT {queries.strata_sql(2000, True)} AS stratum, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) < 20")
register("measure_interval_coverage", lambda s, d: measures.coverage(li(s, d, stratum=queries.strata(40, False)), "stratum", LI, 40, "l_quantity", range(10)))
register("measure_regime", lambda s, d: s.createDataFrame([(int(r["rows"]), int(r["groups"]), bool(r["pays"])) for r in [synopses.regime(li(s, d), PRICE, 16, 10**6)]], "rows long, groups long, pays boolean"),
         "SELECT count(*) AS rows, count(DISTINCT l_suppkey) AS groups, count(*) / 16 > count(DISTINCT l_suppkey) * 10 AS pays FROM lineitem")
