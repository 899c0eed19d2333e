"""Registered queries of scan orders, pacing, windows on a stream and sketched counts."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F

from strataset.functions import kernels
from strataset.methods import online, synopses
from strataset.plans import extras, queries
from strataset.plans.queries import LI, OUT, PRICE, SPLIT, li, register, split_of
from strataset.sources.tables import split_stream, table
from strataset.streaming import maintain

#: Scan orders inside a split: the weights of a random order meet the expectation, descending is the worst case.
SCANS = {"rid": lambda: LI, "ascending": lambda: ["l_extendedprice"], "descending": lambda: [F.desc("l_extendedprice")], "random": lambda: [F.xxhash64(*LI)]}


def in_order(s, d, order: str, m: int = 8):
    """lineitem with one task a split, so that two splits never share a set."""
    return li(s, d).repartitionById(m, split_of(LI, m)).sortWithinPartitions(*SCANS[order]())


for _order in SCANS:
    register(f"scan_order_{_order}", lambda s, d, o=_order: synopses.localk(in_order(s, d, o), PRICE, "kernel").select(OUT), queries.PRICE_SQL)


def inserts(s, d):
    """What keeping the k lowest of a supplier costs under each scan order: (scan, records, inserts), all suppliers."""

    def work(order: str):
        def run(pdfs):
            heaps: dict = {}
            for pdf in pdfs:
                for g, w in zip(pdf["l_suppkey"], pdf["l_extendedprice"], strict=True):
                    heaps.setdefault(g, kernels.BottomK(10)).offer(w, None)
            yield pd.DataFrame({"scan": [order], "records": [sum(h.comparisons for h in heaps.values())], "inserts": [sum(h.inserts for h in heaps.values())]})

        return run

    out = None
    for order in SCANS:
        rows = in_order(s, d, order).select("l_suppkey", "l_extendedprice").mapInPandas(work(order), "scan string, records long, inserts long")
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("scan").agg(F.sum("records").alias("records"), F.sum("inserts").alias("inserts"))


register("kernel_inserts_by_scan", inserts)


def paced(s, d):
    table, splits = synopses.layout(li(s, d), F.expr(SPLIT))
    return synopses.Coordinator(table, PRICE).run_paced(sorted(splits), 2, 2.0, 500).answer().select(OUT)


register("coord_paced_bottomk", paced, queries.PRICE_SQL)


def windowed(s, d):
    stream = split_stream(s, extras.ordered_files(s, d), table(s, d, "events").schema)
    out = maintain.final_state(s, maintain.window_bottom_k(stream, "ts", "1 hour", "1 hour", "event_type", "value", "event_id", 3), "append")
    return out.select("start_ms", F.col("gkey").alias("event_type"), F.col("id").alias("event_id"), F.col("w").alias("value"), "rank")


register("stream_window_topk", windowed, """
WITH e AS (SELECT *, epoch_ms(date_trunc('hour', ts)) AS start_ms FROM events),
r AS (SELECT *, row_number() OVER (PARTITION BY start_ms, event_type ORDER BY value, event_id) AS rank FROM e)
SELECT start_ms, event_type, event_id, value, cast(rank AS INTEGER) AS rank FROM r
WHERE rank <= 3 AND start_ms + 3600000 < (SELECT epoch_ms(max(ts)) - 3600000 FROM events)""")


def under(s, d):
    """Groups whose sketched size is below the true one; a count-min table has none."""
    spec = PRICE
    true = synopses.sizes(li(s, d), spec)
    guess = online.sketch_sizes(li(s, d), spec, true, 512, 3).withColumnRenamed("n", "guess")
    return true.join(guess, "gkey", "left").agg(F.count(F.lit(1)).alias("groups"), F.count_if(F.coalesce("guess", F.lit(0)) < F.col("n")).alias("below"))


register("sketch_sizes_bound", under, "SELECT count(DISTINCT l_suppkey) AS groups, cast(0 AS BIGINT) AS below FROM lineitem")
register("sketch_sizes_wide", lambda s, d: online.sketch_sizes(table(s, d, "events"), extras.TIES, table(s, d, "events").select(F.col("event_type").alias("gkey"))), "SELECT event_type AS gkey, count(*) AS n FROM events GROUP BY 1")
