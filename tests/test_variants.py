import pytest

from strataset.functions.kernels import expected_inserts
from strataset.methods import online, synopses
from strataset.model import SynopsisSpec
from strataset.plans import variants
from tests.oracle import agree
from strataset.plans.queries import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"
ROWS = "id long, g string, w double, split int"


def test_scan_order_moves_the_work_not_the_answer(spark):
    work = {r.scan: r for r in variants.inserts(spark, SF).collect()}
    n = {r.records for r in work.values()}
    assert len(n) == 1
    assert work["ascending"].inserts <= work["random"].inserts <= work["descending"].inserts == n.pop()
    groups = variants.li(spark, SF).groupBy("l_suppkey", variants.split_of(variants.LI, 8)).count().collect()
    assert work["random"].inserts == pytest.approx(sum(expected_inserts(r["count"], 10) for r in groups), rel=.05)


def test_paced_waves_shrink_under_pressure(spark):
    rows = [(i, str(i % 3), float(i * 7919 % 1009), i % 12) for i in range(1200)]
    df = spark.createDataFrame(rows, ROWS)
    spec = SynopsisSpec(["g"], "w", ["id"], 5)
    table, splits = synopses.layout(df, df.split)
    for budget, sizes in ((10**6, [2, 4, 6]), (0, [2, *[1] * 10])):
        job = synopses.Coordinator(table, spec).run_paced(sorted(splits), 2, 2.0, budget)
        assert [n for n, _ in job.trace] == sizes
        assert {(r.g, r.id) for r in job.answer().collect()} == {(r.g, r.id) for r in synopses.full(df, spec).collect()}


def test_sketched_sizes(spark):
    df = spark.createDataFrame([(i, None if i % 5 == 0 else f"g{i % 50}", 1.0, 0) for i in range(1000)], ROWS)
    spec = SynopsisSpec(["g"], "w", ["id"], 5)
    true = {r.gkey: r.n for r in synopses.sizes(df, spec).collect()}
    for width in (4, 1 << 14):
        got = {r.gkey: r.n for r in online.sketch_sizes(df, spec, synopses.sizes(df, spec), width, 3).collect()}
        assert set(got) == set(true) and all(got[g] >= true[g] for g in true)
    assert got == true
    assert [tuple(r) for r in online.sketch_sizes(df.where("false"), spec, synopses.sizes(df, spec).limit(1)).select("n").collect()] == [(0,)]


@pytest.mark.parametrize("name", [*(f"scan_order_{o}" for o in variants.SCANS), "coord_paced_bottomk", "stream_window_topk", "sketch_sizes_bound", "sketch_sizes_wide"])
def test_at_the_oracle_scale(spark, name):
    agree(spark, name, QUERIES[name], ORACLES[name], "/root/testdata/sf0.01")
