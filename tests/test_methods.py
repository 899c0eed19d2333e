import pytest
from pyspark.sql import functions as F

from strataset.methods import online, synopses
from strataset.model import SynopsisSpec

SPEC = SynopsisSpec(["g"], "x", ["id"], 3)


@pytest.fixture(scope="module")
def edge(spark):
    rows = [(i, None if i % 11 == 0 else f"g{i % 4}", None if i % 13 == 0 else (float("nan") if i % 17 == 0 else float(i * 7 % 10))) for i in range(200)]
    rows += [(1000, "alone", 1.0), (1001, "void", None)]
    return spark.createDataFrame(rows, "id long, g string, x double")


def brute(df, spec):
    groups = {}
    for r in df.collect():
        if r.x is not None and r.x == r.x:
            groups.setdefault(r.g, []).append(((-r.x if spec.order == "top" else r.x), r.id))
    return sorted(i for g in groups.values() for _, i in sorted(g)[: spec.k])


SPLIT = F.pmod


@pytest.mark.parametrize("order", ["bottom", "top"])
@pytest.mark.parametrize("name", ["full", "plan", "kernel", "tree", "coord"])
def test_exact_methods_agree(edge, name, order):
    spec = SynopsisSpec(["g"], "x", ["id"], 3, order)
    run = {"full": lambda: synopses.full(edge, spec), "coord": lambda: synopses.coord(edge, spec, F.pmod("id", F.lit(5)), 1)}.get(name) or (lambda: synopses.localk(edge, spec, name))
    assert sorted(r.id for r in run().collect()) == brute(edge, spec)


def test_plans_tell_full_from_local(edge):
    plan = lambda df: df._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan(synopses.localk(edge, SPEC))
    assert "WindowGroupLimit" not in plan(synopses.full(edge, SPEC))


def test_ostat_short_groups_are_rare_and_repaired(spark):
    df = spark.range(20_000).withColumns({"g": F.col("id") % 20, "x": F.lit(0.0)})
    spec = SynopsisSpec(["g"], None, ["id"], 10, "sample", 3)
    got = {r.gkey: r.n for r in synopses.ostat(df, spec, .05).groupBy("gkey").agg(F.count("*").alias("n")).collect()}
    assert sum(n < 10 for n in got.values()) <= 5
    ids = lambda d: sorted(r.id for r in d.select("id").collect())
    assert ids(synopses.ostat(df, spec, .3, repair=True)) == ids(synopses.localk(df, spec))


def test_coordination_ships_less_than_local_sets(spark):
    df = spark.range(40_000).withColumns({"g": F.col("id") % 5})
    spec = SynopsisSpec(["g"], None, ["id"], 20, "sample", 3)
    table, splits = synopses.layout(df, F.pmod(F.xxhash64("id"), F.lit(16)))
    job = synopses.Coordinator(table, spec).run(synopses.waves_of(splits, 2, 2.0, 1))
    staged = job.survivors.count()
    sent = job.sent().count()
    assert 5 * 20 <= sent <= 1.6 * 5 * 20 and staged < 16 * 5 * 20


def test_online_stops_early_and_is_close(spark):
    df = spark.range(20_000).withColumns({"g": F.col("id") % 3, "x": F.rand(1) + 1})
    est, share = online.online(df, SynopsisSpec(["g"], "x", ["id"]), F.pmod(F.xxhash64("id"), F.lit(16)), "x", .05)
    assert share < 1 and all(abs(r["mean"] - 1.5) < .1 for r in est.collect())


def test_within_percent_rejects_negative_weights(spark):
    df = spark.createDataFrame([(1, "a", -1.0)], "id long, g string, x double")
    with pytest.raises(ValueError):
        synopses.within_pct_of_min(df, SPEC, 150)


def test_empty_table(edge):
    none = edge.where("false")
    assert synopses.localk(none, SPEC, "kernel").count() == 0
    assert synopses.full(none, SPEC).count() == 0
