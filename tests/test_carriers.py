"""Carriers, buffers, monitors: one answer whatever is late, full or lost."""

import random
import time
from collections import Counter

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from strataset.functions import buffers, kernels, surface
from strataset.methods import carriers, synopses
from strataset.model import SynopsisSpec
from strataset.plans import measures, monitor
from strataset.streaming import maintain

SPEC = SynopsisSpec(["g"], "x", ["id"], 5)


@pytest.fixture(scope="module")
def rows(spark):
    df = spark.range(0, 6000, 1, 4).withColumns({"g": F.when(F.col("id") % 97 > 0, F.col("id") % 6), "x": F.when(F.col("id") % 31 > 0, F.hash("id") % 500 / 2.0)})
    return df.unionByName(spark.createDataFrame([(9001, 77, float("nan")), (9002, 78, 1.0)], "id long, g long, x double"))


def ids(df):
    return sorted(r.id for r in df.select("id").collect())


def test_live_and_rounds_equal_full(rows):
    want = ids(synopses.full(rows, SPEC))
    stats = {}
    assert ids(carriers.coord_live(rows, SPEC, update_batch=28, stats=stats)) == want and stats["messages"] > 4
    assert ids(carriers.coord_rounds(rows, SPEC, F.pmod("id", F.lit(4)), every=1)) == want


def test_live_without_service_and_beyond_its_limit(rows, monkeypatch):
    want = ids(synopses.full(rows, SPEC))
    monkeypatch.setattr(carriers.ThresholdService.__init__, "__defaults__", (4, 0))
    assert ids(carriers.coord_live(rows, SPEC, update_batch=28)) == want
    lost = SPEC.weigh(rows)
    assert ids(synopses.rank_final(lost.mapInArrow(carriers.live_cut(5, 10, ("127.0.0.1", 1), "x", 50, 0.2), lost.schema), SPEC)) == want


def test_rounds_fall_back_to_waves(rows, monkeypatch):
    monkeypatch.setattr(carriers, "TRIPLES_LIMIT", 1)
    assert ids(carriers.coord_rounds(rows, SPEC, F.pmod("id", F.lit(4)))) == ids(synopses.full(rows, SPEC))


def test_service_replaces_a_repeated_task():
    service = carriers.ThresholdService(4, "127.0.0.1")
    try:
        assert service.take(0, {"a": [[0.5, 3]]}) == {}
        assert service.take(0, {"a": [[0.5, 3]]}) == {}  # the same task again certifies nothing new
        assert service.take(1, {"a": [[0.7, 2]]}) == {"a": 0.7}
    finally:
        service.close()


def test_within_pct_and_varying_k_by_waves(rows):
    spec = SynopsisSpec(["g"], F.col("x") + 300, ["id"], 5)
    split = F.pmod("id", F.lit(7))
    assert ids(carriers.coord_within_pct(rows, spec, split, 10.0)) == ids(synopses.within_pct_of_min(rows, spec, 10.0))
    ks = rows.where("g < 5").select(F.col("g").cast("string").alias("gkey"), (F.col("g") % 4 + 1).alias("k")).distinct()
    got = {r.gkey: r.n for r in carriers.coord_varying_k(rows, SPEC, split, ks).groupBy("gkey").agg(F.count("*").alias("n")).collect()}
    assert got == {str(g): g % 4 + 1 for g in range(5)}


def test_within_pct_where_the_board_lacks_groups(rows, monkeypatch):
    monkeypatch.setattr(synopses.Coordinator, "LIMIT", 1)  # boards of one group
    spec = SynopsisSpec(["g"], F.col("x") + 300, ["id"], 5)
    want = ids(synopses.within_pct_of_min(rows, spec, 10.0))
    assert ids(carriers.coord_within_pct(rows, spec, F.pmod("id", F.lit(7)), 10.0)) == want


def test_within_pct_waves_cut_the_groups_their_board_lacks(rows, monkeypatch):
    monkeypatch.setattr(synopses.Coordinator, "LIMIT", 1)
    job = carriers.WithinPct(synopses.split_table(rows, F.pmod("id", F.lit(7)))[0], SynopsisSpec(["g"], F.col("x") + 300, ["id"], 5), 10.0)
    job.wave([0, 1, 2])
    known = {r.gkey: r.thr for r in job.state.collect()}
    job.wave([3, 4, 5, 6])
    kept = job.read(job.paths[1]).select("gkey", "w").collect()
    assert len(known) > 5 and kept and all(r.w <= known.get(r.gkey, r.w) for r in kept)


@pytest.mark.parametrize("keep", [True, False])
def test_tiny_buffers_change_no_answer(keep):
    rng = random.Random(3)
    data = [(f"g{int(rng.random() ** 2 * 9)}", rng.random()) for _ in range(4000)]
    manager = buffers.BufferManager(10, 60, 25, keep)
    sent = []
    for i in range(0, len(data), 50):
        g, w = zip(*data[i : i + 50], strict=True)
        for b in manager.offer(pa.RecordBatch.from_arrays([pa.array(g), pa.array(w)], names=["gkey", "w"])):
            sent += zip(*(c.to_pylist() for c in b.columns), strict=True)
    for b in manager.finish():
        sent += zip(*(c.to_pylist() for c in b.columns), strict=True)
    assert manager.counts["spills"] and manager.counts["meta_drops"] and len(sent) < len(data)
    for g in {g for g, _ in data}:
        assert sorted(w for x, w in sent if x == g)[:10] == sorted(w for x, w in data if x == g)[:10]


def test_group_cache_adds_up():
    cache, out = buffers.GroupCache(4), {}
    keys = [f"g{i * i % 13}" for i in range(500)]
    for i in range(0, 500, 20):
        for g, n in cache.add(keys[i : i + 20]):
            out[g] = out.get(g, 0) + n
    for g, n in cache.counts.items():
        out[g] = out.get(g, 0) + n
    assert out == {g: keys.count(g) for g in set(keys)}


def test_monitor_has_the_largest_at_every_step():
    rng, watch, total = random.Random(5), monitor.TopMonitor(4, 3), {}
    for _ in range(3000):
        g = f"g{int(rng.random() ** 3 * 20)}"
        total[g] = total.get(g, 0) + 1
        watch.observe(rng.randrange(4), g)
        least = min(total[m] for m in watch.members)
        assert all(n <= least for x, n in total.items() if x not in watch.members)
    assert watch.messages < 3000  # a message for each record would be 3000


def test_monitor_costs_the_groups_seen_since_the_last_exchange():
    rng = random.Random(7)
    records = [(rng.randrange(8), f"g{rng.randrange(1000)}") for _ in range(2000)]
    begun = time.process_time()
    watch = monitor.replay(records, 8, 5, 4)
    assert time.process_time() - begun < 3  # 0.04 s; 15 s where an exchange walks all groups at all sites
    total = Counter(g for _, g in records)
    least = min(total[m] for m in watch.members)
    assert len(watch.members) == 5 and all(n <= least for g, n in total.items() if g not in watch.members)
    assert watch.resolved == 1983 and watch.messages == 16 * 1983  # as before


def test_histograms_and_prunes_of_nothing():
    none = pa.table({"gkey": pa.array([], pa.string()), "w": pa.array([], pa.float64())})
    assert kernels.prune(none, 3).num_rows == 0 and kernels.prune_pct(none, 3).num_rows == 0 and kernels.summaries(none, 3) == {}


def test_empirical_cut_is_repaired(rows):
    assert ids(synopses.ostat(rows, SPEC, 0.2, repair=True, inverse=synopses.empirical(rows, SPEC))) == ids(synopses.full(rows, SPEC))


def test_statements(spark, rows):
    got = surface.synopsis_sql(spark, "LOWEST 5 OF x FROM t BY g KEY id USING full", t=rows)
    assert ids(got) == ids(synopses.full(rows, SPEC))
    for bad in ("LOWEST 5 FROM t KEY id", "SAMPLE 5 OF x FROM t KEY id", "LOWEST five OF x FROM t KEY id", "LOWEST 5 OF x FROM t KEY id USING magic"):
        with pytest.raises(ValueError):
            surface.synopsis_sql(spark, bad, t=rows)


def test_cogroup_equals_append(rows):
    old, new = rows.where("id % 2 = 0"), rows.where("id % 2 = 1")
    assert ids(maintain.merge_cogroup(synopses.localk(old, SPEC), new, SPEC)) == ids(synopses.full(rows, SPEC))


def test_measures_see_the_shuffle(spark, rows):
    with measures.measured(spark) as full:
        synopses.full(rows, SPEC).write.format("noop").mode("overwrite").save()
    with measures.measured(spark) as local:
        synopses.localk(rows, SPEC).write.format("noop").mode("overwrite").save()
    assert full["shuffleWriteRecords"] > 5 * local["shuffleWriteRecords"] > 0 and full["shuffleWriteBytes"] > local["shuffleWriteBytes"]


def test_late_rows_are_dropped_and_counted(spark):
    from strataset.plans import extras

    got = extras.late(spark, "/root/testdata/sf0.001").first()
    events = spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    assert got.dropped > 0 and 0 < got.kept <= events // 2
