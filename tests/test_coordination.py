"""Coordination: what it shuffles, its state on storage, lost tasks and processes, leftover groups, guarantees."""

import subprocess
import sys
import textwrap
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import buffers, kernels, weights
from strataset.methods import carriers, online, synopses
from strataset.model import SynopsisSpec
from strataset.plans import measures
from strataset.sources import sinks
from strataset.sources.tables import FileSplits

SAMPLE = SynopsisSpec(["g"], None, ["id"], 20, "sample", 3)
WEIGHT = SynopsisSpec(["g"], "x", ["id"], 5)


@pytest.fixture(scope="module")
def rows(spark):
    return spark.range(0, 12_000, 1, 4).withColumns({"g": F.floor(F.sqrt(F.col("id")) / 8), "x": F.pmod(F.xxhash64("id"), F.lit(997)).cast("double"), "split": F.pmod(F.hash("id"), F.lit(12))})


def ids(df):
    return sorted(r.id for r in df.select("id").collect())


def test_one_pass_shuffles_less_than_local_sets(spark, rows):
    table, _ = synopses.layout(rows, F.col("split"))
    with measures.measured(spark) as full:
        synopses.full(table, SAMPLE).write.format("noop").mode("overwrite").save()
    with measures.measured(spark) as coord:
        synopses.Coordinator(table, SAMPLE).run(synopses.waves_of(list(range(12)), 4, 4.0, 7)).answer().write.format("noop").mode("overwrite").save()
    assert coord["shuffleWriteRecords"] < full["shuffleWriteRecords"] / 3 and coord["shuffleWriteBytes"] < full["shuffleWriteBytes"] / 3


def test_small_boards_and_small_buffers_change_no_answer(rows, monkeypatch):
    want = ids(synopses.full(rows, SAMPLE))
    job = synopses.Coordinator(rows, SAMPLE, max_records=50).run(synopses.waves_of(list(range(12)), 2, 2.0, 1))
    assert ids(job.answer()) == want
    monkeypatch.setattr(synopses.Coordinator, "LIMIT", 200)
    job = synopses.Coordinator(rows, SAMPLE).run(synopses.waves_of(list(range(12)), 2, 2.0, 1))
    assert 0 < job.board.count() < job.state.where("thr IS NOT NULL").count() and ids(job.answer()) == want


def test_live_and_rounds_in_tiny_buffers(rows):
    want = ids(synopses.full(rows, WEIGHT))
    assert ids(carriers.coord_live(rows, WEIGHT, update_batch=20, max_records=40, max_meta=30)) == want
    kept = WEIGHT.weigh(rows)
    got = kept.mapInArrow(carriers.rounds_cut(5, 4, 1, 1, 40, 30), kept.schema, barrier=True)
    assert ids(synopses.rank_final(runtime.stage(got, "rounds")[0], WEIGHT)) == want


def test_groups_publish_by_their_own_batches():
    due = carriers.Batches(10)
    assert due.saw({"a": 9, "b": 10}) == ["b"]
    due.sent(["b"])
    assert due.saw({"a": 1, "b": 49}) == ["a"] and due.saw({"b": 1}) == ["b"]


def test_histograms_count_flushed_records_until_their_metadata_go():
    batch = lambda ws: pa.RecordBatch.from_arrays([pa.array(["a"] * len(ws)), pa.array(ws)], names=["gkey", "w"])
    m = buffers.BufferManager(100, 10, 1000)
    sent = list(m.offer(batch([float(i) for i in range(11)])))
    assert sum(b.num_rows for b in sent) == 11 and m.hist_source().num_rows == 11
    m = buffers.BufferManager(100, 10, 5)
    list(m.offer(batch([float(i) for i in range(11)])))
    assert m.hist_source().num_rows == 0 and m.counts["meta_drops"] == 1


def test_packed_histograms_equal_the_plain_kernel():
    rng = np.random.default_rng(2)
    g, w = rng.integers(0, 7, 300), rng.random(300)
    t = pa.table({"gkey": pa.array([f"g{x}" for x in g]), "w": pa.array(w)})
    names, lists = buffers.packed_histograms(t, 10)
    got = {n: [(x["t"], x["c"]) for x in h] for n, h in zip(names, lists.to_pylist(), strict=True)}
    assert got == {f"g{x}": kernels.equi_depth(w[g == x].tolist(), 10) for x in range(7)}
    names, _ = buffers.packed_histograms(t, 10, 40)
    assert set(names) == {f"g{x}" for x in range(7) if (g == x).sum() >= 40}


def test_quota_sends_exactly_k_and_draws_by_seed_and_group(spark, rows):
    for limit in (400_000, 60):
        got = synopses.quota(rows, SAMPLE, limit).groupBy("g").count().collect()
        sizes = {r.gkey: r.n for r in synopses.sizes(rows, SAMPLE).collect()}
        assert {str(r.g): r["count"] for r in got} == {g: min(20, n) for g, n in sizes.items()}
    counts = spark.createDataFrame([(f"Supplier#{g}", t, 1000) for g in range(6) for t in range(5)], "gkey string, _task long, n long")
    drawn = [{r.gkey: 0 for r in counts.collect()} for _ in range(3)]
    for at, seed in enumerate((7, 8, 7)):
        for r in synopses.draw(counts, 100, seed).collect():
            drawn[at][r.gkey] = drawn[at].get(r.gkey, 0) * 1009 + r.quota
    assert drawn[0] == drawn[2] != drawn[1] and len(set(drawn[0].values())) > 1


def test_quota_is_uniform(spark):
    df = spark.range(0, 60, 1, 3).withColumn("g", F.lit(1))
    stat, n = measures.inclusion(df, lambda s: SynopsisSpec(["g"], None, ["id"], 10, "sample", s), synopses.quota, "id", range(25))
    assert n == 60 and stat < 100  # 59 degrees of freedom: 98.3 at 0.999


def test_pmf_of_the_draw():
    from itertools import product

    sizes, k = [3, 5, 2], 4
    total = sum(kernels.quota_pmf(q, sizes) for q in product(range(4), range(6), range(3)) if sum(q) == k)
    assert total == pytest.approx(1) and kernels.quota_pmf([4, 0, 0], sizes) == 0
    mean = np.mean([kernels.draw_quota(sizes, k, s) for s in range(3000)], axis=0)
    assert mean == pytest.approx([1.2, 2.0, 0.8], abs=0.08)


def test_leftover_quota(rows):
    table, _ = synopses.layout(rows, F.col("split"))
    spec = SynopsisSpec(["g"], None, ["id"], 60, "sample", 3)
    job = synopses.Coordinator(table, spec, least=80).run(synopses.waves_of(list(range(12)), 3, 2.0, 7))
    alone = {r.gkey: r.n for r in job.uncoordinated().collect()}
    assert any(n > 60 for n in alone.values())
    got = {r.gkey: r["count"] for r in job.sent("quota").groupBy("gkey").count().collect()}
    assert all(got[g] == min(n, 60) for g, n in alone.items())
    sizes = {r.gkey: min(60, r.n) for r in synopses.sizes(rows, spec).collect()}
    assert {r.gkey: r["count"] for r in job.answer("quota").groupBy("gkey").count().collect()} == sizes
    assert job.sent("quota").count() < job.sent().count()


def test_reservoir_reducer(rows):
    got = synopses.full_reservoir(rows, SAMPLE).collect()
    sizes = {int(r.gkey): min(20, r.n) for r in synopses.sizes(rows, SAMPLE).collect()}
    assert {g: sum(r.g == g for r in got) for g in sizes} == sizes and len({r.id for r in got}) == len(got)


def test_reservoir_is_uniform(spark):
    df = spark.range(60).withColumn("g", F.lit(1))
    stat, _ = measures.inclusion(df, lambda s: SynopsisSpec(["g"], None, ["id"], 10, "sample", s), synopses.full_reservoir, "id", range(60))
    assert stat < 100


def test_paused_lanes_go_on_from_storage(spark, rows):
    job = runtime.new_path(spark, "job")
    first = synopses.Coordinator(rows, WEIGHT, job=job).run_lanes(synopses.bundles(list(range(12)), 2), 2, lambda j: len(j.done) >= 4)
    assert 4 <= len(first.done) < 12
    part = rows.where(F.col("split").isin(first.done))
    assert ids(first.answer()) == ids(synopses.full(part, WEIGHT))
    again = synopses.Coordinator.load(rows, WEIGHT, job)
    assert again.done == first.done and ids(again.answer()) == ids(first.answer())
    again.run([[s for s in range(12) if s not in again.done]])
    assert ids(again.answer()) == ids(synopses.full(rows, WEIGHT))
    with pytest.raises(ValueError):
        synopses.Coordinator.load(rows, WEIGHT.with_k(6), job)


PROCESS = """
import os, sys
from pyspark import TaskContext
from pyspark.sql import SparkSession, functions as F
spark = SparkSession.builder.master("local[2,3]").config("spark.sql.shuffle.partitions", "2").config("spark.ui.enabled", "false").getOrCreate()
spark.sparkContext.setLogLevel("OFF")
from strataset.functions import buffers
from strataset.methods import synopses
from strataset.model import SynopsisSpec
job, step = sys.argv[1:]
rows = spark.range(0, 2000, 1, 4).withColumns({"g": F.col("id") % 7, "x": F.pmod(F.xxhash64("id"), F.lit(997)).cast("double"), "split": F.col("id") % 6})
spec = SynopsisSpec(["g"], "x", ["id"], 5)
class Faulty(synopses.Coordinator):
    def kernel(self):
        inner = super().kernel()
        def run(batches):
            it = inner(batches)
            for n, b in enumerate(it):
                yield b
                if TaskContext.get().attemptNumber() == 0:
                    raise RuntimeError("lost after its first batch")
        return run
c = Faulty.load(rows, spec, job)
if step == "die":
    c.run([[0, 1], [2]])
    c.scan([3], c.board)
    os._exit(9)
c.run([[s for s in range(6) if s not in c.done]])
got = sorted(r.id for r in c.answer().collect())
assert c.done == [0, 1, 2, 3, 4, 5] and got == sorted(r.id for r in synopses.full(rows, spec).collect()), got
print("whole")
"""


def test_lost_tasks_and_a_lost_driver(tmp_path):
    script = tmp_path / "job.py"
    script.write_text(textwrap.dedent(PROCESS))
    root = str(Path(__file__).resolve().parent.parent)
    run = lambda step: subprocess.run([sys.executable, str(script), f"file://{tmp_path}/job", step], capture_output=True, text=True, timeout=300, env={**__import__("os").environ, "PYTHONPATH": root})
    assert run("die").returncode == 9
    done = run("finish")
    assert done.stdout.strip().endswith("whole"), done.stderr[-2000:]


def test_a_service_that_dies_mid_job(rows, monkeypatch):
    take, seen = carriers.ThresholdService.take, []

    def dying(self, task, hist):
        seen.append(task)
        if len(seen) == 3:
            self.server.shutdown()
            raise RuntimeError("gone")
        return take(self, task, hist)

    monkeypatch.setattr(carriers.ThresholdService, "take", dying)
    monkeypatch.setattr(carriers.ThresholdService, "close", lambda self: self.server.server_close())
    assert ids(carriers.coord_live(rows, WEIGHT, update_batch=20, timeout=0.5)) == ids(synopses.full(rows, WEIGHT)) and len(seen) >= 3


def test_guarantee_of_the_largest_groups_over_many_seeds(spark):
    """With tolerance 0.05 at most about that share of the sampled groups may be short."""
    df = spark.range(0, 6000, 1, 2).withColumns({"g": F.floor(F.pow(F.pmod(F.xxhash64("id"), F.lit(10**6)) / 1e6, F.lit(2.0)) * 40), "split": F.col("id") % 4})
    short = groups = 0
    for seed in range(6):
        spec = SynopsisSpec(["g"], None, ["id"], 25, "sample", seed)
        got = synopses.TopGroups(df, spec, 8, 0.05).run([[0, 1], [2, 3]]).answer().groupBy("gkey").count().collect()
        groups += len(got)
        short += sum(r["count"] < 25 for r in got)
    assert groups == 48 and short <= 6
    spec = SynopsisSpec(["g"], None, ["id"], 25, "sample", 1)
    assert ids(synopses.topgrp(df, spec, F.col("split"), 8, 1e-9)) == ids(synopses.topgrp_direct(df, spec, F.col("split"), 8))


def test_engine_rand_is_refused_as_a_weight(spark):
    """Random numbers of the engine follow the physical partitions; hashed weights do not."""
    df = spark.range(0, 400, 1, 2)
    pairs = lambda d, w: {(r.id, r.w) for r in d.withColumn("w", w).collect()}
    assert pairs(df, F.rand(3)) != pairs(df.repartition(5), F.rand(3))
    assert pairs(df, weights.hashed(["id"], 3)) == pairs(df.repartition(5), weights.hashed(["id"], 3))


def test_weights_are_alike_and_independent_across_splits(spark):
    df = spark.range(20_000).withColumn("split", F.col("id") % 4)
    got = {}
    for r in weights.uniformity(df, ["id"], 5, "split", 10).collect():
        got.setdefault(r.split, []).append(r.n)
    assert all(weights.chi_square(c) < 27.9 for c in got.values())  # 9 degrees of freedom at 0.999
    w = np.array([r.w for r in df.withColumn("w", weights.hashed(["id"], 5)).orderBy("id").select("w").collect()])
    assert abs(np.corrcoef(w[::4], w[1::4])[0, 1]) < 0.05


def test_counters_and_file_splits(spark, rows):
    path = runtime.new_path(spark, "files")
    rows.drop("split").write.parquet(path)
    count, splits = measures.counters(spark), FileSplits(spark, path)
    job = synopses.Coordinator(splits, WEIGHT, note=count.add).run([[s] for s in splits.splits])
    assert ids(job.answer()) == ids(synopses.full(rows, WEIGHT))
    assert len(splits.splits) == 4 and count.value["seen"] < rows.count() and 0 < count.value["peak"] and count.value["sent"] == job.survivors.count()


def test_overlapping_groups(spark):
    df = spark.createDataFrame([(1, ["a", "b"]), (2, ["a", "a"]), (3, []), (4, None), (5, ["b", None])], "id long, keys array<string>")
    spec = SynopsisSpec(["keys"], "id", ["id"], 1, overlap=True)
    assert sorted((r.gkey, r.id) for r in synopses.localk(df, spec).collect()) == [("\x00", 5), ("a", 1), ("b", 1)]


def test_online_waits_for_the_least_group(spark):
    df = spark.range(4000).withColumns({"g": F.when(F.col("id") % 100 == 0, 1).otherwise(0), "x": F.lit(1.0)})
    spec, split = SynopsisSpec(["g"], "x", ["id"]), F.pmod(F.xxhash64("id"), F.lit(16))
    assert online.online(df, spec, split, "x", 0.5, 2)[1] < online.online(df, spec, split, "x", 0.5, 30)[1]


def test_index_opens_only_the_tiers_it_needs(rows):
    path = synopses.build_index(rows, WEIGHT)
    got = synopses.indexed(rows.sparkSession, path, 5)
    assert ids(got) == ids(synopses.full(rows, WEIGHT))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "PartitionFilters: [isnotnull(tier" in plan


def test_regime_and_choice(rows):
    r = synopses.regime(rows, WEIGHT, 4, 10**6)
    assert r["rows"] == 12_000 and r["pays"] and r["fits"] and not synopses.regime(rows, WEIGHT.with_k(2000), 4, 100)["fits"]


def test_shortfall_and_coverage(spark, rows):
    sizes = synopses.sizes(rows, SAMPLE)
    got = synopses.localk(rows, SAMPLE).groupBy("gkey").agg(F.count("*").alias("got"))
    assert measures.shortfall(got, sizes, 20).count() == 0
    hits = measures.coverage(rows.withColumn("g2", F.col("id") % 12), "g2", ["id"], 50, "x", range(4)).collect()
    share = sum(r.covered for r in hits) / sum(r.groups for r in hits)
    assert 0.85 <= share <= 1.0


def test_sinks(spark, rows, tmp_path):
    df = synopses.localk(rows, WEIGHT)
    path = sinks.write(df.select("g", "id"), "json", runtime.new_path(spark, "out"), ["g"])
    assert ids(spark.read.json(path)) == ids(df)
    assert sinks.arrow(df.select("id")).num_rows == df.count()
    with pytest.raises(ValueError):
        sinks.arrow(df, 1)


def test_streams_go_on_from_their_checkpoint(spark, rows):
    """A stream stopped after its first files and started anew in the same folder reads only what is left."""
    src, ckpt, out = (runtime.new_path(spark, n) for n in ("src", "ckpt", "out"))
    part = rows.select("id", "g", "x")

    def drain():
        stream = spark.readStream.schema(part.schema).parquet(src)
        stream.writeStream.format("parquet").option("checkpointLocation", ckpt).option("path", out).trigger(availableNow=True).start().awaitTermination()

    part.where("id < 5000").write.parquet(src)
    drain()
    part.where("id >= 5000").write.mode("append").parquet(src)
    drain()
    assert spark.read.parquet(out).count() == 12_000 == spark.read.parquet(out).distinct().count()
