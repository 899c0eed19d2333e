"""The ladder of methods. Every function takes (df, spec) and returns df's columns with gkey, w and rank.

full: all rows are shuffled. localk: each task keeps its own k. ostat: one cut-off a
group from order statistics. quota: counts first, then exactly k rows are sent.
coord: waves of splits publish histograms and share a falling threshold; a wave's
scan makes sets and histograms in one pass, and only histograms are shuffled between waves. topgrp: coord
for the largest groups, a scalar cut-off for all others.
"""

from __future__ import annotations

import hashlib
import json
import threading

import numpy as np
import pandas as pd
from pyspark import InheritableThread
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import beta, buffers, kernels, weights
from strataset.model import SynopsisSpec


def ordered(spec: SynopsisSpec) -> Window:
    return Window.partitionBy("gkey").orderBy("w", *spec.rid)


def rank_final(df: DataFrame, spec: SynopsisSpec) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(ordered(spec))).where(F.col("rank") <= spec.k)


def full(df: DataFrame, spec: SynopsisSpec) -> DataFrame:
    """The filter is written so that no per-task limit can be derived from it."""
    return spec.weigh(df).withColumn("rank", F.row_number().over(ordered(spec))).where(F.greatest("rank", F.lit(0)) <= spec.k)


def full_reservoir(df: DataFrame, spec: SynopsisSpec) -> DataFrame:
    """Samples: all rows are shuffled, and the reducer keeps a reservoir of k rows a group, skipping most rows undrawn.

    Rows of a group come in order of rid, so the draw depends on the seed and the group only. No weights are ranked.
    """
    if spec.order != "sample":
        raise ValueError("a reservoir holds a uniform sample")
    rows = spec.weigh(df)
    k, seed, names = spec.k, spec.seed, rows.columns

    def reduce(pdfs):
        held = {"key": None}

        def begin(g):
            held.update(key=g, rows=[], n=0, rng=np.random.default_rng(int.from_bytes(hashlib.blake2b(repr((g, seed)).encode(), digest_size=8).digest(), "little")), limit=1.0, next=k)

        def skip():
            held["limit"] *= np.exp(np.log(held["rng"].random()) / k)
            held["next"] += int(np.log(held["rng"].random()) / np.log1p(-held["limit"])) + 1

        def result():
            return pd.concat(held["rows"]).assign(rank=np.arange(1, len(held["rows"]) + 1, dtype=np.int32))

        for pdf in pdfs:
            for g, part in pdf.groupby("gkey", sort=False):
                if g != held["key"]:
                    if held["key"] is not None:
                        yield result()
                    begin(g)
                at = 0
                while at < len(part):
                    if len(held["rows"]) < k:
                        held["rows"].append(part.iloc[at : at + 1])
                        held["n"] += 1
                        at += 1
                        if len(held["rows"]) == k:
                            held["next"] = k - 1
                            skip()
                    elif held["next"] - held["n"] < len(part) - at:
                        at += held["next"] - held["n"]
                        held["rows"][int(held["rng"].integers(k))] = part.iloc[at : at + 1]
                        held["n"], at = held["next"] + 1, at + 1
                        skip()
                    else:
                        held["n"] += len(part) - at
                        at = len(part)
        if held["key"] is not None:
            yield result()

    dealt = rows.repartition(runtime.shuffle_width(df.sparkSession), "gkey").sortWithinPartitions("gkey", *spec.rid)
    return dealt.mapInPandas(reduce, fields_of(rows.select(names), "rank int"))


def localk(df: DataFrame, spec: SynopsisSpec, impl: str = "plan", fan_in: int = 4) -> DataFrame:
    rows = spec.weigh(df)
    if impl == "plan":
        return rank_final(rows, spec)
    kept = rows.mapInArrow(kernels.local_cut(spec.k), rows.schema)
    if impl == "tree":  # an extra level, so that no reducer takes k rows from every task
        mid = kept.withColumn("fan", F.pmod(F.xxhash64(*spec.rid), F.lit(fan_in)))
        w = Window.partitionBy("gkey", "fan").orderBy("w", *spec.rid)
        kept = mid.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= spec.k).drop("fan", "rank")
    return rank_final(kept, spec)


def threshold_filter(rows: DataFrame, board: DataFrame | None) -> DataFrame:
    """Rows at or below their group's threshold; groups without one pass. board (gkey, thr)."""
    if board is None:
        return rows
    b = board.select(F.col("gkey").alias("bkey"), "thr")
    return rows.join(b, rows.gkey.eqNullSafe(b.bkey), "left").where(F.col("thr").isNull() | (F.col("w") <= F.col("thr"))).drop("bkey", "thr")


def sizes(df: DataFrame, spec: SynopsisSpec) -> DataFrame:
    return spec.weigh(df).groupBy("gkey").agg(F.count(F.lit(1)).alias("n"))


def empirical(df: DataFrame, spec: SynopsisSpec, points: int = 200):
    """Inverse distribution function of the weights seen, from approximate percentiles; between two points the upper one, so cuts are not too low."""
    grid = [i / points for i in range(points + 1)]
    values = np.maximum.accumulate(spec.weigh(df).agg(F.percentile_approx("w", grid, 50 * points)).first()[0] or [float("inf")])
    return lambda q: float("inf") if q >= 1 else float(values[min(len(values) - 1, int(np.ceil(q * points)))])


def exponential(mean: float):
    """Inverse distribution function of exponential weights."""
    return lambda q: float("inf") if q >= 1 else -mean * float(np.log1p(-q))


def ostat(df: DataFrame, spec: SynopsisSpec, eps: float = 0.01, counts: DataFrame | None = None, repair: bool = False, inverse=None, exact: DataFrame | None = None) -> DataFrame:
    """With probability 1 - eps per group the answer is whole; repair makes it exact by a second look at short groups.

    inverse is the weights' inverse distribution function; None for uniform random weights. counts may be estimates: too
    low ones only loosen the cuts, too high ones (a sketch's) make groups short, which repair sees against the exact sizes.
    """
    counts = counts if counts is not None else sizes(df, spec)
    k = spec.k

    @F.pandas_udf("double")
    def cut(n: pd.Series) -> pd.Series:
        known = {v: beta.cutoff(int(v), k, eps) for v in n.unique()}
        return n.map({v: inverse(q) for v, q in known.items()} if inverse else known)

    board, _ = runtime.sized_broadcast(counts.where(F.col("n") > k).select("gkey", cut("n").alias("thr")), "cuts")
    found = rank_final(threshold_filter(spec.weigh(df), board), spec)
    if not repair:
        return found
    got = found.groupBy("gkey").agg(F.count(F.lit(1)).alias("got"))
    short = (counts if exact is None else exact).join(got, "gkey", "left").where(F.coalesce("got", F.lit(0)) < F.least("n", F.lit(k))).select("gkey")
    again = rank_final(spec.weigh(df).join(short, "gkey", "left_semi"), spec)
    return found.join(short, "gkey", "left_anti").unionByName(again)


def exact_threshold(df: DataFrame, spec: SynopsisSpec, scale: float = 1.0) -> DataFrame:
    """Two passes: the k-th weight of each group, then what is at or below it (times scale)."""
    rows = spec.weigh(df)
    kth = localk(df, spec).groupBy("gkey").agg(F.max("w").alias("thr"), F.count(F.lit(1)).alias("n")).where(F.col("n") >= spec.k)
    board, _ = runtime.sized_broadcast(kth.select("gkey", (F.col("thr") * scale).alias("thr")), "exact")
    return threshold_filter(rows, board)


def fields_of(rows: DataFrame, extra: str) -> str:
    return ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields] + [extra])


def draw(counts: DataFrame, k: int, seed) -> DataFrame:
    """counts (gkey, _task, n) -> (gkey, _task, quota): how many of a uniform sample of k each task holds."""

    def share(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("_task")
        key = int.from_bytes(hashlib.blake2b(repr((pdf["gkey"].iloc[0], seed)).encode(), digest_size=8).digest(), "little")
        return pdf.assign(quota=kernels.draw_quota(pdf["n"].tolist(), k, key))[["gkey", "_task", "quota"]]

    return counts.groupBy("gkey").applyInPandas(share, "gkey string, _task long, quota long").where("quota > 0")  # a row per task


def within_quota(scanned: DataFrame, quotas: DataFrame) -> DataFrame:
    """The records of a scan that their task is asked for; no record is shuffled where the quotas can be broadcast."""
    q, _ = runtime.sized_broadcast(quotas.select(F.col("gkey").alias("qkey"), F.col("_task").alias("qtask"), "quota"), "quota")
    asked = scanned.join(q, (scanned.gkey == q.qkey) & (scanned._task == q.qtask))
    return asked.where(F.col("_local") <= F.col("quota")).drop("qkey", "qtask", "quota")


def quota(df: DataFrame, spec: SynopsisSpec, max_records: int = 400_000) -> DataFrame:
    """Sampling only: tasks keep their sets and count, a coordinator draws how many each sends, and exactly min(k, n) rows a group leave the tasks.

    The draw is by group and seed; which rows of a task are sent follows the weights.
    """
    if spec.order != "sample":
        raise ValueError("quotas draw a uniform sample")
    rows = spec.weigh(df)
    scanned, _ = runtime.stage(rows.mapInArrow(buffers.quota_sets(spec.k, max_records), fields_of(rows, buffers.SCAN_FIELDS)), "sets")
    counts = scanned.where("_n IS NOT NULL").select("gkey", "_task", F.col("_n").alias("n"))
    return within_quota(scanned.where("_n IS NULL"), draw(counts, spec.k, spec.seed)).select(rows.columns)


def naive_sample(df: DataFrame, spec: SynopsisSpec, fraction: float) -> DataFrame:
    """A uniform sample of the whole table, grouped afterwards: small groups go thin or missing."""
    return spec.weigh(df).where(F.col("w") < fraction)


def within_pct_of_min(df: DataFrame, spec: SynopsisSpec, p: float) -> DataFrame:
    rows = spec.weigh(df)
    if p > 100 and rows.where("w < 0").limit(1).count():
        raise ValueError("p above 100 needs weights that are not negative")
    least = rows.groupBy("gkey").agg(F.min("w").alias("m"))
    board, _ = runtime.sized_broadcast(least.select("gkey", (F.col("m") + F.abs("m") * p / 100).alias("thr")), "least")
    return threshold_filter(rows, board)


# coordination

def histograms(survivors: DataFrame, bins: int) -> DataFrame:
    """Near-equi-depth triples (gkey, split, t, c) of what each split holds."""
    by = Window.partitionBy("gkey", "split")
    r = survivors.select("gkey", "split", "w").withColumns({"i": F.row_number().over(by.orderBy("w")), "n": F.count(F.lit(1)).over(by)})
    return r.withColumn("bin", F.floor((F.col("i") - 1) / F.ceil(F.col("n") / bins))).groupBy("gkey", "split", "bin").agg(F.max("w").alias("t"), F.count(F.lit(1)).alias("c")).drop("bin")


def fold(triples: DataFrame, k) -> DataFrame:
    """(gkey, thr): the least bound with at least k records known at or below it."""
    run = Window.partitionBy("gkey").orderBy("t").rangeBetween(Window.unboundedPreceding, 0)
    return triples.withColumn("known", F.sum("c").over(run)).where(F.col("known") >= k).groupBy("gkey").agg(F.min("t").alias("thr"))


def waves_of(splits: list[int], first: int, growth: float, seed) -> list[list[int]]:
    """Splits in random order, cut into waves that grow geometrically."""
    order = np.random.default_rng(abs(hash(str(seed))) % (1 << 32) if not isinstance(seed, int) else seed).permutation(sorted(splits)).tolist()
    out, size = [], first
    while order:
        out.append(order[:size])
        order = order[size:]
        size = max(1, int(sum(map(len, out)) * (growth - 1)))
    return out


def split_table(df: DataFrame, split) -> tuple[DataFrame, list]:
    """df with a column split and its values; nothing is rewritten. A partition column prunes files, another is filtered at the scan."""
    table = df.withColumn("split", split)
    return table, [r[0] for r in table.select("split").distinct().collect()]  # a row per split


def layout(df: DataFrame, split, m: int | None = None) -> tuple[DataFrame, list[int]]:
    """df as a table partitioned by split, so that a wave reads only its own files."""
    path = runtime.new_path(df.sparkSession, "layout")
    df.withColumn("split", split).write.partitionBy("split").parquet(path)
    table = df.sparkSession.read.parquet(path)
    return table, [r[0] for r in table.select("split").distinct().collect()]


class Coordinator:
    """Board, histograms and survivors of a coordinated job.

    One pass: a task of a wave drops what is over its group's cut, keeps its sets, and
    writes them beside its histograms. Only histograms and, at the end, survivors
    under the last board are shuffled. All state is staged; with `job`, a folder, a
    manifest after every wave lets another process load() the job and go on.

    table: a DataFrame with a column split, or anything with take(splits) (see FileSplits).
    """

    LIMIT = runtime.BROADCAST_LIMIT

    def __init__(self, table, spec: SynopsisSpec, bins: int = 10, least: int | None = None, job: str | None = None, max_records: int = 400_000, note=None):
        self.table, self.spec, self.bins, self.job = table, spec, bins, job
        self.least = max(1, spec.k // 8) if least is None else least
        self.max_records, self.note = max_records, note
        self.state: DataFrame | None = None
        self.board: DataFrame | None = None
        self.schema = None
        self.paths: list[str] = []
        self.states: list[str] = []
        self.done: list = []
        self.trace: list[tuple[int, int]] = []

    @property
    def spark(self):
        return getattr(self.table, "sparkSession", None) or self.table.spark

    def rows_of(self, splits: list) -> DataFrame:
        return self.spec.weigh(self.table.take(splits) if not isinstance(self.table, DataFrame) else self.table.where(F.col("split").isin(splits)))

    def wave(self, splits: list) -> None:
        self.publish(self.scan(splits, self.board), splits)

    def kernel(self):
        return buffers.coordinated(self.spec.k, self.bins, self.least, self.max_records, note=self.note)

    def scan(self, splits: list, board: DataFrame | None) -> str:
        """Stage what some splits keep under a board that may be stale: an older cut is only looser."""
        rows = self.rows_of(splits)
        schema = fields_of(rows, buffers.SCAN_FIELDS)
        rows = self.asked(rows)
        rows = rows if board is None else threshold_filter(rows, board)
        return self.staged(rows.mapInArrow(self.kernel(), schema))

    def staged(self, kept: DataFrame) -> str:
        df, path = runtime.stage(kept, "scan")
        self.schema = df.schema
        return path

    def read(self, *paths: str) -> DataFrame:
        reader = self.spark.read if self.schema is None else self.spark.read.schema(self.schema)
        return reader.parquet(*paths)

    def publish(self, path: str, splits: list) -> None:
        """Fold the histograms of committed survivors into the state; only what is on storage is certified."""
        scanned = self.read(path)
        fresh = scanned.where("_hist IS NOT NULL").select("gkey", F.col("_n").alias("n"), "_hist")
        both = fresh if self.state is None else fresh.unionByName(self.state.select("gkey", "n", "_hist"))
        flat = both.repartition(runtime.shuffle_width(self.spark), "gkey").select("gkey", "n", F.posexplode("_hist").alias("i", "h")).select("gkey", F.when(F.col("i") == 0, F.col("n")).alias("n"), "h.t", "h.c")
        run = Window.partitionBy("gkey").orderBy("t").rangeBetween(Window.unboundedPreceding, 0)
        known = self.sized(flat.withColumn("known", F.sum("c").over(run)))
        cut = known.withColumn("thr", F.min(F.when(F.col("known") >= F.col("_k"), F.col("t"))).over(Window.partitionBy("gkey")))
        inside = F.col("thr").isNull() | (F.col("t") <= F.col("thr"))
        state = cut.groupBy("gkey").agg(F.max("thr").alias("thr"), F.sum("n").alias("n"), F.sort_array(F.collect_list(F.when(inside, F.struct("t", "c")))).alias("_hist"))
        state, where = runtime.stage(state, "board", "none")
        self.paths.append(path)
        self.done += splits
        self.adopt(state, where)

    def adopt(self, state: DataFrame, where: str) -> None:
        self.state = state
        self.states.append(where)
        self.board = self.cuts(state.where("thr IS NOT NULL"), where)
        if self.job:
            runtime.write_text(self.spark, f"{self.job}/manifest-{len(self.states):06d}.json", json.dumps(self.manifest()))

    def manifest(self) -> dict:
        return {"scans": self.paths, "states": self.states, "done": self.done, "trace": self.trace, "spec": repr(self.spec)}

    @classmethod
    def load(cls, table, spec: SynopsisSpec, job: str, **options) -> Coordinator:
        """The job as its last manifest has it, in any process."""
        self = cls(table, spec, job=job, **options)
        names = [n for n in runtime.names_in(self.spark, job) if n.startswith("manifest-") and n.endswith(".json")]
        if not names:
            return self
        m = json.loads(runtime.read_text(self.spark, f"{job}/{names[-1]}"))
        if m["spec"] != repr(spec):
            raise ValueError("the saved job answers another specification")
        self.paths, self.states, self.done, self.trace = m["scans"], m["states"], m["done"], [tuple(x) for x in m["trace"]]
        self.state = self.spark.read.parquet(self.states[-1])
        self.board = self.cuts(self.state.where("thr IS NOT NULL"), self.states[-1])
        return self

    def cuts(self, board: DataFrame, where: str) -> DataFrame:
        """(gkey, thr) for a broadcast: all cuts, or beyond LIMIT those of the groups seen most; other groups keep their tasks' own.

        Boards are stored without compression, so four times their files bounds them in memory; what may be larger is measured.
        """
        if 4 * runtime.bytes_in(self.spark, where) > self.LIMIT and (size := runtime.measure(board.select("gkey", "thr")))[1] > self.LIMIT:
            n, size = size
            board = board.orderBy(F.desc("n"), "gkey").limit(max(1, int(n * (self.LIMIT / size))))
        return F.broadcast(board.select("gkey", "thr"))

    @property
    def scanned(self) -> DataFrame:
        return self.read(*self.paths)

    @property
    def survivors(self) -> DataFrame:
        return self.scanned.where("_n IS NULL").drop("_task", "_local", "_n", "_hist")

    def sized(self, triples: DataFrame) -> DataFrame:
        """Adds _k, how many records a cut must certify."""
        return triples.withColumn("_k", F.lit(self.spec.k))

    def asked(self, rows: DataFrame) -> DataFrame:
        return rows

    def run(self, waves: list[list]) -> Coordinator:
        for w in waves:
            self.wave(w)
        return self

    def run_paced(self, splits: list, first: int, growth: float, budget: int) -> Coordinator:
        """Waves grow while one keeps at most budget rows a split, and halve when one keeps more: cuts come sooner and fewer splits run at once.

        trace holds (splits, kept rows) of each wave.
        """
        rest, size = list(splits), first
        while rest:
            now, rest = rest[:size], rest[size:]
            path = self.scan(now, self.board)
            n = self.read(path).where("_n IS NULL").count()
            self.trace.append((len(now), n))
            self.publish(path, now)
            size = max(1, size // 2) if n > budget * len(now) else max(size + 1, int(size * growth))
        return self

    def run_lanes(self, bundles: list[list], lanes: int, pause=None) -> Coordinator:
        """Lanes take the next bundle with the newest board and publish when done; a straggler delays only itself.

        After each bundle a lane asks pause(self); once it says yes no lane takes another, and the job can be loaded later.
        """
        lock, queue, failed = threading.Lock(), list(bundles), []

        def lane():
            while not failed:
                with lock:
                    if not queue or (pause is not None and self.done and pause(self)):
                        return
                    splits, board = queue.pop(0), self.board
                try:
                    path = self.scan(splits, board)
                    with lock:
                        self.publish(path, splits)
                except BaseException as e:
                    failed.append(e)

        threads = [InheritableThread(target=lane, session=self.spark) for _ in range(lanes)]
        for t in threads:
            t.start()
        for t in threads:
            t.join()
        if failed:
            raise failed[0]
        return self

    def sent(self, leftover: str = "localk") -> DataFrame:
        """What is shuffled for the last rank: survivors under the last board.

        leftover='quota' (samples): of groups that were never coordinated each task sends its drawn share only.
        """
        rows = self.scanned.where("_n IS NULL")
        under = threshold_filter(rows, self.board)
        if leftover == "quota":
            if self.spec.order != "sample":
                raise ValueError("quotas draw a uniform sample")
            scans = None
            for i, path in enumerate(self.paths):  # task numbers are those of a wave
                part = self.read(path).withColumn("_task", F.col("_task") + F.lit(i << 32))
                scans = part if scans is None else scans.unionByName(part)
            flushed = scans.where("_n IS NULL AND _local IS NULL").select("gkey")
            done = self.board.select("gkey")
            rest = scans.join(done, "gkey", "left_anti")
            rest = rest if flushed.isEmpty() else rest.join(flushed.distinct(), "gkey", "left_anti")
            counts = rest.where("_n IS NOT NULL").select("gkey", "_task", F.col("_n").alias("n"))
            drawn, _ = runtime.stage(draw(counts, self.spec.k, self.spec.seed), "draws")
            mine = within_quota(scans.where("_n IS NULL"), drawn)
            others = under.join(F.broadcast(done), "gkey", "left_semi")
            if not flushed.isEmpty():
                others = others.unionByName(under.join(flushed.distinct(), "gkey", "left_semi").join(F.broadcast(done), "gkey", "left_anti"))
            under = others.unionByName(mine)
        return under.drop("_task", "_local", "_n", "_hist")

    def answer(self, leftover: str = "localk") -> DataFrame:
        """Exact over the splits scanned so far: cuts certify k records at or below them."""
        return rank_final(self.sent(leftover), self.spec)

    def uncoordinated(self) -> DataFrame:
        """(gkey, n): groups that no cut was found for, with the rows seen of them."""
        seen = self.scanned.where("_n IS NOT NULL").groupBy("gkey").agg(F.sum("_n").alias("n"))
        return seen.join(self.state.where("thr IS NOT NULL").select("gkey"), "gkey", "left_anti")

    def history(self) -> DataFrame:
        """(step, gkey, thr, known, width): each wave's cut, records certified and the mean width of the bins below it."""
        out = None
        for i, path in enumerate(self.states):
            h = F.col("_hist")
            s = self.spark.read.schema(self.state.schema).parquet(path).where("thr IS NOT NULL").select(
                F.lit(i).alias("step"), "gkey", "thr", F.aggregate(h, F.lit(0).cast("long"), lambda a, x: a + x["c"]).alias("known"),
                ((F.col("thr") - h[0]["t"]) / F.greatest(F.lit(1), F.size(h) - 1)).alias("width"))
            out = s if out is None else out.unionByName(s)
        return out


def coord_lanes(df: DataFrame, spec: SynopsisSpec, split, lanes: int = 3, bundle: int = 2) -> DataFrame:
    table, splits = split_table(df, split)
    return Coordinator(table, spec).run_lanes(bundles(splits, bundle), lanes).answer()


def bundles(splits: list, size: int) -> list[list]:
    """Stitched splits: each bundle is one job of a lane."""
    return [splits[i : i + size] for i in range(0, len(splits), size)]


def late(df: DataFrame, spec: SynopsisSpec, method=localk) -> DataFrame:
    """Run a method on (group, weight, rid) alone and fetch the other columns of the answer by rid."""
    names = dict.fromkeys([c for c in [*spec.group_by, spec.weight, *spec.rid] if isinstance(c, str)])
    got, _ = runtime.sized_broadcast(method(df.select(*names), spec).select(*spec.rid, "rank"), "answer")
    return df.join(got, spec.rid)


def build_index(df: DataFrame, spec: SynopsisSpec) -> str:
    """A layout kept in storage: rows with their rank in the group, in folders by the rank's power of two."""
    path = runtime.new_path(df.sparkSession, "index")
    ranked = spec.weigh(df).withColumn("rank", F.row_number().over(ordered(spec)))
    ranked.withColumn("tier", F.floor(F.log2(F.col("rank").cast("double"))).cast("int")).write.partitionBy("tier").parquet(path)
    return path


def indexed(spark, path: str, k: int) -> DataFrame:
    """The k first of each group from build_index: folders beyond k are not opened, at most 2 k rows a group are read, nothing is shuffled."""
    return spark.read.parquet(path).where((F.col("tier") <= int(np.log2(k))) & (F.col("rank") <= k)).drop("tier")


def regime(df: DataFrame, spec: SynopsisSpec, tasks: int, buffer_records: int) -> dict:
    """Whether local sets pay off (a task scans more than its groups' k records) and fit a task's buffer."""
    n, g, bound = spec.weigh(df).groupBy("gkey").agg(F.count(F.lit(1)).alias("n")).agg(F.sum("n"), F.count(F.lit(1)), F.sum(F.least(F.ceil(F.col("n") / tasks), F.lit(spec.k)))).first()
    return {"rows": n or 0, "groups": g, "per_task": (n or 0) / max(1, tasks), "set_per_task": bound or 0, "pays": (n or 0) / max(1, tasks) > g * spec.k, "fits": (bound or 0) <= buffer_records}


def auto(df: DataFrame, spec: SynopsisSpec, split, buffer_records: int = 400_000) -> DataFrame:
    """localk where the tasks' sets fit their buffers and stay under half of the rows, coord beyond."""
    tasks = max(1, df.rdd.getNumPartitions())
    r = regime(df, spec, tasks, buffer_records)
    return localk(df, spec) if r["fits"] and 2 * tasks * r["set_per_task"] <= r["rows"] else coord(df, spec, split)


def coord(df: DataFrame, spec: SynopsisSpec, split, first: int = 2, growth: float = 3.0, bins: int = 10, leftover: str = "localk") -> DataFrame:
    table, splits = split_table(df, split)
    return Coordinator(table, spec, bins).run(waves_of(splits, first, growth, 7)).answer(leftover)


class TopGroups(Coordinator):
    """Counts every record in the pass that filters it; groups out of the running top r fall under one cut-off."""

    def __init__(self, table, spec, r: int, eps: float, bins: int = 10, **options):
        super().__init__(table, spec, bins, **options)
        self.r, self.eps, self.counts, self.cut = r, eps, None, 1.0

    def kernel(self):
        return buffers.coordinated(self.spec.k, self.bins, self.least, self.max_records, most=4 * self.r, note=self.note)

    def scan(self, splits: list, board: DataFrame | None) -> str:
        """Refused rows reach the counting task as their group only."""
        rows = self.rows_of(splits)
        schema, names = fields_of(rows, buffers.SCAN_FIELDS), rows.columns
        keep = F.lit(True) if self.counts is None else F.col("gkey").isin([g for g, _ in self.top()]) | (F.col("w") <= self.cut)
        if board is not None:
            b = board.select(F.col("gkey").alias("bkey"), "thr")
            rows = rows.join(b, rows.gkey == b.bkey, "left")
            keep = keep & (F.col("thr").isNull() | (F.col("w") <= F.col("thr")))
        narrow = rows.withColumn("_keep", keep).select(*[c if c == "gkey" else F.when(F.col("_keep"), F.col(c)).alias(c) for c in names], "_keep")
        return self.staged(narrow.mapInArrow(self.kernel(), schema))

    def publish(self, path: str, splits: list) -> None:
        own = self.read(path).where("_n IS NOT NULL").groupBy("gkey").agg(F.sum("_n").alias("n"))
        own = own if self.counts is None else own.unionByName(self.counts).groupBy("gkey").agg(F.sum("n").alias("n"))
        self.counts, _ = runtime.stage(own, "counts")
        top = self.top()
        if len(top) == self.r and top[-1][1] >= self.spec.k:
            self.cut = min(self.cut, beta.cutoff(top[-1][1], self.spec.k, self.eps))
        super().publish(path, splits)

    def top(self) -> list[tuple[str, int]]:
        return [tuple(x) for x in self.counts.orderBy(F.desc("n"), "gkey").limit(self.r).collect()]  # r rows

    def sent(self, leftover: str = "localk") -> DataFrame:
        members = [g for g, _ in self.top()]
        return super().sent(leftover).where(F.col("gkey").isin(members))


def topgrp(df: DataFrame, spec: SynopsisSpec, split, r: int, eps: float = 0.01) -> DataFrame:
    if spec.order != "sample":
        raise ValueError("group sizes must be independent of weights: samples only")
    table, splits = split_table(df, split)
    return TopGroups(table, spec, r, eps).run(waves_of(splits, 2, 3.0, 7)).answer()


def topgrp_direct(df: DataFrame, spec: SynopsisSpec, split, r: int) -> DataFrame:
    """The straightforward way: samples of all groups, then those of the r largest."""
    top = sizes(df, spec).orderBy(F.desc("n"), "gkey").limit(r)
    return coord(df, spec, split).join(F.broadcast(top.select("gkey")), "gkey", "left_semi")  # r rows


def topgrp_two_pass(df: DataFrame, spec: SynopsisSpec, r: int) -> DataFrame:
    top = sizes(df, spec).orderBy(F.desc("n"), "gkey").limit(r)
    rows = spec.weigh(df).join(F.broadcast(top.select("gkey")), "gkey", "left_semi")  # r rows
    return rank_final(rows, spec)


def syncmsg(df: DataFrame, spec: SynopsisSpec, site) -> DataFrame:
    """Baseline, replayed group by group in one task as a device of measure: a site sends each record under the cut it knows and waits for the reply. (gkey, w, ref, messages)."""
    k = spec.k
    rows = spec.weigh(df).select("gkey", "w", F.concat_ws("|", *spec.rid).alias("ref"), site.alias("site"))

    def replay(pdfs):
        key, centre, known, messages = None, None, {}, 0

        def result():
            items = centre.items()
            return pd.DataFrame({"gkey": key, "w": [w for w, _ in items], "ref": [r for _, r in items], "messages": messages})

        for pdf in pdfs:
            for g, w, ref, s in zip(pdf["gkey"], pdf["w"], pdf["ref"], pdf["site"], strict=True):
                if g != key:
                    if centre:
                        yield result()
                    key, centre, known, messages = g, kernels.BottomK(k), {}, 0
                if w <= known.get(s, float("inf")):
                    centre.offer(w, ref)
                    known[s] = centre.max()
                    messages += 2
        if centre:
            yield result()

    return rows.repartition(runtime.shuffle_width(df.sparkSession), "gkey").sortWithinPartitions("gkey", "ref").mapInPandas(replay, "gkey string, w double, ref string, messages long")


def multi(df: DataFrame, specs: dict[str, SynopsisSpec]) -> DataFrame:
    """Several groupings in one scan: each narrow row is exploded to its (query, group) keys."""
    ks = {s.k for s in specs.values()}
    parts = []
    for name, s in specs.items():
        keys = F.concat_ws("\x1f", *[F.coalesce(F.col(c).cast("string"), F.lit("\x00")) for c in s.group_by])
        w = F.col(s.weight).cast("double") * (-1 if s.order == "top" else 1)
        parts.append(F.struct(F.lit(name).alias("qid"), keys.alias("gkey"), w.alias("w"), F.lit(s.k).alias("k")))
    rows = df.withColumn("q", F.explode(F.array(*parts))).select("*", "q.*").drop("q")
    rid = next(iter(specs.values())).rid
    by = Window.partitionBy("qid", "gkey").orderBy("w", *rid)
    return rows.withColumn("rank", F.row_number().over(by)).where((F.col("rank") <= max(ks)) & (F.col("rank") <= F.col("k")))
