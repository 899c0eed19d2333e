"""Carriers of the shared cut-off other than waves and lanes, and coordination for other kinds of answer.

live: tasks of one job exchange histograms and cuts with a service on the driver.
rounds: tasks of a barrier stage exchange them with each other at fixed intervals.
A cut that arrives late, or never, is only looser, so all carriers give one answer.
"""

from __future__ import annotations

import json
import secrets
import socket
import socketserver
import threading
import zlib
from collections import Counter
from itertools import islice

import pyarrow as pa
from pyspark import BarrierTaskContext, TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strataset import runtime
from strataset.functions import buffers, kernels
from strataset.methods import synopses
from strataset.model import SynopsisSpec

#: Triples (bound, count, task) that a coordinator in one process may hold; about 200 bytes each.
TRIPLES_LIMIT = 2_000_000


class ThresholdService:
    """Histograms in, cuts out; JSON lines over TCP. Groups are dealt to shards, each under its own lock.

    Lists are kept per task number, so a task that runs again replaces what its first run sent.
    Groups beyond `limit` triples get no cut and fall back to the tasks' own.
    """

    def __init__(self, k: int, host: str, shards: int = 4, limit: int = TRIPLES_LIMIT):
        self.k, self.limit, self.token = k, limit, secrets.token_hex(16)
        self.shards = [({}, threading.Lock()) for _ in range(shards)]
        self.messages = self.triples = self.bytes = 0
        service = self

        class Handler(socketserver.StreamRequestHandler):
            def handle(self):
                for line in self.rfile:
                    said = json.loads(line)
                    if said.get("token") != service.token:
                        return
                    reply = (json.dumps(service.take(said["task"], said["hist"])) + "\n").encode()
                    service.bytes += len(line) + len(reply)
                    self.wfile.write(reply)

        class Server(socketserver.ThreadingTCPServer):
            daemon_threads, allow_reuse_address = True, True

        self.server = Server((host, 0), Handler)
        self.address = (host, self.server.server_address[1])
        threading.Thread(target=self.server.serve_forever, daemon=True).start()

    def take(self, task: int, hist: dict[str, list]) -> dict[str, float]:
        cuts = {}
        for g, h in hist.items():
            lists, lock = self.shards[zlib.crc32(g.encode()) % len(self.shards)]
            with lock:
                if g not in lists and self.triples >= self.limit:
                    continue
                known = lists.setdefault(g, kernels.TripleList())
                before = len(known.rows)
                known.replace(task, [(t, c) for t, c in h])
                known.threshold(self.k)
                self.triples += len(known.rows) - before
                if known.posted < float("inf"):
                    cuts[g] = known.posted
        self.messages += 1
        return cuts

    def close(self) -> None:
        self.server.shutdown()
        self.server.server_close()


class Line:
    """A task's connection; once it fails or is slow the task goes on with its own cuts."""

    def __init__(self, address, token: str, task: int, timeout: float):
        self.token, self.task, self.file = token, task, None
        try:
            self.socket = socket.create_connection(tuple(address), timeout)
            self.file = self.socket.makefile("rwb")
        except OSError:
            pass

    def exchange(self, hist: dict) -> dict[str, float]:
        if self.file is None:
            return {}
        try:
            self.file.write((json.dumps({"token": self.token, "task": self.task, "hist": hist}) + "\n").encode())
            self.file.flush()
            return json.loads(self.file.readline())
        except (OSError, ValueError):
            self.file = None
            return {}


class Batches:
    """When a group is due to publish: after `least` rows of its own, then every five times as many."""

    def __init__(self, least: int):
        self.least, self.fresh, self.published = least, Counter(), set()

    def saw(self, counts: dict[str, int]) -> list[str]:
        self.fresh.update(counts)
        return [g for g in counts if self.fresh[g] >= (5 if g in self.published else 1) * self.least]

    def sent(self, groups) -> None:
        self.published.update(groups)
        for g in groups:
            self.fresh[g] = 0


def own_histograms(manager: buffers.BufferManager, bins: int, least: int, groups=None) -> dict[str, list]:
    """What a task may publish: records held, and those flushed whose metadata lives."""
    names, lists = buffers.packed_histograms(manager.hist_source(), bins, least)
    wanted = None if groups is None else set(groups)
    return {g: [[x["t"], x["c"]] for x in h] for g, h in zip(names, lists.to_pylist(), strict=True) if wanted is None or g in wanted}


def live_cut(k: int, bins: int, address, token: str, update_batch: int, timeout: float, max_records: int = 400_000, max_meta: int = 4_000_000, note=None):
    """mapInArrow: bounded local sets under cuts that fall while the task scans. A group is published after update_batch rows of its own
    at or below its cut, then every fifth of that rate; groups that never have so many are left to the local sets."""

    def run(batches):
        line, manager, due = Line(address, token, TaskContext.get().partitionId(), timeout), buffers.BufferManager(k, max_records, max_meta), Batches(update_batch)
        for b in batches:
            b = buffers.under(b, manager.cuts)
            yield from manager.offer(b)
            ready = due.saw(buffers.tally(pa.Table.from_batches([b])))
            if ready:
                manager.tighten()
                manager.adopt(line.exchange(own_histograms(manager, bins, 1, ready)))
                due.sent(ready)
        manager.tighten()
        if manager.held is not None and due.published:
            manager.adopt(line.exchange(own_histograms(manager, bins, 1, due.published)))
        yield from manager.finish()
        if note is not None:
            note({**manager.counts, "published": len(due.published)})

    return run


def coord_live(df: DataFrame, spec: SynopsisSpec, bins: int = 10, update_batch: int = 28, timeout: float = 2.0, stats: dict | None = None, max_records: int = 400_000, max_meta: int = 4_000_000, note=None) -> DataFrame:
    """One job, no waves. Survivors are staged while the service runs, so the answer does not need it."""
    spark = df.sparkSession
    service = ThresholdService(spec.k, spark.sparkContext.getConf().get("spark.driver.host", "127.0.0.1"))
    try:
        rows = spec.weigh(df)
        kept, _ = runtime.stage(rows.mapInArrow(live_cut(spec.k, bins, service.address, service.token, update_batch, timeout, max_records, max_meta, note), rows.schema), "live")
    finally:
        service.close()
    if stats is not None:
        stats["messages"], stats["bytes"] = service.messages, service.bytes
    return synopses.rank_final(kept, spec)


def rounds_cut(k: int, bins: int, every: int, least: int = 1, max_records: int = 400_000, max_meta: int = 4_000_000):
    """mapInArrow in a barrier stage: after each `every` batches all tasks publish, fold the same lists and prune.

    Sets are bounded: what does not fit its buffer goes on early and still counts. Only groups
    with `least` records in the task and a histogram that changed are told.
    """

    def run(batches):
        ctx, it = BarrierTaskContext.get(), iter(batches)
        manager, lists, told, over = buffers.BufferManager(k, max_records, max_meta), {}, {}, False
        while True:
            fresh = [] if over else list(islice(it, every))
            over = len(fresh) < every
            for b in fresh:
                yield from manager.offer(b)
            manager.tighten()
            mine = own_histograms(manager, bins, least)
            news = {g: h for g, h in mine.items() if told.get(g) != h}
            told.update(news)
            said = [json.loads(x) for x in ctx.allGather(json.dumps({"task": ctx.partitionId(), "over": over, "hist": news}))]
            cuts = {}
            for s in said:
                for g, h in s["hist"].items():
                    lists.setdefault(g, kernels.TripleList()).replace(s["task"], [(t, c) for t, c in h])
                    if lists[g].threshold(k) is not None:
                        cuts[g] = lists[g].posted
            manager.adopt(cuts)
            if all(s["over"] for s in said):
                break
        yield from manager.finish()

    return run


def coord_rounds(df: DataFrame, spec: SynopsisSpec, split, bins: int = 10, every: int = 4) -> DataFrame:
    """Barrier rounds where all tasks fit in the slots at once and their lists in one process; waves otherwise."""
    spark = df.sparkSession
    tasks = df.rdd.getNumPartitions()
    rows = spec.weigh(df)
    groups = rows.agg(F.approx_count_distinct("gkey")).first()[0]
    if tasks > spark.sparkContext.defaultParallelism or groups * bins * tasks > TRIPLES_LIMIT:
        return synopses.coord(df, spec, split, bins=bins)
    kept, _ = runtime.stage(rows.mapInArrow(rounds_cut(spec.k, bins, every), rows.schema, barrier=True), "rounds")
    return synopses.rank_final(kept, spec)


class VaryingK(synopses.Coordinator):
    """k by group: (gkey, own_k), at most spec.k; groups without a row of their own are not asked for."""

    def __init__(self, table, spec, ks: DataFrame, bins: int = 10):
        super().__init__(table, spec, bins, least=1)
        self.ks, _ = runtime.sized_broadcast(ks.select(F.col("gkey").alias("kkey"), F.col("k").alias("own_k")), "ks")

    def asked(self, rows: DataFrame) -> DataFrame:
        return rows.join(self.ks, rows.gkey == self.ks.kkey, "left_semi")

    def sized(self, triples: DataFrame) -> DataFrame:
        return triples.join(self.ks, triples.gkey == self.ks.kkey).withColumnRenamed("own_k", "_k").drop("kkey")

    def answer(self, leftover: str = "localk") -> DataFrame:
        ranked = super().answer(leftover)
        return ranked.join(self.ks, ranked.gkey == self.ks.kkey).where(F.col("rank") <= F.col("own_k")).drop("kkey", "own_k")


def coord_varying_k(df: DataFrame, spec: SynopsisSpec, split, ks: DataFrame, bins: int = 10) -> DataFrame:
    table, splits = synopses.split_table(df, split)
    return VaryingK(table, spec, ks, bins).run(synopses.waves_of(splits, 2, 3.0, 7)).answer()


class WithinPct(synopses.Coordinator):
    """The board holds the least weight plus p per cent of its size; it falls with the minimum (for p up to 100 where weights may be negative).

    No rank follows, so the answer is cut by the state, which has every group. Where a wave's board is too large for a broadcast
    and lacks groups, what its tasks keep meets the whole state in a join, so that no group goes on without its cut.
    """

    def __init__(self, table, spec, p: float):
        super().__init__(table, spec)
        self.p, self.rest = p, None

    def cuts(self, board: DataFrame, where: str) -> DataFrame:
        whole = board.select("gkey", "thr")
        self.rest = None if runtime.measure(whole)[1] <= self.LIMIT else whole
        return F.broadcast(whole) if self.rest is None else super().cuts(board, where)

    def scan(self, splits: list, board: DataFrame | None) -> str:
        rows = synopses.threshold_filter(self.rows_of(splits), board)
        kept = rows.mapInArrow(kernels.local_pct(self.p), rows.schema)
        return self.staged(synopses.threshold_filter(kept, self.rest))

    def publish(self, path: str, splits: list) -> None:
        kept = self.read(path)
        new = kept.groupBy("gkey").agg(F.min("w").alias("m"), F.count(F.lit(1)).alias("n")).select("gkey", (F.col("m") + F.abs("m") * self.p / 100).alias("thr"), "n")
        if self.state is not None:
            new = new.unionByName(self.state).groupBy("gkey").agg(F.min("thr").alias("thr"), F.sum("n").alias("n"))
        self.paths.append(path)
        self.done += splits
        self.adopt(*runtime.stage(new, "board", "none"))

    def answer(self, leftover: str = "localk") -> DataFrame:
        return synopses.threshold_filter(self.scanned, self.board if self.rest is None else self.rest)


def coord_within_pct(df: DataFrame, spec: SynopsisSpec, split, p: float) -> DataFrame:
    if p > 100 and spec.weigh(df).where("w < 0").limit(1).count():
        raise ValueError("p above 100 needs weights that are not negative")
    table, splits = synopses.split_table(df, split)
    return WithinPct(table, spec, p).run(synopses.waves_of(splits, 2, 3.0, 7)).answer()
