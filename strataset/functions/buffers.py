"""A task's two buffers: whole records, and weights of the records already flushed.

When records fill their buffer, the largest groups are flushed first; their weights
stay as metadata, so later records are still cut against them and histograms still
count them. When metadata fill theirs, groups lose their metadata at random;
keep_threshold decides whether the last cut outlives it. Both only change how many
records are sent, never the answer.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa

from strataset.functions import kernels

NARROW = pa.schema([("gkey", pa.string()), ("w", pa.float64())])
#: Columns that a coordinated scan adds. Records carry _task and _local (their rank in the task's set, null
#: if flushed early); the one summary row of each group and task carries _n (rows seen) and its histogram.
SCAN_FIELDS = "_task long, _local int, _n long, _hist array<struct<t:double,c:long>>"


def codes_of(t: pa.Table) -> tuple[np.ndarray, pa.Array]:
    """(code of each row, names by code) of gkey."""
    g = t.column("gkey").combine_chunks().dictionary_encode()
    g = g.chunk(0) if isinstance(g, pa.ChunkedArray) else g
    return g.indices.to_numpy(zero_copy_only=False), g.dictionary


def tally(t: pa.Table) -> dict[str, int]:
    """Rows of each group."""
    if not t.num_rows:
        return {}
    codes, names = codes_of(t)
    return dict(zip(names.to_pylist(), np.bincount(codes, minlength=len(names)).tolist(), strict=True))


def under(t, cuts: dict[str, float]):
    """Rows of an Arrow batch or table at or below the cut of their group."""
    if not cuts or not t.num_rows:
        return t
    table = pa.Table.from_batches([t]) if isinstance(t, pa.RecordBatch) else t
    codes, names = codes_of(table)
    limit = np.array([cuts.get(g, np.inf) for g in names.to_pylist()])[codes]
    return t.filter(pa.array(table.column("w").to_numpy() <= limit))


class BufferManager:
    def __init__(self, k: int, max_records: int, max_meta: int, keep_threshold: bool = True, seed: int = 0):
        self.k, self.max_records, self.max_meta, self.keep_threshold = k, max_records, max_meta, keep_threshold
        self.rng, self.held = np.random.default_rng(seed), None
        self.meta = NARROW.empty_table()
        self.cuts: dict[str, float] = {}
        self.flushed: set[str] = set()
        self.counts: Counter = Counter()

    def offer(self, batch: pa.RecordBatch):
        """Take a batch; yields what has to leave early."""
        new = under(pa.Table.from_batches([batch]), self.cuts)
        self.counts["seen"] += batch.num_rows
        self.counts["refused"] += batch.num_rows - new.num_rows
        self.held = new if self.held is None else pa.concat_tables([self.held, new])
        self.counts["peak"] = max(self.counts["peak"], self.held.num_rows)
        if self.held.num_rows > self.max_records:
            self.tighten()
            if self.held.num_rows > self.max_records:
                yield from self.spill_records().to_batches()
                self.spill_meta()

    def finish(self):
        if self.held is not None:
            self.tighten()
            yield from self.held.to_batches()

    def hist_source(self) -> pa.Table:
        """(gkey, w) that a histogram may count: records held, and records flushed whose metadata lives."""
        held = NARROW.empty_table() if self.held is None else self.held.select(["gkey", "w"]).cast(NARROW)
        return pa.concat_tables([held, self.meta]).combine_chunks()

    def tighten(self) -> None:
        """Cut each group at its k-th lowest weight, held or flushed."""
        if self.held is None:
            return
        both = self.hist_source()
        if not both.num_rows:
            return
        order, gs, ws, start = kernels.by_group(both)
        kth = np.minimum(start + self.k - 1, len(gs) - 1)
        whole = (start + self.k <= len(gs)) & (gs[kth] == gs)
        keep = np.empty(len(gs), bool)
        keep[order] = ~whole | (ws <= ws[kth])
        heads = np.flatnonzero(whole & (start == np.arange(len(gs))))
        for g, cut in zip(both.column("gkey").take(pa.array(order[heads])).to_pylist(), ws[kth[heads]].tolist(), strict=True):
            if cut < self.cuts.get(g, np.inf):
                self.cuts[g] = cut
        n = self.held.num_rows
        self.held = self.held.filter(pa.array(keep[:n])).combine_chunks()
        self.meta = self.meta.filter(pa.array(keep[n:])).combine_chunks()

    def adopt(self, cuts: dict[str, float]) -> None:
        """Cuts from elsewhere; one that is looser than the task's own is ignored."""
        for g, cut in cuts.items():
            if cut < self.cuts.get(g, np.inf):
                self.cuts[g] = cut
        if self.held is not None:
            self.held = under(self.held, self.cuts)
        self.meta = under(self.meta, self.cuts)

    def spill_records(self) -> pa.Table:
        codes, names = codes_of(self.held)
        sizes = np.bincount(codes, minlength=len(names))
        largest = np.argsort(-sizes, kind="stable")
        before = np.cumsum(sizes[largest]) - sizes[largest]
        chosen = np.zeros(len(names), bool)
        chosen[largest[before * 2 < self.held.num_rows]] = True
        out = chosen[codes]
        gone = self.held.filter(pa.array(out))
        self.flushed.update(names.filter(pa.array(chosen)).to_pylist())
        self.meta = pa.concat_tables([self.meta, gone.select(["gkey", "w"]).cast(NARROW)])
        self.held = self.held.filter(pa.array(~out))
        self.counts["spills"] += 1
        self.counts["spilled"] += gone.num_rows
        return gone

    def spill_meta(self) -> None:
        if self.meta.num_rows <= self.max_meta:
            return
        codes, names = codes_of(self.meta)
        sizes = np.bincount(codes, minlength=len(names))
        order = self.rng.permutation(len(names))
        excess = self.meta.num_rows - self.max_meta
        lost = order[np.cumsum(sizes[order]) - sizes[order] < excess]
        gone = np.zeros(len(names), bool)
        gone[lost] = True
        self.meta = self.meta.filter(pa.array(~gone[codes]))
        self.counts["meta_drops"] += len(lost)
        if not self.keep_threshold:
            for g in names.take(pa.array(lost)).to_pylist():
                self.cuts.pop(g, None)


def buffered_cut(k: int, max_records: int, max_meta: int, keep_threshold: bool = True):
    """mapInArrow: local sets in bounded buffers. Columns gkey, w are read by name."""

    def run(batches):
        manager = BufferManager(k, max_records, max_meta, keep_threshold)
        for b in batches:
            yield from manager.offer(b)
        yield from manager.finish()

    return run


def packed_histograms(t: pa.Table, bins: int, least: int = 1) -> tuple[list[str], pa.Array]:
    """(group, list of (t, c)) of the groups with at least `least` weights: near-equi-depth bins, bounds from the data."""
    kind = pa.list_(pa.struct([("t", pa.float64()), ("c", pa.int64())]))
    if not t.num_rows:
        return [], pa.array([], kind)
    order, _, ws, start = kernels.by_group(t)
    at = np.arange(len(ws))
    heads = np.flatnonzero(start == at)
    sizes = np.diff(np.append(heads, len(ws)))
    n = np.repeat(sizes, sizes)
    inside = at - start
    step = -(-n // bins)
    ends = np.flatnonzero((((inside + 1) % step == 0) | (inside + 1 == n)) & (n >= least))
    shown = np.flatnonzero(sizes >= least)
    each = np.bincount(np.repeat(np.arange(len(heads)), sizes)[ends], minlength=len(heads))[shown]
    values = pa.StructArray.from_arrays([pa.array(ws[ends]), pa.array((inside[ends] % step[ends]) + 1, pa.int64())], names=["t", "c"])
    lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(each))), pa.int32()), values)
    return t.column("gkey").take(pa.array(order[heads[shown]])).to_pylist(), lists


class Emitter:
    """Record batches of a scan with SCAN_FIELDS added."""

    def __init__(self, schema: pa.Schema, task: int):
        self.schema, self.task = schema, task
        self.hist_type = pa.list_(pa.struct([("t", pa.float64()), ("c", pa.int64())]))

    def records(self, t: pa.Table, local: np.ndarray | None):
        n = t.num_rows
        rank = pa.nulls(n, pa.int32()) if local is None else pa.array(local.astype(np.int32))
        cols = [*t.columns, pa.array(np.full(n, self.task, np.int64)), rank, pa.nulls(n, pa.int64()), pa.nulls(n, self.hist_type)]
        return pa.table(cols, names=[*t.column_names, "_task", "_local", "_n", "_hist"]).to_batches()

    def summary(self, names: list[str], n: list[int], hist: pa.Array):
        m = len(names)
        cols = [pa.array(names, pa.string()) if f.name == "gkey" else pa.nulls(m, f.type) for f in self.schema]
        return pa.table([*cols, pa.array(np.full(m, self.task, np.int64)), pa.nulls(m, pa.int32()), pa.array(n, pa.int64()), hist], names=[*self.schema.names, "_task", "_local", "_n", "_hist"]).to_batches()


def local_ranks(t: pa.Table) -> np.ndarray:
    """Rank of each row by w among the rows of its group."""
    order, _, _, start = kernels.by_group(t)
    out = np.empty(len(order), np.int64)
    out[order] = np.arange(len(order)) - start + 1
    return out


def coordinated(k: int, bins: int, least: int, max_records: int = 400_000, max_meta: int = 4_000_000, most: int | None = None, note=None):
    """mapInArrow of a coordinated scan: one pass gives the task's sets, what it saw of each group, and histograms.

    A group publishes a histogram only with `least` records here; most: only the `most` largest groups publish.
    A boolean column _keep, where there is one, tells rows that are only counted.
    note: called with the buffers' counters when the task ends.
    """

    def run(batches):
        from pyspark import TaskContext

        manager, seen, out = BufferManager(k, max_records, max_meta), Counter(), None
        for b in batches:
            t = pa.Table.from_batches([b])
            seen.update(tally(t.select(["gkey"])))
            if "_keep" in t.column_names:
                t = t.filter(t.column("_keep")).drop_columns(["_keep"])
            if out is None:
                out = Emitter(t.schema, TaskContext.get().partitionId())
            for part in t.combine_chunks().to_batches():
                for early in manager.offer(part):
                    yield from out.records(pa.Table.from_batches([early]), None)
        if out is None:
            return
        manager.tighten()
        if manager.held is not None and manager.held.num_rows:
            ranks = local_ranks(manager.held)
            if manager.flushed:  # the rank of a group that was flushed in part is not known
                ranks = pa.array(ranks.astype(np.int32), mask=np.array([g in manager.flushed for g in manager.held.column("gkey").to_pylist()])).to_numpy(zero_copy_only=False)
                known = ~np.isnan(ranks)
                yield from out.records(manager.held.filter(pa.array(known)), ranks[known])
                yield from out.records(manager.held.filter(pa.array(~known)), None)
            else:
                yield from out.records(manager.held, ranks)
        names, lists = packed_histograms(manager.hist_source(), bins, least)
        at = {g: i for i, g in enumerate(names)}
        if most is not None:
            big = {g for g, _ in seen.most_common(most)}
            at = {g: i for g, i in at.items() if g in big}
        groups = list(seen)
        hist = lists.take(pa.array([at.get(g) for g in groups], pa.int64())) if groups else lists
        yield from out.summary(groups, [seen[g] for g in groups], hist)
        if note is not None:
            note({**manager.counts, "groups": len(seen), "sent": manager.counts["spilled"] + (manager.held.num_rows if manager.held is not None else 0)})

    return run


def quota_sets(k: int, max_records: int = 400_000):
    """mapInArrow: the task's k lowest of each group with their local rank, and a count of all rows of the group.

    When the sets pass max_records they are handed on under a number of their own, as a task of that size would.
    """

    def run(batches):
        from pyspark import TaskContext

        held, seen, turn, out = None, Counter(), 0, None
        task = TaskContext.get().partitionId()

        def hand_on():
            part = Emitter(held.schema, task * (1 << 20) + turn)
            yield from part.records(held, local_ranks(held))
            yield from part.summary(list(seen), list(seen.values()), pa.nulls(len(seen), out))

        for b in batches:
            t = pa.Table.from_batches([b])
            out = pa.list_(pa.struct([("t", pa.float64()), ("c", pa.int64())]))
            seen.update(tally(t))
            held = t if held is None else pa.concat_tables([held, t])
            if held.num_rows > max_records:
                held = lowest(held, k)
                if held.num_rows > max_records // 2:
                    yield from hand_on()
                    held, seen, turn = None, Counter(), turn + 1
        if held is not None and held.num_rows:
            held = lowest(held, k)
            yield from hand_on()

    return run


def lowest(t: pa.Table, k: int) -> pa.Table:
    """Exactly the k lowest of each group."""
    t = t.combine_chunks()
    return t.filter(pa.array(local_ranks(t) <= k))


class GroupCache:
    """Counts per group in a task for at most max_groups groups; the least frequent leave first, and partial counts add up later."""

    def __init__(self, max_groups: int):
        self.max_groups, self.counts = max_groups, Counter()

    def add(self, keys) -> list[tuple[str, int]]:
        self.counts.update(keys)
        if len(self.counts) <= self.max_groups:
            return []
        gone = self.counts.most_common()[self.max_groups // 2 :]
        for g, _ in gone:
            del self.counts[g]
        return gone


def cached_counts(max_groups: int):
    """mapInArrow over gkey: partial (gkey, n)."""

    def run(batches):
        cache = GroupCache(max_groups)
        for b in batches:
            gone = cache.add(b.column(0).to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array([g for g, _ in gone], pa.string()), pa.array([n for _, n in gone], pa.int64())], names=["gkey", "n"])
        rest = list(cache.counts.items())
        yield pa.RecordBatch.from_arrays([pa.array([g for g, _ in rest], pa.string()), pa.array([n for _, n in rest], pa.int64())], names=["gkey", "n"])

    return run
