"""Suffix-array dedup of repeated byte strings by threshold-bounded interval expansion.

Every byte covered by a string of ``length`` bytes that also starts earlier is
removed. Each window of that length is assigned to the least hash among its short
grams (its anchor), so equal windows have equal anchors; runs of windows with one
anchor form a unit of text. Units whose anchor occurs once are dropped; the others
meet by anchor, and blocks of them are sorted into a Burrows-Wheeler transform. A
breadth-first backward extension splits its intervals one character deeper at a
time, which derives the common-prefix values in increasing order, and stops at
``length``: rows never split share a string of that length, and all but the
earliest of them are marked. Equal units enter a block once.

An anchor with more than UNITS distinct units is dealt again, by the whole window,
so no block is unbounded and no row is dropped.

Defined cases: null texts are empty; texts under ``length`` bytes lose nothing;
of equal texts the smallest doc_id stays; rows that repeat a doc_id are one
document judged by their common text (the least, if texts differ);
rows with a null doc_id are left out;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strataset import runtime

GRAM = 20
SLICE = 1 << 22
UNITS = 20_000
BLOCK = 1 << 20
#: Files that laying out texts may write.
FILES = 100_000
ANCHORS = "key long, doc_id long, run long"  # run: (first window << 7 | number of windows), negative where the key is known to repeat
UNIT = "key long, unit binary, doc_id long, lo long, n int"


def gram_hashes(data: np.ndarray, gram: int) -> np.ndarray:
    """A 64-bit hash of the gram starting at each byte, by doubling."""
    mult = np.uint64(0x9E3779B97F4A7C15)
    power, width, parts = data.astype(np.uint64) + np.uint64(1), 1, []
    rest = gram
    while rest:
        if rest & 1:
            parts.append((width, power))
        rest >>= 1
        if rest:
            mixed = power ^ (power >> np.uint64(29))
            power = mixed[:-width] * mult + mixed[width:] * np.uint64(0xD6E8FEB86659FD93)
            width *= 2
    total, at, n = np.zeros(len(data) - gram + 1, np.uint64), 0, len(data) - gram + 1
    for w, p in parts:
        total = (total ^ (total >> np.uint64(31))) * mult + p[at : at + n]
        at += w
    total ^= total >> np.uint64(32)
    total *= np.uint64(0xD6E8FEB86659FD93)
    return total ^ (total >> np.uint64(29))


def anchor_runs(data: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(anchor hash, first window, number of windows) of each run of windows with one anchor, left to right."""
    if len(data) < length:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    h = gram_hashes(data, gram)
    bits = np.uint64(23)  # positions within a slice; the leftmost of equal hashes wins
    key = (h & ~((np.uint64(1) << bits) - np.uint64(1))) | np.arange(len(h), dtype=np.uint64)
    left, width, need = key, 1, length - gram + 1
    while width * 2 <= need:
        left = np.minimum(left[:-width], left[width:])
        width *= 2
    if need > width:
        left = np.minimum(left[: len(left) - (need - width)], left[need - width :])
    at = (left & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    first = np.concatenate(([0], np.flatnonzero(np.diff(at)) + 1))
    return h[at[first]], first, np.diff(np.concatenate((first, [len(at)])))


def slices(data: bytes, length: int):
    for at in range(0, max(1, len(data) - length + 1), SLICE):
        yield at, data[at : at + SLICE + length - 1]


def mixed(*parts: np.ndarray) -> np.ndarray:
    out = np.zeros(len(parts[0]), np.uint64)
    for p in parts:
        out = (out ^ p.astype(np.int64).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return out.view(np.int64)


def find_anchors(length: int, gram: int):
    """Anchors by key. A key met twice in a batch is known to repeat: its rows are negative and may go anywhere, and one witness (0 windows) goes by key."""

    def run(batches):
        for b in batches:
            keys, ids, runs = [], [], []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                for at, part in slices((text or "").encode(), length):
                    k, lo, n = anchor_runs(np.frombuffer(part, np.uint8), length, gram)
                    keys.append(k)
                    runs.append((lo + at) << 7 | n)
                    ids.append(np.full(len(k), doc_id, np.int64))
            if keys:
                key, doc, packed = np.concatenate(keys).view(np.int64), np.concatenate(ids), np.concatenate(runs)
                order = np.argsort(key)
                same = key[order][1:] == key[order][:-1]
                again = np.concatenate(([False], same))
                sure = np.empty(len(key), bool)
                sure[order] = again | np.concatenate((same, [False]))
                one = order[sure[order] & ~again]
                cols = (np.concatenate((key, key[one])), np.concatenate((doc, doc[one])), np.concatenate((np.where(sure, -packed, packed), np.zeros(len(one), np.int64))))
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["key", "doc_id", "run"])

    return run


def repeated(batches):
    """Rows sorted by key: those whose key occurs more than once, here or, where negative, elsewhere."""
    held: list[np.ndarray] | None = None

    def out(cols, keep):
        key, doc, packed = (c[keep] for c in cols)
        packed = np.abs(packed)
        return pa.RecordBatch.from_arrays([pa.array(key), pa.array(doc), pa.array(packed >> 7), pa.array((packed & 127).astype(np.int32))], names=["key", "doc_id", "lo", "n"])

    for b in batches:
        cols = [c.to_numpy() for c in b.columns]
        if held is not None:
            cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
        key, _, packed = cols
        if not len(key):
            continue
        same = np.diff(key) == 0
        keep = np.concatenate((same, [False])) | np.concatenate(([False], same))
        keep = (packed < 0) | (keep & (packed > 0))
        # the last two rows of a run stay back: they tell whether the next batch goes on with it
        cut = len(key) - (2 if len(same) and same[-1] else 1)
        yield out([c[:cut] for c in cols], keep[:cut])
        held = [c[cut:] for c in cols]
    if held is not None:
        yield out(held, (held[2] < 0) | ((len(held[0]) > 1) & (held[2] > 0)))


def rows_of(column: pa.ListArray, *fields: str) -> tuple[list[int], list[list[int]]]:
    """Offsets and flat fields of a list of structs."""
    return column.offsets.to_pylist(), [column.values.field(f).to_pylist() for f in fields]


def cut_units(length: int):
    """(doc_id, text, runs) -> the texts of the units. Later equal units of a batch go without their text: all of their windows also start in the first."""

    def run(batches):
        for b in batches:
            keys, units, ids, los, ns, first = [], [], [], [], [], {}
            flat = list(zip(*rows_of(b.column(2), "key", "lo", "n")[1], strict=True))
            ends = rows_of(b.column(2))[0]
            for doc_id, text, first_run, last_run in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), ends, ends[1:], strict=False):
                runs, data = flat[first_run:last_run], (text or "").encode()
                for key, lo, n in runs:
                    n += length - 1
                    unit, me = data[lo : lo + n], len(keys)
                    was = first.setdefault((key, unit), me)
                    late = me
                    if was != me and (doc_id, lo) < (ids[was], los[was]):
                        first[key, unit], late = me, was
                    for c, x in zip((keys, units, ids, los, ns), (key, unit, doc_id, lo, n), strict=True):
                        c.append(x)
                    if was != me:
                        units[late] = None
            key, doc, lo = (np.array(x, np.int64) for x in (keys, ids, los))
            spare = np.array([u is None for u in units], bool)
            yield pa.RecordBatch.from_arrays([pa.array(np.where(spare, mixed(key, doc, lo), key) if len(key) else key), pa.array(units, pa.binary()), pa.array(doc), pa.array(lo), pa.array(ns, pa.int32())], names=["key", "unit", "doc_id", "lo", "n"])

    return run


def sort_rotations(data: np.ndarray, depth: int) -> np.ndarray:
    """Positions in the order of their next `depth` bytes (at least), by doubling; only ties are sorted again."""
    n = len(data)
    ring = np.concatenate((data, data[:8])) if n >= 8 else np.resize(data, n + 8)
    key = np.zeros(n, np.uint64)
    for i in range(8):
        key = (key << np.uint64(8)) | ring[i : i + n]
    order = np.argsort(key)
    s = key[order]
    rank = np.empty(n, np.int64)  # row at which a position's group of ties begins
    head = np.concatenate(([True], s[1:] != s[:-1]))
    rank[order] = np.maximum.accumulate(np.where(head, np.arange(n), 0))
    width = 8
    while width < depth:
        tied = np.flatnonzero(~(head & np.append(head[1:], True)))
        if not len(tied):
            break
        at = order[tied]
        key = (rank[at] << 32) | rank[(at + width) % n]
        by = np.argsort(key)
        at, key = at[by], key[by]
        order[tied] = at
        split = np.concatenate(([True], key[1:] != key[:-1]))
        head[tied] = split
        rank[at] = np.maximum.accumulate(np.where(split, tied, 0))
        width *= 2
    return order


def spread(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """All rows of the given intervals."""
    sizes = ends - starts
    return np.repeat(starts - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes) + np.arange(sizes.sum())


def shared_classes(data: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(order, boundary): sorted positions, and where a row's common prefix with the one above is shorter than length."""
    order = sort_rotations(data, length)
    n = len(data)
    bwt = data[order - 1]
    back = np.argsort(bwt, kind="stable")  # row of cW -> row of W
    extend = np.empty(n, np.int64)  # row of W -> row of cW: the extension by c, backwards
    extend[back] = np.arange(n)
    first = bwt[back]
    boundary = np.concatenate(([True], first[1:] != first[:-1]))
    head = np.maximum.accumulate(np.where(boundary, np.arange(n), 0))  # of each row's interval
    end = np.zeros(n, np.int64)  # by head
    heads = np.flatnonzero(boundary)
    end[heads] = np.append(heads[1:], n)
    frontier = np.arange(n)  # rows of the intervals split last
    for _ in range(1, length):  # boundaries found in a round have a common prefix of that many bytes
        row = extend[frontier]
        inner = ~boundary[row]
        row, come = row[inner], frontier[inner]
        new = row[head[back[row - 1]] != head[come]]
        if not len(new):
            break
        split = np.unique(head[new])
        boundary[new] = True
        frontier = spread(split, end[split])
        mark = boundary[frontier]
        head[frontier] = np.maximum.accumulate(np.where(mark, frontier, 0))
        heads, last = frontier[mark], end[split]
        end[heads] = np.append(heads[1:], n)
        end[heads[np.searchsorted(heads, last) - 1]] = last
    return order, boundary


def later_copies(units: list[bytes], ids: list[int], los: list[int], length: int) -> tuple[list[int], list[int], list[int]]:
    """(doc_id, from, to) of the spans whose windows also start earlier in some unit."""
    sizes = np.array([len(u) for u in units])
    data = np.frombuffer(b"".join(units), np.uint8)
    start = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    inside = np.arange(len(data)) - np.repeat(start, sizes)
    valid = inside < np.repeat(sizes - length + 1, sizes)
    order, boundary = shared_classes(data, length)
    doc, at = np.repeat(np.array(ids, np.int64), sizes), np.repeat(np.array(los, np.int64), sizes) + inside
    v = np.flatnonzero(valid)
    place = np.full(len(data), np.iinfo(np.int64).max)
    place[v[np.lexsort((at[v], doc[v]))]] = np.arange(len(v))
    heads = np.flatnonzero(boundary)
    least = np.minimum.reduceat(place[order], heads)
    late = np.zeros(len(data), bool)
    late[order] = place[order] > np.repeat(least, np.diff(np.concatenate((heads, [len(data)]))))
    late &= valid
    p = np.flatnonzero(late)
    if not len(p):
        return [], [], []
    cut = np.flatnonzero((np.diff(p) != 1) | (inside[p[1:]] == 0)) + 1
    a, b = p[np.concatenate(([0], cut))], p[np.concatenate((cut - 1, [len(p) - 1]))]
    return doc[a].tolist(), at[a].tolist(), (at[b] + length).tolist()


def expand(length: int, most: int | None):
    """Rows sorted by (key, unit, doc_id, lo) -> spans (doc_id, a, b, null), or units of crowded keys."""

    def run(batches):
        spans: tuple[list, list, list] = ([], [], [])
        block: tuple[list, list, list] = ([], [], [])
        crowd: list[tuple[int, bytes, int, int]] = []
        mine: list[tuple[bytes, int, int]] = []
        key, last, size, crowded = None, None, 0, False

        def flush():
            nonlocal size
            if len(block[0]) > 1:
                for col, more in zip(spans, later_copies(*block, length), strict=True):
                    col.extend(more)
            for c in block:
                c.clear()
            size = 0

        def close():
            """The key's distinct units join the block."""
            nonlocal size
            if len(mine) > 1:  # no two windows of one unit are equal: they would have another anchor
                for u in mine:
                    for c, x in zip(block, u, strict=True):
                        c.append(x)
                    size += len(u[0])
            mine.clear()
            if size >= BLOCK:
                flush()

        def out():
            n, m = len(spans[0]), len(crowd)
            got = pa.RecordBatch.from_arrays([pa.array(spans[0] + [c[1] for c in crowd], pa.int64()), pa.array(spans[1] + [c[2] for c in crowd], pa.int64()), pa.array(spans[2] + [None] * m, pa.int64()), pa.array([None] * n + [c[0] for c in crowd], pa.binary())], names=["doc_id", "a", "b", "unit"])
            for c in spans:
                c.clear()
            crowd.clear()
            return got

        for b in batches:
            bare = b.column(1).is_null()
            if bare.true_count:
                r = b.filter(bare)
                doc, lo = r.column(2), r.column(3).to_numpy()
                yield pa.RecordBatch.from_arrays([doc, pa.array(lo), pa.array(lo + r.column(4).to_numpy()), pa.nulls(len(doc), pa.binary())], names=["doc_id", "a", "b", "unit"])
                b = b.filter(pc.invert(bare))
            for k, unit, doc_id, lo in zip(*[b.column(i).to_pylist() for i in range(4)], strict=True):
                if k != key:
                    close()
                    key, last, crowded = k, None, False
                if unit == last:  # every window of it also starts in the first unit of its kind
                    for c, x in zip(spans, (doc_id, lo, lo + len(unit)), strict=True):
                        c.append(x)
                    continue
                last = unit
                if crowded:
                    crowd.append((unit, doc_id, lo))
                else:
                    mine.append((unit, doc_id, lo))
                    if most and len(mine) > most:
                        crowd.extend(mine)
                        mine.clear()
                        crowded = True
            if len(spans[0]) + len(crowd) > 20_000:
                yield out()
        close()
        flush()
        yield out()

    return run


def single_windows(length: int):
    """Units of crowded keys -> one unit per window, keyed by its bytes."""

    def run(batches):
        for b in batches:
            rows = [(u[i : i + length], d, lo + i) for u, d, lo in zip(*[b.column(i).to_pylist() for i in (0, 1, 2)], strict=True) for i in range(len(u) - length + 1)]
            keys = [int.from_bytes(hashlib.blake2b(r[0], digest_size=8).digest(), "little", signed=True) for r in rows]
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array([r[0] for r in rows], pa.binary()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64()), pa.array([length] * len(rows), pa.int32())], names=["key", "unit", "doc_id", "lo", "n"])

    return run


def merged(a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
    """Maximal runs of the given spans."""
    if not len(a):
        return []
    order = np.argsort(a, kind="stable")
    a, reach = a[order], np.maximum.accumulate(b[order])
    head = np.concatenate(([True], a[1:] > reach[:-1]))
    last = np.append(np.flatnonzero(head)[1:] - 1, len(a) - 1)
    return list(zip(a[head].tolist(), reach[last].tolist(), strict=True))


def remove(batches):
    for b in batches:
        out: list[list] = [[], [], [], [], []]
        ends, (lo, hi) = b.column(2).offsets.to_pylist(), (b.column(2).values.field(f).to_numpy() for f in ("a", "b"))
        for i, (doc_id, text) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)):
            data, at, kept = (text or "").encode(), 0, []
            runs = merged(lo[ends[i] : ends[i + 1]], hi[ends[i] : ends[i + 1]])
            for x, y in runs:
                kept.append(data[at:x])
                at = y
            rest = b"".join([*kept, data[at:]])
            for c, x in zip(out, (doc_id, len(data), len(data) - len(rest), len(runs), rest), strict=True):
                c.append(x)
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])


def deduplicate(docs: DataFrame, length: int = 100, gram: int = GRAM, units: int = UNITS) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (the remaining bytes) for every document."""
    if not gram < length < gram + 127:
        raise ValueError("length must exceed gram by 1 to 126")
    spark = docs.sparkSession
    width = runtime.shuffle_width(spark)
    table, path = f"texts_{runtime.new_path(spark, 'x')[-32:]}", runtime.new_path(spark, "texts")
    source = docs.select(F.col("doc_id").cast("long"), "text").where("doc_id IS NOT NULL")
    again, _ = runtime.stage(source.groupBy("doc_id").count().where("count > 1").select("doc_id"), "again")
    if not again.isEmpty():  # repeated ids are rare; only their rows are grouped
        one = source.join(again, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
        source = source.join(again, "doc_id", "left_anti").unionByName(one)
    # Texts are laid out by doc_id once, so that neither of the two joins below moves them again. A task writes a file a
    # bucket: where that would be too many files, rows are dealt by doc_id first, and a task has one bucket.
    dealt = source.repartition(width, "doc_id") if width * source.rdd.getNumPartitions() > FILES else source
    dealt.write.bucketBy(width, "doc_id").option("path", path).option("compression", "zstd").format("parquet").saveAsTable(table)
    texts = spark.table(table)
    spark.sql(f"DROP TABLE {table}")  # the name only: its files stay, and the plan has them
    anchors = source.mapInArrow(runtime.trimmed(find_anchors(length, gram)), ANCHORS)
    deal = F.when(F.col("run") < 0, F.xxhash64("key", "doc_id", "run")).otherwise(F.col("key"))
    shared = anchors.repartition(width, deal).sortWithinPartitions("key").mapInArrow(runtime.trimmed(repeated), "key long, doc_id long, lo long, n int")
    runs = shared.groupBy("doc_id").agg(F.collect_list(F.struct("key", "lo", "n")).alias("runs"))  # at most one document's runs
    parts = texts.join(runs.hint("shuffle_hash"), "doc_id").select("doc_id", "text", "runs").mapInArrow(runtime.trimmed(cut_units(length)), UNIT)
    order = ["key", "unit", "doc_id", "lo"]
    got, got_path = runtime.stage(parts.repartition(width, "key").sortWithinPartitions(*order).mapInArrow(runtime.trimmed(expand(length, units)), "doc_id long, a long, b long, unit binary"), "spans")
    spans = got.where("b IS NOT NULL").select("doc_id", "a", "b")
    crowd = got.where("b IS NULL").select("unit", "doc_id", F.col("a").alias("lo"))
    if not crowd.isEmpty():
        windows = crowd.mapInArrow(runtime.trimmed(single_windows(length)), UNIT).repartition(width, "key").sortWithinPartitions(*order)
        spans = spans.unionByName(windows.mapInArrow(runtime.trimmed(expand(length, None)), "doc_id long, a long, b long, unit binary").where("b IS NOT NULL").select("doc_id", "a", "b"))
    marks = spans.groupBy("doc_id").agg(F.collect_list(F.struct("a", "b")).alias("spans"))
    return texts.join(marks.hint("shuffle_hash"), "doc_id", "left").select("doc_id", "text", "spans").mapInArrow(runtime.trimmed(remove), "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")
