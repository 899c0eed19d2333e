"""SimHash near-duplicates by a segment-popcount embedding.

A 64-bit fingerprint is mapped to the bit counts of its 32 two-bit segments. The
Manhattan distance of two count vectors never exceeds the Hamming distance of
the fingerprints, so within distance 4 one half of the vector differs by at most
2, and two points at distance 2 on the integer grid have a common neighbour at
distance 1. The range join is therefore an equi-join: each distinct fingerprint
visits the grid cells within 1 of either half. Meeting fingerprints are verified
exactly. A cell's fingerprints give a spanning forest, never all pairs; a cell
with more than CELL members is divided again by exact bands of the bits.
Components come from links that are contracted round by round over staged tables.

Defined cases: null and empty texts have fingerprint zero and link like any
other; equal texts share a fingerprint and are joined once; repeated rows each
get a row; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strataset import runtime

CELL = 4096
#: Tasks that one component's fingerprints are dealt to.
SALT = 64
DISTANCE = 4
FIELDS = np.uint64(0x5555555555555555)


def bits_over_half(hashes: np.ndarray) -> int:
    """The number whose bits are set in over half of the hashes; zero for none."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        part = hashes[at : at + (1 << 15)].astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, words: int = 4, seed: int = 42) -> int:
    """64-bit SimHash over word shingles: a bit is 1 if set in over half the shingle hashes."""
    import xxhash

    tokens = (text or "").encode().lower().split()  # bytes: A-Z only, blanks 0x20 and 0x09-0x0D only
    if not tokens:
        return 0
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    joined, n = b" ".join(tokens), min(words, len(tokens))
    h = xxhash.xxh64_intdigest
    hashes = np.fromiter((h(joined[a:b], seed) for a, b in zip(starts[: len(tokens) - n + 1].tolist(), ends[n - 1 :].tolist(), strict=True)), np.uint64, len(tokens) - n + 1)
    return bits_over_half(hashes)


def fingerprints(docs: DataFrame, words: int = 4, seed: int = 42) -> DataFrame:
    """(doc_id, fp): fp as a signed long."""

    def run(batches):
        for b in batches:
            fps = np.array([fingerprint(t, words, seed) for t in b.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(runtime.trimmed(run), "doc_id long, fp long")


def cells(batches):
    """(fp) -> (key, fp): the grid cells within Manhattan distance 1 of either half of the count vector."""
    one = np.uint64(1)
    for b in batches:
        fp = b.column(0).to_numpy().view(np.uint64)
        counts = (fp & FIELDS) + ((fp >> one) & FIELDS)  # 32 fields of two bits: 0, 1 or 2
        for side in (0, 1):
            half = (counts >> np.uint64(32 * side)) & np.uint64(0xFFFFFFFF)
            tag = np.uint64(side << 32)
            keys, who = [half | tag], [fp]
            for i in range(16):
                unit = one << np.uint64(2 * i)
                field = (half >> np.uint64(2 * i)) & np.uint64(3)
                for moved, ok in ((half + unit, field < 2), (half - unit, field > 0)):
                    keys.append(moved[ok] | tag)
                    who.append(fp[ok])
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).view(np.int64)) for x in (keys, who)], names=["key", "fp"])


def bands(level: int):
    """(key, fp) of crowded cells -> finer keys: within 4 bits one of five bands of the bits is equal; each level cuts other bands."""
    bits = np.random.default_rng(level).permutation(64) if level else np.arange(64)
    groups = np.array_split(bits, DISTANCE + 1)

    def run(batches):
        for b in batches:
            key, fp = (b.column(i).to_numpy().view(np.uint64) for i in (0, 1))
            out = []
            for i, group in enumerate(groups):
                mask = np.uint64(sum(1 << int(x) for x in group))
                mixed = (key ^ ((fp & mask) * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xD6E8FEB86659FD93) + np.uint64(i + 1)
                mixed ^= mixed >> np.uint64(31)
                out.append(mixed * np.uint64(0x9E3779B97F4A7C15))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out).view(np.int64)), pa.array(np.tile(fp, len(groups)).view(np.int64))], names=["key", "fp"])

    return run


def forest(fp: np.ndarray, distance: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Edges of a spanning forest of the graph that links values within distance."""
    rest, out = np.arange(1, len(fp)), []
    queue = [0]
    while queue:
        at = queue.pop()
        near = np.bitwise_count(fp[rest] ^ fp[at]) <= distance
        if near.any():
            found = rest[near]
            out.append((np.full(len(found), fp[at]), fp[found]))
            queue.extend(found.tolist())
            rest = rest[~near]
        if not queue and len(rest):
            queue.append(int(rest[0]))
            rest = rest[1:]
    return out


def linker(distance: int, cell: int | None):
    """mapInArrow over rows sorted by key: verified edges (a, b, null), or (null, fp, key) of cells with over `cell` members."""

    def run(batches):
        held_k, held_f = np.zeros(0, np.int64), np.zeros(0, np.uint64)
        over: int | None = None  # key of a crowded cell that goes on

        def emit(keys, fps, last):
            nonlocal over
            a_out, b_out, k_out = [], [], []
            cuts = np.flatnonzero(np.diff(keys)) + 1
            starts = np.concatenate(([0], cuts))
            sizes = np.diff(np.concatenate((starts, [len(keys)])))
            goes_on = (keys[starts] == over) if over is not None else np.zeros(len(starts), bool)
            large = (sizes > 24) | goes_on
            for s, n in zip(starts[large].tolist(), sizes[large].tolist(), strict=True):
                part = fps[s : s + n]
                if cell and (n > cell or keys[s] == over):
                    b_out.append(part)
                    a_out.append(np.zeros(n, np.uint64))
                    k_out.append(np.full(n, keys[s]))
                    over = int(keys[s]) if s + n == len(keys) and not last else over
                else:
                    for a, b in forest(part, distance):
                        a_out.append(a)
                        b_out.append(b)
                        k_out.append(None)
            small = np.repeat(~large, sizes)
            left = np.flatnonzero(small)
            for d in range(1, 24):
                left = left[left + d < len(keys)]
                left = left[keys[left + d] == keys[left]]
                if not len(left):
                    break
                near = left[np.bitwise_count(fps[left] ^ fps[left + d]) <= distance]
                a_out.append(fps[near])
                b_out.append(fps[near + d])
                k_out.append(None)
            if not a_out:
                return None
            crowd = np.concatenate([np.zeros(len(a), bool) if k is None else np.ones(len(a), bool) for a, k in zip(a_out, k_out, strict=True)])
            key = np.concatenate([np.zeros(len(a), np.int64) if k is None else k for a, k in zip(a_out, k_out, strict=True)])
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(a_out).view(np.int64), mask=crowd), pa.array(np.concatenate(b_out).view(np.int64)), pa.array(key, mask=~crowd)], names=["a", "b", "key"])

        for batch in batches:
            keys = np.concatenate((held_k, batch.column(0).to_numpy()))
            fps = np.concatenate((held_f, batch.column(1).to_numpy().view(np.uint64)))
            if not len(keys):
                continue
            tail = len(keys) - int((keys[::-1] != keys[-1]).argmax()) if keys[0] != keys[-1] else 0
            if cell and len(keys) - tail > cell:
                tail = len(keys)  # crowded: pass on what has come so far
            held_k, held_f = keys[tail:], fps[tail:]
            if tail and (out := emit(keys[:tail], fps[:tail], False)):
                yield out
        if len(held_k) and (out := emit(held_k, held_f, True)):
            yield out

    return run


#: Times that crowded cells are divided; each leaves a band of about 13 bits equal, so five bands at most 2**(64 - 13 * levels) values wide.
LEVELS = 3


def edges(distinct: DataFrame, distance: int = DISTANCE, cell: int = CELL) -> DataFrame:
    """(a, b) for enough pairs of distinct fingerprints within distance to connect what is connected.

    A cell over `cell` members is divided by bands, and divided again while parts are over it; what LEVELS
    divisions leave (fingerprints that agree in most bits) is walked as it is, in time by its number of components.
    """
    spark = distinct.sparkSession
    n = runtime.shuffle_width(spark)
    met, links = distinct.mapInArrow(runtime.trimmed(cells), "key long, fp long"), None
    for level in range(LEVELS + 1):
        rows = met.repartition(n, "key").sortWithinPartitions("key", "fp")
        out, _ = runtime.stage(rows.mapInArrow(runtime.trimmed(linker(distance, cell if level < LEVELS else None)), "a long, b long, key long").distinct(), "links")
        found = out.where("key IS NULL").select("a", "b")
        links = found if links is None else links.unionByName(found)
        crowd = out.where("key IS NOT NULL").select("key", F.col("b").alias("fp"))
        if level == LEVELS or crowd.isEmpty():
            break
        met = crowd.mapInArrow(runtime.trimmed(bands(level)), "key long, fp long")
    return links.distinct()


def components(links: DataFrame) -> DataFrame:
    """(node, label): label is the least node of the component, for every node on a link.

    In each round a node points at the least of itself and its neighbours, pointers are followed to their ends, and what
    goes on is the links between different ends, each once. At most half of the nodes are ends, and the links inside a
    dense group are walked in the first round only.
    """
    spark = links.sparkSession
    rest, rest_path = runtime.stage(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "rest")
    labels, path = None, None
    while True:
        both = rest.unionByName(rest.select(F.col("b").alias("a"), F.col("a").alias("b")))
        up, up_path = runtime.stage(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("a"), F.min("b")).alias("label")), "up")
        moved = True
        while moved:
            step = up.select("node", F.col("label").alias("mid")).join(up.select(F.col("node").alias("mid"), "label"), "mid")
            new, new_path = runtime.stage(step.select("node", "label", (F.col("label") < F.col("mid")).alias("moved")), "up")
            moved = not new.where("moved").isEmpty()
            runtime.drop(spark, up_path)
            up, up_path = new.select("node", "label"), new_path
        left, right = (up.select(F.col("node").alias(x), F.col("label").alias(f"end_{x}")) for x in "ab")
        across = rest.join(left, "a").join(right, "b").where("end_a <> end_b").select(F.least("end_a", "end_b").alias("a"), F.greatest("end_a", "end_b").alias("b"))
        new, new_path = runtime.stage(across.distinct(), "rest")
        runtime.drop(spark, rest_path)
        rest, rest_path = new, new_path
        if labels is None:
            labels, path = up, up_path
        else:
            far = up.select(F.col("node").alias("label"), F.col("label").alias("far"))
            new, new_path = runtime.stage(labels.join(far, "label", "left").select("node", F.coalesce("far", "label").alias("label")), "labels")
            runtime.drop(spark, path, up_path)
            labels, path = new, new_path
        if rest.isEmpty():
            runtime.drop(spark, rest_path)
            return labels


def near_duplicates(docs: DataFrame, words: int = 4, seed: int = 42, distance: int = DISTANCE, cell: int = CELL) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (least doc_id reachable) for every row.

    The grid answers distances up to DISTANCE; a larger one would lose links and is refused.
    """
    if not 0 <= distance <= DISTANCE:
        raise ValueError(f"distance must be 0 to {DISTANCE}")
    prints, _ = runtime.stage(fingerprints(docs, words, seed), "prints")
    first, first_path = runtime.stage(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "first")
    labels = components(edges(first.select("fp"), distance, cell))
    # only linked fingerprints have a component to look up; a label is dealt to SALT tasks, as one component may hold most of them
    linked, linked_path = runtime.stage(first.join(labels, first.fp == labels.node).select("fp", "first", "label", F.pmod(F.xxhash64("fp"), F.lit(SALT)).alias("salt")), "linked")
    least = linked.groupBy("label", "salt").agg(F.min("first").alias("m")).groupBy("label").agg(F.min("m").alias("component_id"))
    least = least.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    joined = linked.join(least, ["label", "salt"]).select("fp", "component_id")
    alone = first.join(labels, first.fp == labels.node, "left_anti").select("fp", F.col("first").alias("component_id"))
    named, _ = runtime.stage(joined.unionByName(alone), "named")
    runtime.drop(docs.sparkSession, first_path, linked_path)
    return prints.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
