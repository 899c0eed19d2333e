"""Near copies by SimHash, carried on to an exact Jaccard similarity of word shingles.

Fingerprints of five-word shingles meet in the grid of segment bit counts (simhash.py),
and what is linked is compared exactly: that settles groups of close copies. A 64-bit
fingerprint of two texts of similarity 0.8 differs in about ten bits, out of reach of any
exact grid, so the rest meet by shingles: a text's keys are its first n - ceil(0.8 n) + 1
of n shingles in one order for all texts, and two similar texts share a key in any such
order. Shingles frequent in a sample come last, which decides how many texts meet, not
which similar ones do. Keys whose texts are one component already are done.

Before texts are compared, parities of their shingles' hashes in 2 n bits or more bound
their difference from below: what passes the bound for 0.8 only is compared. All pairs of
a key would grow with the square of a group of copies, so for up to HUBS turns every text
is compared with one hub of each of its keys, at first the text that meets most others,
then that of a component drawn by hash. Then each pair of a key whose texts are still in
different components, and were not compared, passes the bound or is compared: no similar
pair is left out. Only there a group of texts just under the similarity costs its square.

Defined cases: shingles are of WORDS words split at blanks, A-Z lower-cased, and a
shorter text is one shingle; texts without words, null among them, are copies of each
other; equal texts are one node (a 64-bit hash); an empty table gives no links.
"""

from __future__ import annotations

import math
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strataset import runtime
from strataset.llm.simhash import bits_over_half, components, edges

WORDS, SIMILARITY = 5, 0.8
#: Texts (about) whose shingles are counted for the order of shingles, and the most of these that are held.
SAMPLE, FREQUENT = 10_000, 1 << 18
#: Texts of a key whose pairs with all others of it are one task's.
BLOCK = 2048
#: Tasks that the texts compared with one hub are dealt to.
SALT = 16
#: Turns of hubs at most, before the pairs that they leave.
HUBS = 3


def node(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """Distinct hashes of the word shingles."""
    import xxhash

    tokens = (text or "").encode().lower().split()
    n = min(words, len(tokens))
    h = xxhash.xxh64_intdigest
    return np.fromiter({h(b" ".join(tokens[i : i + n])) for i in range(len(tokens) - n + 1)} if tokens else (), np.uint64)


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    if not len(a) and not len(b):
        return 1.0
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def keys_of(hashes: np.ndarray, frequent: np.ndarray, rank: np.ndarray, least: float = SIMILARITY) -> np.ndarray:
    """The keys of a set of shingles: so many of its first ones that the others are too few for a similar set; 0 for none.

    frequent is sorted; a shingle in it comes after all others, by its rank.
    """
    n = len(hashes)
    if not n:
        return np.zeros(1, np.int64)
    late = np.zeros(n, np.int64)
    if len(frequent):
        at = np.minimum(np.searchsorted(frequent, hashes), len(frequent) - 1)
        late = np.where(frequent[at] == hashes, rank[at], 0)
    return hashes[np.lexsort((hashes, late))[: n - math.ceil(least * n - 1e-9) + 1]].view(np.int64)


def parities(hashes: np.ndarray) -> bytes:
    """Bit i: whether an odd number of the hashes is i modulo the number of bits, a power of two, at least twice theirs."""
    width = 1 << max(6, (2 * len(hashes) - 1).bit_length())
    odd = np.bincount((hashes & np.uint64(width - 1)).astype(np.int64), minlength=width) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def folded(bits: bytes, size: int) -> int:
    """The parities in `size` bytes."""
    x, n = int.from_bytes(bits, "little"), len(bits)
    while n > size:
        n //= 2
        x = (x >> 8 * n) ^ (x & ((1 << 8 * n) - 1))
    return x


def most_apart(least: float) -> float:
    """Of two sets of that similarity, the most elements that are in one only, as a share of their sizes' sum."""
    return (1 - least) / (1 + least) + 1e-9


def sketcher(frequent: np.ndarray, rank: np.ndarray, least: float):
    """(node, text) -> (node, size, fp, bits, keys)."""

    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                b = whole.slice(at, 512)
                sets = [shingles(t) for t in b.column(1).to_pylist()]
                fps = np.array([bits_over_half(s) for s in sets], np.uint64).view(np.int64)
                keys = pa.array([keys_of(s, frequent, rank, least) for s in sets], pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(fps), pa.array([parities(s) for s in sets], pa.binary()), keys], names=["node", "size", "fp", "bits", "keys"])

    return run


def listed(batches):
    """(text) -> its shingles, a row each."""
    for whole in batches:
        for at in range(0, whole.num_rows, 512):
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([shingles(t) for t in whole.column(0).slice(at, 512).to_pylist()]).view(np.int64))], names=["shingle"])


def order_of(texts: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that a sample of texts repeats, sorted, and their ranks from 1, rising with the count."""
    thin = max(1, texts.count() // SAMPLE)
    seen = texts.where(F.pmod(F.xxhash64("node"), F.lit(thin)) == 0).select("text").mapInArrow(runtime.trimmed(listed), "shingle long")
    top = seen.groupBy("shingle").count().where("count > 1").orderBy(F.desc("count"), "shingle").limit(FREQUENT).select("shingle").toArrow()
    ranked = top.column(0).to_numpy().view(np.uint64)[::-1]  # bounded by FREQUENT
    order = np.argsort(ranked)
    return ranked[order], order + 1


def mixed(batches):
    """(key, node, label) sorted by key -> the rows of keys with more than one label."""
    held = None
    for batch in chain(batches, [None]):
        if batch is not None:
            now = [c.to_numpy() for c in batch.columns]
            held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
        if held is None or not len(held[0]):
            continue
        keys, _, labels = held
        cuts = np.flatnonzero(np.diff(keys)) + 1
        starts = np.concatenate(([0], cuts))
        tail = len(keys) if batch is None else int(starts[-1])
        if tail:
            sizes = np.diff(np.concatenate((starts, [len(keys)])))
            many = np.repeat(np.minimum.reduceat(labels, starts) < np.maximum.reduceat(labels, starts), sizes)[:tail]
            yield pa.RecordBatch.from_arrays([pa.array(x[:tail][many]) for x in held[:2]], names=["key", "node"])
        held = [x[tail:] for x in held]


def within(least: float):
    """(a, b, sizes, bits) -> (a, b) of the pairs that the parities do not rule out."""
    share = most_apart(least)

    def run(batches):
        for batch in batches:
            a, b, m, n, x, y = (c.to_pylist() for c in batch.columns)
            stay = []
            for m_, n_, x_, y_ in zip(m, n, x, y, strict=True):
                size = min(len(x_), len(y_))
                stay.append((folded(x_, size) ^ folded(y_, size)).bit_count() <= share * (m_ + n_))
            yield batch.select(["a", "b"]).filter(pa.array(stay, pa.bool_()))

    return run


def crosser(least: float):
    """(key, part, mine, node, label, size, bits) sorted by key, part, size, node -> (a, b): pairs of a row that is mine with a
    later one of the key and another label, that neither sizes nor parities rule out."""
    share = most_apart(least)

    def run(batches):
        group, members = None, []

        def pairs():
            wide: dict[tuple[int, int], int] = {}
            for i, (mine, a, label, m, x) in enumerate(members):
                if not mine:
                    continue
                own, size = int.from_bytes(x, "little"), len(x)
                for j in range(i + 1, len(members)):
                    _, b, other, n, y = members[j]
                    if m < least * n - 1e-9:
                        break
                    if label == other:
                        continue
                    bits = wide.get((j, size))
                    if bits is None:
                        bits = wide[j, size] = folded(y, size)
                    if (own ^ bits).bit_count() <= share * (m + n):
                        yield min(a, b), max(a, b)

        def batch_of(found):
            return pa.RecordBatch.from_arrays([pa.array([p[i] for p in found], pa.int64()) for i in (0, 1)], names=["a", "b"])

        found: list[tuple[int, int]] = []
        for batch in batches:
            key, part, *rest = (c.to_pylist() for c in batch.columns)
            for k, p, row in zip(key, part, zip(*rest, strict=True), strict=True):
                if (k, p) != group:
                    for pair in pairs():
                        found.append(pair)
                        if len(found) == 10_000:
                            yield batch_of(found)
                            found = []
                    group, members = (k, p), []
                members.append(row)
        for pair in pairs():
            found.append(pair)
            if len(found) == 10_000:
                yield batch_of(found)
                found = []
        yield batch_of(found)

    return run


def verifier(least: float):
    """(hub, salt, other, text) sorted by the first three, the hub's own text first -> (a, b) of the pairs that are similar."""

    def run(batches):
        key, held = None, np.zeros(0, np.uint64)
        for whole in batches:
            found: list[tuple[int, int]] = []
            for at in range(0, whole.num_rows, 256):
                hub, salt, other, text = (c.to_pylist() for c in whole.slice(at, 256).columns)
                for h, s, o, t in zip(hub, salt, other, text, strict=True):
                    if o is None:
                        key, held = (h, s), shingles(t)
                    elif key != (h, s):
                        raise ValueError("a pair came before the text of its hub")
                    elif similarity(held, shingles(t)) >= least:
                        found.append((min(h, o), max(h, o)))
            yield pa.RecordBatch.from_arrays([pa.array([p[i] for p in found], pa.int64()) for i in (0, 1)], names=["a", "b"])

    return run


def similar(pairs: DataFrame, texts: DataFrame, least: float) -> tuple[DataFrame, list[str]]:
    """Those of the pairs (a, b) whose texts are similar, and the paths of tables behind them. Of each pair the text that is in more
    of them is the hub: its text goes once to each of SALT tasks and the others come to it, so neither a batch nor a task grows with
    copies of one text. Small tables of pairs are sent to the texts, as moving all texts for a few pairs is most of a turn's disk."""
    ends, ends_path = runtime.sized_broadcast(pairs.select(F.explode(F.array("a", "b")).alias("end")).groupBy("end").agg(F.count(F.lit(1)).alias("many")), "ends")
    left, right = (ends.select(F.col("end").alias(x), F.col("many").alias(f"many_{x}")) for x in "ab")
    first = F.col("many_a") >= F.col("many_b")
    hub, other = F.when(first, F.col("a")).otherwise(F.col("b")), F.when(first, F.col("b")).otherwise(F.col("a"))
    dealt, dealt_path = runtime.sized_broadcast(pairs.join(left, "a").join(right, "b").select(hub.alias("hub"), F.pmod(F.xxhash64(other), F.lit(SALT)).alias("salt"), other.alias("other")), "dealt")
    spread, spread_path = runtime.sized_broadcast(dealt.select("hub", "salt").distinct(), "hubs")
    others = texts.join(dealt, F.col("other") == texts.node).select("hub", "salt", "other", "text")
    hubs = texts.join(spread, F.col("hub") == texts.node).select("hub", "salt", F.lit(None).cast("long").alias("other"), "text")
    rows = hubs.unionByName(others).repartition(runtime.shuffle_width(pairs.sparkSession), "hub", "salt").sortWithinPartitions("hub", "salt", F.asc_nulls_first("other"))
    return rows.mapInArrow(runtime.trimmed(verifier(least)), "a long, b long"), [ends_path, dealt_path, spread_path]


def near_copies(docs: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """(node, label) of every text that is linked with another; label is the least node of the component."""
    spark, gone = docs.sparkSession, []
    n = runtime.shuffle_width(spark)

    def staged(df: DataFrame, name: str) -> DataFrame:
        out, path = runtime.stage(df, name)
        gone.append(path)
        return out

    def compared(pairs: DataFrame) -> DataFrame:
        rows, behind = similar(pairs, texts, least)
        out = staged(rows, "links")
        runtime.drop(spark, *behind)
        return out

    def bound(x, y):  # the sizes of similar sets cannot be further apart
        return F.least(x, y) >= least * F.greatest(x, y)

    def pair(x, y):
        return F.least(x, y).alias("a"), F.greatest(x, y).alias("b")

    def possible(pairs: DataFrame) -> DataFrame:
        left, right = (sizes.select(F.col("node").alias(x), F.col("size").alias(f"size_{x}"), F.col("bits").alias(f"bits_{x}")) for x in "ab")
        rows = pairs.join(left, "a").join(right, "b").where(bound(F.col("size_a"), F.col("size_b"))).select("a", "b", "size_a", "size_b", "bits_a", "bits_b")
        return rows.mapInArrow(runtime.trimmed(within(least)), "a long, b long")

    def labelled(rows: DataFrame) -> DataFrame:
        return rows.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))

    def joined(found: DataFrame) -> DataFrame:  # a known component is one link a text, however many were found in it
        return labels.where("node <> label").select(F.col("label").alias("a"), F.col("node").alias("b")).unionByName(found)

    texts = staged(docs.select(node(F.col("text")).alias("node"), "text").dropDuplicates(["node"]), "texts")
    sketches = staged(texts.mapInArrow(runtime.trimmed(sketcher(*order_of(texts), least)), "node long, size long, fp long, bits binary, keys array<long>"), "sketches")
    sizes = sketches.select("node", "size", "bits")
    # fingerprints: one node stands for each, others of the same fingerprint are compared with it
    prints = staged(sketches.groupBy("fp").agg(F.min(F.struct("node", "size")).alias("of")).select("fp", "of.node", "of.size"), "prints")
    left, right = (prints.select(F.col("fp").alias(f"fp_{x}"), F.col("node").alias(f"node_{x}"), F.col("size").alias(f"size_{x}")) for x in "ab")
    crossed = edges(prints.select("fp")).join(left, F.col("a") == F.col("fp_a")).join(right, F.col("b") == F.col("fp_b")).where(bound(F.col("size_a"), F.col("size_b"))).select(*pair("node_a", "node_b"))
    same = sketches.select("fp", F.col("node").alias("own"), F.col("size").alias("n")).join(prints, "fp").where((F.col("own") != F.col("node")) & bound(F.col("n"), F.col("size"))).select(*pair("own", "node"))
    tried = staged(crossed.unionByName(same).distinct(), "pairs")
    labels = components(compared(tried))
    # first shingles: keys that more than one component shares
    keyed = labelled(sketches.select("node", "keys")).select(F.explode("keys").alias("key"), "node", "label")
    met = staged(keyed.repartition(n, "key").sortWithinPartitions("key").mapInArrow(runtime.trimmed(mixed), "key long, node long"), "met")
    ranked = staged(met.join(met.groupBy("node").agg(F.count(F.lit(1)).alias("degree")), "node"), "ranked")
    for turn in range(HUBS):
        now = labelled(ranked)
        first = F.struct("degree", "node", "label") if not turn else F.struct(F.xxhash64("label", F.lit(turn)).alias("chance"), "degree", "node", "label")
        hubs = now.groupBy("key").agg(F.max(first).alias("hub"))
        apart = F.col("label") != F.col("hub.label")
        fresh = staged(now.join(hubs, "key").where(apart).select(*pair("node", "hub.node")).distinct().join(tried, ["a", "b"], "left_anti"), "fresh")
        found = compared(staged(possible(fresh), "pairs"))
        if found.isEmpty():
            break
        tried = tried.unionByName(fresh)
        labels = components(joined(found))
    # the rest: every pair of a key that is in two components yet
    now = labelled(met)
    many = now.groupBy("key").agg(F.count(F.lit(1)).alias("many"), F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("key", F.ceil(F.col("many") / BLOCK).alias("parts"))
    rest = now.join(many, "key").join(sizes, "node").withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    mine = F.pmod(F.xxhash64("node"), F.col("parts")) == F.col("part")
    rest = rest.select("key", "part", mine.alias("mine"), "node", "label", "size", "bits").repartition(n, "key", "part").sortWithinPartitions("key", "part", "size", "node")
    fresh = staged(rest.mapInArrow(runtime.trimmed(crosser(least)), "a long, b long").distinct().join(tried, ["a", "b"], "left_anti"), "fresh")
    found = compared(fresh)
    if not found.isEmpty():
        labels = components(joined(found))
    runtime.drop(spark, *gone)
    return labels
