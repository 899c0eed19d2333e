"""Benchmark decontamination by latent semantic retrieval.

Benchmark items are cut into passages of at most WINDOW words. Over all documents:
document frequencies of the benchmark's terms are counted in windows of that size; all
windows, with the benchmark's passages, form a TF-IDF matrix, whose leading right
singular vectors come from a randomised (Nystrom) sketch, made in the pass that counts and
summed in a tree. Then every window of every text, STRIDE words apart, meets every passage by
cosine in that space; no window is passed over by its words. A pair counts only after a
longest-common-subsequence check and, where that is not near complete, a check that the
item's answer (its last sentence) is told nearby.

A benchmark larger than BLOCK_BYTES is processed in blocks of items, each by its own
passes over the documents, so nothing sent to tasks grows with it.

Defined cases: null and empty texts match nothing; items under MIN_WORDS words are
matched only as whole runs of words, by hash and exact check; repeated rows and items
report a pair once; rows with a null doc_id cannot be reported and are left out; texts
of any length are searched in slices; an empty table gives an empty result; other
columns are ignored.
"""

from __future__ import annotations

import re
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strataset import runtime

WINDOW, STRIDE, MARGIN = 32, 8, 64
SLICE = 8192  # words of a text that are searched together
MIN_WORDS = 8
SALT = 64  # groups of tasks whose sketches are summed first
RANK, OVER = 128, 8
ROWS = 512  # of a task's sketch of its windows
BLOCK_BYTES = 1 << 20
TERMS_PER_ROW = 256
HITS = "doc_id long, item_id long, cosine double, lcs_share double, answer_share double"
MARKS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~\u00a1\u00ab\u00bb\u00bf\u2013\u2014\u2018\u2019\u201c\u201d\u201e\u2026"

def words_of(text: str | None) -> list[str]:
    return [b for w in (text or "").lower().split() if (b := w.strip(MARKS))]


ENDS = frozenset(MARKS)


def numbers(text: str | None, terms: dict[str, int]) -> np.ndarray:
    """Term number of each word, -1 for words that no item has; marks at a word's ends are not its own."""
    words = (text or "").lower().split()
    get = terms.get
    ids = np.fromiter(map(get, words, repeat(-1)), np.int32, len(words))
    for i in np.flatnonzero(ids < 0).tolist():
        w = words[i]
        if w[-1] in ENDS or w[0] in ENDS:
            ids[i] = get(w.strip(MARKS), -1)
    return ids


def passages_of(words: list, width: int = WINDOW) -> list[list]:
    n = max(1, -(-len(words) // width))
    cuts = [round(i * len(words) / n) for i in range(n + 1)]
    return [words[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]


def masks_of(a: list[int]) -> dict[int, int]:
    masks: dict[int, int] = {}
    for i, x in enumerate(a):
        masks[x] = masks.get(x, 0) | 1 << i
    return masks


def lcs(a: list[int], b: list[int], masks: dict[int, int] | None = None) -> int:
    """Length of the longest common subsequence, by bit-parallel rows."""
    masks = masks_of(a) if masks is None else masks
    full = (1 << len(a)) - 1
    row = full
    for x in b:
        if x in masks:
            hit = row & masks[x]
            row = (row + hit | row - hit) & full
    return len(a) - row.bit_count()


class Items:
    """A block of benchmark items: terms, passages, answers."""

    def __init__(self, rows: list[tuple[int, str]]):
        self.terms: dict[str, int] = {}
        self.passages: list[tuple[int, list[int]]] = []
        self.short: dict[tuple, list[int]] = {}  # whole items under MIN_WORDS words
        self.answers: dict[int, list[int]] = {}
        for item_id, text in rows:
            words = words_of(text)
            if not words:
                continue
            ids = [self.terms.setdefault(w, len(self.terms)) for w in words]
            if len(ids) < MIN_WORDS:
                self.short.setdefault(tuple(ids), []).append(item_id)
            else:
                self.passages += [(item_id, p) for p in passages_of(ids)]
            sentences = [s for s in re.split(r"(?<=[.!?])\s+|\n+", text) if words_of(s)]
            self.answers[item_id] = [self.terms[w] for w in words_of(sentences[-1]) if w in self.terms] if sentences else []


def rows_of(windows: list[np.ndarray], idf: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """TF-IDF rows of unit length as (row, term, value); terms may repeat within a row and add up."""
    sizes = [len(w) for w in windows]
    row, term = np.repeat(np.arange(len(windows)), sizes), np.concatenate([*windows, np.zeros(0, np.int32)]).astype(np.int64)
    key, n = np.unique(row * len(idf) + term, return_counts=True)
    row, term = key // len(idf), key % len(idf)
    value = n * idf[term]
    norm = np.sqrt(np.bincount(row, value * value, minlength=len(windows)))
    return row, term, value / np.maximum(norm[row], 1e-12)


def times(coo, right: np.ndarray, n: int) -> np.ndarray:
    row, term, value = coo
    out = np.zeros((n, right.shape[1]))
    if len(row):
        heads = np.concatenate(([0], np.flatnonzero(np.diff(row)) + 1))
        out[row[heads]] = np.add.reduceat(right[term] * value[:, None], heads, axis=0)
    return out


def gram_times(coo, right: np.ndarray, n: int) -> np.ndarray:
    """(A'A) right for the rows of A."""
    row, term, value = coo
    y, out = times(coo, right, n), np.zeros_like(right)
    order = np.argsort(term, kind="stable")
    if len(order):
        t = term[order]
        heads = np.concatenate(([0], np.flatnonzero(np.diff(t)) + 1))
        out[t[heads]] = np.add.reduceat(y[row[order]] * value[order][:, None], heads, axis=0)
    return out


def test_matrix(n_terms: int) -> np.ndarray:
    return np.random.default_rng(11).standard_normal((n_terms, min(n_terms, RANK + OVER)))


PARTS = "block int, salt int, z binary, df binary"


def observe(terms: dict[str, int], chunk: int = 1 << 16):
    """(text) -> PARTS, for each TERMS_PER_ROW terms: in how many windows they are, and partial sums of the windows' Gram
    matrix of term counts times the test matrix; block -1 has the number of windows.

    A task adds its windows, each with a random sign, into ROWS rows: the Gram matrix of these rows is
    that of the windows in the mean, whatever their number, and is multiplied once.
    """

    def run(batches):
        from pyspark import TaskContext

        task, width = TaskContext.get().partitionId(), len(terms)
        rng = np.random.default_rng((17, task))
        rows, df, total = np.zeros(ROWS * width, np.float32), np.zeros(width, np.int64), 0
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size = n = 0

        def flush():
            nonlocal size, n, total, df
            if size:
                term, window = np.concatenate([h[0] for h in held]).astype(np.int64), np.concatenate([h[1] for h in held])
                cell, count = np.unique(window * width + term, return_counts=True)
                term, window = cell % width, cell // width
                df += np.bincount(term, minlength=width)
                signed = rng.choice(np.array([-1.0, 1.0]), n)[window] * count
                at = rng.integers(ROWS, size=n)[window] * width + term
                order = np.argsort(at)
                at = at[order]
                heads = np.concatenate(([0], np.flatnonzero(np.diff(at)) + 1))
                rows[at[heads]] += np.add.reduceat(signed[order], heads).astype(np.float32)
            total += n
            held.clear()
            size = n = 0

        for b in batches:
            for text in b.column(0).to_pylist():
                ids = numbers(text, terms)
                for at in range(0, len(ids), chunk):
                    part = ids[at : at + chunk]
                    own = np.flatnonzero(part >= 0)
                    held.append((part[own], own // WINDOW + n))
                    size += len(own)
                    n += -(-len(part) // WINDOW)
                    if size >= chunk:
                        flush()
        flush()
        rows = rows.reshape(ROWS, -1)
        z = (rows.T @ (rows @ test_matrix(width).astype(np.float32))).astype(np.float32)
        used = [i for i in range(0, width, TERMS_PER_ROW) if df[i : i + TERMS_PER_ROW].any()]
        blocks = [-1, *used]
        counts = [np.array([total], np.int64).tobytes(), *[df[i : i + TERMS_PER_ROW].tobytes() for i in used]]
        yield pa.RecordBatch.from_arrays([pa.array(blocks, pa.int32()), pa.array(np.full(len(blocks), task % SALT, np.int32)), pa.array([b"", *[z[i : i + TERMS_PER_ROW].tobytes() for i in used]], pa.binary()), pa.array(counts, pa.binary())], names=["block", "salt", "z", "df"])

    return run


def add_up(pdf):
    """Sums in place, in double precision, to one row."""
    out = {}
    for name, kind, wide in (("z", np.float32, np.float64), ("df", np.int64, np.int64)):
        total = None
        for data in pdf[name]:
            part = np.frombuffer(data, kind)
            total = part.astype(wide) if total is None else np.add(total, part, out=total)
        out[name] = [total.astype(kind).tobytes()]
    return pdf.head(1).assign(**out)


def summed(parts: DataFrame) -> DataFrame:
    """PARTS by block: tasks are summed in SALT groups first, so that no group of rows grows with the number of tasks alone."""
    return parts.groupBy("block", "salt").applyInPandas(add_up, PARTS).groupBy("block").applyInPandas(add_up, PARTS)


def totals(docs: DataFrame, terms: dict[str, int]) -> tuple[np.ndarray, np.ndarray, int]:
    """(Gram matrix of counts times the test matrix, windows of each term, windows) over all texts."""
    omega = test_matrix(len(terms))
    z, df, n = np.zeros_like(omega), np.zeros(len(terms)), 0
    for block, _, data, counts in summed(docs.select("text").mapInArrow(runtime.trimmed(observe(terms)), PARTS)).collect():  # terms x rank
        counts = np.frombuffer(counts, np.int64)
        if block < 0:
            n = int(counts[0])
        else:
            df[block : block + len(counts)] = counts
            z[block : block + len(counts)] = np.frombuffer(data, np.float32).reshape(-1, omega.shape[1])
    return z, df, n


def singular_vectors(z: np.ndarray, omega: np.ndarray) -> np.ndarray:
    """Leading right singular vectors from one pass: Nystrom form of the Gram matrix."""
    shift = 1e-8 * max(1e-12, float(np.linalg.norm(z)))
    z = z + shift * omega
    core = omega.T @ z
    values, vectors = np.linalg.eigh((core + core.T) / 2)
    keep = values > max(values.max(initial=0.0) * 1e-10, 0)
    left, _, _ = np.linalg.svd(z @ (vectors[:, keep] / np.sqrt(values[keep])), full_matrices=False)
    return left[:, :RANK] if keep.any() else np.zeros((len(z), 1))


def unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)


def projected(ids: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Windows of ids, STRIDE words apart, in the latent space; right has a row for each term."""
    m = max(1, -(-len(ids) // STRIDE))
    x = np.zeros((m, right.shape[1]), right.dtype)
    known = np.flatnonzero(ids >= 0)
    if len(known):
        block = known // STRIDE
        heads = np.concatenate(([0], np.flatnonzero(np.diff(block)) + 1))
        x[block[heads]] = np.add.reduceat(np.take(right, ids[known], axis=0), heads, axis=0)
    n, out = max(1, m - WINDOW // STRIDE + 1), None
    for i in range(WINDOW // STRIDE):
        part = x[i : i + n]
        out = part.copy() if out is None else out
        if i:
            out[: len(part)] += part
    return out


class Runs:
    """Whole short items in a text: rolling hashes of each length, checked exactly."""

    def __init__(self, short: dict[tuple, list[int]]):
        self.by_size: dict[int, dict[int, list[tuple]]] = {}
        for run in short:
            self.by_size.setdefault(len(run), {}).setdefault(int(self.hashes(np.array(run), len(run))[0]), []).append(run)
        self.known = {size: np.array(sorted(table), np.uint64) for size, table in self.by_size.items()}

    @staticmethod
    def hashes(ids: np.ndarray, size: int) -> np.ndarray:
        x = ids.astype(np.int64).view(np.uint64)
        h = np.zeros(max(0, len(ids) - size + 1), np.uint64)
        for i in range(size):
            h = (h ^ (x[i : i + len(h)] + np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xD6E8FEB86659FD93)
            h ^= h >> np.uint64(32)
        return h

    def found(self, ids: np.ndarray) -> set[tuple]:
        out = set()
        for size, table in self.by_size.items():
            if len(ids) >= size:
                h = self.hashes(ids, size)
                for at in np.flatnonzero(np.isin(h, self.known[size])):
                    here = tuple(ids[at : at + size].tolist())
                    if here in table[int(h[at])]:
                        out.add(here)
        return out


def matcher(items: Items, idf: np.ndarray, basis: np.ndarray, cosine: float, share: float, sure: float, told_least: float):
    """(doc_id, text) -> HITS of a batch, each document's once an item."""

    def run(batches):
        right = (basis * idf[:, None]).astype(np.float32)
        targets = unit(times(rows_of([np.array(p) for _, p in items.passages], idf), basis, len(items.passages))).astype(np.float32).T
        masks = [masks_of(p) for _, p in items.passages]
        told_masks = {i: masks_of(a) for i, a in items.answers.items()}
        runs = Runs(items.short)
        for b in batches:
            best: dict[tuple[int, int], tuple[float, float, float]] = {}
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                ids = numbers(text, items.terms)
                for short in runs.found(ids):
                    for item in items.short[short]:
                        best[doc_id, item] = (1.0, 1.0, 1.0)
                if not items.passages:
                    continue
                for at in range(0, max(1, len(ids) - WINDOW + STRIDE), SLICE):
                    x = projected(ids[at : at + SLICE + WINDOW - STRIDE], right)
                    norm = np.maximum(np.sqrt(np.einsum("ij,ij->i", x, x)), 1e-12)
                    near = x @ targets
                    for i, j in zip(*np.nonzero(near >= (cosine * norm)[:, None]), strict=True):
                        item, passage = items.passages[j]
                        was = best.get((doc_id, item), (0.0, 0.0, 0.0))
                        if was[0] >= sure:
                            continue
                        start = at + int(i) * STRIDE
                        got = lcs(passage, ids[max(0, start - STRIDE) : start + WINDOW + STRIDE].tolist(), masks[j]) / len(passage)
                        if got < share or got <= was[0]:
                            continue
                        answer = items.answers[item]
                        told = lcs(answer, ids[max(0, start - MARGIN) : start + WINDOW + MARGIN].tolist(), told_masks[item]) / len(answer) if answer else 1.0
                        if got >= sure or told >= told_least:
                            best[doc_id, item] = (got, told, float(near[i, j] / norm[i]))
            rows = [(d, i, c, s, a) for (d, i), (s, a, c) in best.items()]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64()))], names=["doc_id", "item_id", "cosine", "lcs_share", "answer_share"])

    return run


def search(docs: DataFrame, items: Items, cosine: float, share: float, sure: float, told: float) -> DataFrame:
    spark = docs.sparkSession
    z, df, n = totals(docs, items.terms)
    idf = np.log((1 + n + len(items.passages)) / (1 + df)) + 0.01
    # G is the Gram matrix of counts and D has the idf: D G D is that of TF-IDF rows, and D G times the test matrix is its product with the test matrix over D
    z, omega = z * idf[:, None], test_matrix(len(items.terms)) / idf[:, None]
    own = gram_times(rows_of([np.array(p) for _, p in items.passages], idf), omega, len(items.passages))
    z += own * max(1.0, np.linalg.norm(z) / max(1e-12, np.linalg.norm(own)))  # the benchmark's passages weigh as much as all windows
    shared = spark.sparkContext.broadcast((items, idf, singular_vectors(z, omega)))  # bounded by BLOCK_BYTES of items

    def run(batches):
        yield from matcher(*shared.value, cosine, share, sure, told)(batches)

    hits = docs.select(F.col("doc_id").cast("long"), "text").where("doc_id IS NOT NULL AND text IS NOT NULL").mapInArrow(runtime.trimmed(run), HITS)
    return runtime.stage(hits.groupBy("doc_id", "item_id").agg(F.max("cosine").alias("cosine"), F.max("lcs_share").alias("lcs_share"), F.max("answer_share").alias("answer_share")), "hits")[0]


def contaminated(docs: DataFrame, benchmark: DataFrame, cosine: float = 0.55, share: float = 0.5, sure: float = 0.9, told: float = 0.4) -> DataFrame:
    """doc_id, item_id, cosine, lcs_share, answer_share: a row for each document and item it holds.

    Of an item's words (for one passage) at least `share` must come in order; below `sure`, also `told` of its answer's.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col("item_id").cast("long"), "text").where("item_id IS NOT NULL AND text IS NOT NULL").distinct()
    size = items.select(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n_blocks = -(-size // BLOCK_BYTES)
    found = spark.createDataFrame([], HITS)
    for at in range(n_blocks):
        block = Items(items.where(F.pmod(F.xxhash64("item_id"), F.lit(n_blocks)) == at).orderBy("item_id", "text").collect())
        if block.terms:
            found = found.unionByName(search(docs, block, cosine, share, sure, told))
    return found
