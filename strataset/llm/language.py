"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Features are character n-grams (1 to 3 code points) of the lower-cased text, hashed into
fixed tables; a value is the n-gram's share of the text times its inverse
document frequency. Weights are trained by follow-the-regularised-leader with
elastic-net penalties on a bounded sample per language (``per_class``
expected rows, chosen by a hash of doc_id), then a temperature fitted on a fifth of
the sample that training leaves out calibrates the probabilities. Whole texts are
scored in slices, so memory does not grow with their length.

Defined cases: null texts and texts without a letter give ``und`` with score 0;
rows with a null language are not learnt from; with no language to learn all
predictions are ``und``; repeated rows each get a row; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HASHED = 1 << 16
DIMS = 3 * HASHED
SLICE = 1 << 20
SCALE = 100.0


def has_letter(text: str) -> bool:
    """Unicode letters only: digits of any script, signs and number forms are none."""
    return any(map(str.isalpha, text))


def grams(c: np.ndarray) -> list[np.ndarray]:
    """Feature numbers of the 1-, 2- and 3-grams starting at each code point; those up to 0xFFFF have a number each."""
    one = (c ^ (c >> np.uint32(16))) & np.uint32(HASHED - 1)
    two = c[:-1] * np.uint32(0x9E3779B1) + c[1:]
    three = two[:-1] * np.uint32(0x85EBCA77) + c[2:]
    fold = lambda x, base: ((x * np.uint32(2654435761)) >> np.uint32(16)) + np.uint32(base)
    return [one, fold(two, HASHED), fold(three, 2 * HASHED)]


def slices(text: str):
    data = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), "<u4")
    for at in range(0, len(data), SLICE):
        yield data[at : at + SLICE + 2 if at + SLICE < len(data) else len(data)]


def sparse(text: str) -> tuple[np.ndarray, np.ndarray]:
    total = np.zeros(DIMS, np.float64)
    for part in slices(text):
        for g in grams(part):
            total += np.bincount(g, minlength=DIMS)
    at = np.flatnonzero(total)
    return at.astype(np.int32), (total[at] / max(1.0, total.sum())).astype(np.float32)


def feature_rows(batches):
    for b in batches:
        rows = [sparse(t) for t in b.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([r[0].tolist() for r in rows], pa.list_(pa.int32())), pa.array([r[1].tolist() for r in rows], pa.list_(pa.float32()))], names=["lang", "at", "tf"])


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def train(rows: list[tuple[str, np.ndarray, np.ndarray]], alpha: float = 0.5, beta: float = 1.0, l1: float = 1e-4, l2: float = 1e-4, epochs: int = 4, batch: int = 64):
    """(classes, weights times idf, bias, temperature) from (language, features, shares)."""
    classes = sorted({r[0] for r in rows})
    y = np.array([classes.index(r[0]) for r in rows])
    df = np.bincount(np.concatenate([r[1] for r in rows]), minlength=DIMS)
    idf = np.where(df > 0, np.log((1 + len(rows)) / (1 + df)) + 1, 0.0)
    order = np.random.default_rng(7).permutation(len(rows))
    test, fit = order[::5] if len(rows) > 20 else order, order if len(rows) <= 20 else np.delete(order, np.s_[::5])
    k = len(classes)
    z, n, w = np.zeros((DIMS + 1, k)), np.zeros((DIMS + 1, k)), np.zeros((DIMS + 1, k))

    def dense(ids):
        used, inv = np.unique(np.concatenate([rows[i][1] for i in ids]), return_inverse=True)
        x = np.zeros((len(ids), len(used) + 1))
        x[np.repeat(np.arange(len(ids)), [len(rows[i][1]) for i in ids]), inv] = np.concatenate([rows[i][2] for i in ids])
        x[:, :-1] *= SCALE * idf[used]
        x[:, -1] = 1
        return x, np.append(used, DIMS)

    for _ in range(epochs):
        for at in range(0, len(fit), batch):
            ids = fit[at : at + batch]
            x, used = dense(ids)
            p = softmax(x @ w[used])
            p[np.arange(len(ids)), y[ids]] -= 1
            g = x.T @ p / len(ids)
            sigma = (np.sqrt(n[used] + g * g) - np.sqrt(n[used])) / alpha
            z[used] += g - sigma * w[used]
            n[used] += g * g
            zu = z[used]
            new = -(zu - np.sign(zu) * l1) / ((beta + np.sqrt(n[used])) / alpha + l2)
            new[np.abs(zu) <= l1] = 0
            w[used] = new
    logits = np.concatenate([(lambda xu: xu[0] @ w[xu[1]])(dense(test[at : at + 256])) for at in range(0, len(test), 256)])
    grid = np.exp(np.linspace(np.log(0.05), np.log(20), 121))
    loss = [-np.log(np.maximum(softmax(logits / t)[np.arange(len(test)), y[test]], 1e-12)).mean() for t in grid]
    return classes, (w[:DIMS] * idf[:, None] * SCALE).astype(np.float32), w[DIMS], float(grid[int(np.argmin(loss))])


def scorer(model):
    """mapInArrow (doc_id, held_out, text) -> prediction."""
    classes, table, bias, temperature = model

    def logits(texts: list[str]) -> np.ndarray:
        """Texts of one slice are scored together, longer ones slice by slice."""
        total, count = np.zeros((len(texts), len(classes))), np.zeros(len(texts))
        pack: list[tuple[int, np.ndarray]] = []

        def flush():
            if not pack:
                return
            data = np.concatenate([p for _, p in pack])
            ends = np.cumsum([len(p) for _, p in pack])
            starts = ends - [len(p) for _, p in pack]
            for width, g in enumerate(grams(data), 1):
                values = table[g]
                for i in range(1, width):  # n-grams across a border belong to no text
                    values[(ends[:-1] - i)[ends[:-1] - i < len(values)]] = 0
                sums = np.add.reduceat(np.vstack((values, np.zeros((width, values.shape[1]), np.float32))), starts, axis=0, dtype=np.float64)
                np.add.at(total, [i for i, _ in pack], sums)
                np.add.at(count, [i for i, _ in pack], [max(0, len(p) - width + 1) for _, p in pack])
            pack.clear()

        size = 0
        for i, t in enumerate(texts):
            for part in slices(t):
                pack.append((i, part))
                size += len(part)
                if size >= SLICE:
                    flush()
                    size = 0
        flush()
        return total / np.maximum(count, 1)[:, None] + bias

    def run(batches):
        for b in batches:
            texts = b.column(2).to_pylist()
            known = [i for i, t in enumerate(texts) if t and classes and has_letter(t)]
            lang, score = ["und"] * len(texts), np.zeros(len(texts))
            if known:
                p = softmax(logits([texts[i] for i in known]) / temperature)
                for i, row in zip(known, p, strict=True):
                    lang[i] = classes[int(row.argmax())]
                    score[i] = row.max()
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(lang, pa.string()), pa.array(np.clip(score, 0, 1))], names=["doc_id", "held_out", "lang_pred", "score"])

    return run


def sample(labelled: DataFrame, label: str, key: str, per_class: int) -> DataFrame:
    """About per_class rows of each class, all of a smaller one; chosen by a hash of the key."""
    counts = {r[0]: r[1] for r in labelled.groupBy(label).count().collect()}  # one row per class
    share = F.lit(0.0)
    for value, n in counts.items():
        share = F.when(F.col(label) == value, F.lit(min(1.0, per_class / n))).otherwise(share)
    u = F.pmod(F.xxhash64(key, F.lit("sample")), F.lit(1 << 30)) / float(1 << 30)
    return labelled.where(u < share)


def identify(docs: DataFrame, held_out: Column, per_class: int = 1200) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row; learns from rows that held_out leaves."""
    rows = docs.select(F.col("doc_id").cast("long"), held_out.alias("held_out"), "text", "lang")
    labelled = rows.where(~F.coalesce("held_out", F.lit(True)) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    got = sample(labelled, "lang", "doc_id", per_class).select("lang", "text").mapInArrow(feature_rows, "lang string, at array<int>, tf array<float>").toArrow()
    data = [(la, np.array(at, np.int64), np.array(tf, np.float64)) for la, at, tf in zip(*[got.column(i).to_pylist() for i in range(3)], strict=True) if at]
    model = train(data) if data else ([], np.zeros((DIMS, 1), np.float32), np.zeros(1), 1.0)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # fixed number of features times languages

    def run(batches):
        yield from scorer(shared.value)(batches)

    return rows.select("doc_id", "held_out", "text").mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")
