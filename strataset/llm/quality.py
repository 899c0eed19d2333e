"""Quality classifier: regularised quadratic discriminant over transformed document statistics.

Statistics of every whole text are made once and staged. Class sums and cross
products over all labelled training rows come from a distributed sum of fixed size;
each class covariance is shrunk towards the pooled diagonal, its Cholesky factor and the
factor's inverse are kept, and the score is the posterior from the difference of the
Mahalanobis log densities. As statistics overlap in what they measure, that difference is
scaled by a temper: it is the one of TEMPERS with the least log loss on a fifth of the
training rows, under densities of the other four fifths.

Defined cases: null and empty texts have zero statistics and are scored like any
other; repeated label rows count once each; with fewer than two labelled classes
the score is the share of class 1 (0.5 with no labels); repeated rows each get a
row; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strataset import runtime

NAMES = ["bytes", "upper", "digit", "stops", "marks", "signs", "bars", "blank", "lines", "high", "word", "short", "kinds", "again", "cap"]
D = len(NAMES)
STOPS, MARKS, BARS = b".,;:'\"()-", b"!?", b"|<>{}[]\\"
SLICE = 1 << 22
#: Tempers tried; training rows are dealt to FOLDS parts by a hash of doc_id, the first of which judges them.
TEMPERS = tuple(round(0.05 * 1.25**i, 4) for i in range(14))
FOLDS = 5


def statistics(text: str | None) -> list[float]:
    """Transformed statistics of one whole text: logarithms of sizes, square roots of shares."""
    data = (text or "").encode()
    if not data:
        return [0.0] * D
    h = np.zeros(256, np.int64)
    for at in range(0, len(data), SLICE):
        h += np.bincount(np.frombuffer(data[at : at + SLICE], np.uint8), minlength=256)
    n = len(data)
    part = lambda xs: float(h[list(xs)].sum()) / n
    letters = max(1.0, float(h[65:91].sum() + h[97:123].sum()))
    signs = [c for c in range(33, 127) if not chr(c).isalnum() and c not in STOPS + MARKS + BARS]
    words = data.split()
    lines = data.split(b"\n")
    m = max(1, len(words))
    capital = sum(w[:1].isupper() for w in words)
    return [
        float(np.log1p(n)), (h[65:91].sum() / letters) ** 0.5, part(range(48, 58)) ** 0.5, part(STOPS) ** 0.5, part(MARKS) ** 0.5, part(signs) ** 0.5, part(BARS) ** 0.5,
        part((9, 10, 11, 12, 13, 32)) ** 0.5, (len(lines) / m) ** 0.5, part(range(128, 256)) ** 0.5, float(np.log1p(n / m)), (sum(len(w) <= 3 for w in words) / m) ** 0.5,
        float(np.log((1 + len(set(words))) / (1 + m))), (1 - len(set(lines)) / len(lines)) ** 0.5, (capital / m) ** 0.5,
    ]


def features(batches):
    for b in batches:
        flat = np.array([statistics(t) for t in b.column(1).to_pylist()], np.float64).reshape(-1, D)
        yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(flat[:, i]) for i in range(D)]], names=["doc_id", *NAMES])


def moments(batches):
    """(y, fold, statistics) -> one row per class, part of the training rows (the judging fold, or not) and task: count, sums and cross products, flattened."""
    total = {(c, j): np.zeros((D + 1, D + 1)) for c in (0, 1) for j in (False, True)}
    for b in batches:
        x = np.column_stack([np.ones(b.num_rows), *[b.column(i).to_numpy() for i in range(2, D + 2)]])
        y, judging = b.column(0).to_numpy(), b.column(1).to_numpy() == 0
        for c, j in total:
            part = x[(y == c) & (judging == j)]
            total[c, j] += part.T @ part
    yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in total], pa.int32()), pa.array([j for _, j in total]), pa.array([m.ravel().tolist() for m in total.values()])], names=["c", "judging", "m"])


def losses(model: dict):
    """(y, fold, statistics) -> the log loss of each temper, summed over the rows of a task."""

    def run(batches):
        total = np.zeros(len(TEMPERS))
        for b in batches:
            x = np.column_stack([b.column(i).to_numpy() for i in range(2, D + 2)]).reshape(-1, D)
            y = b.column(0).to_numpy()
            for i, temper in enumerate(TEMPERS):
                p = np.clip(posterior({**model, "temper": temper}, x), 1e-15, 1 - 1e-15)
                total[i] -= np.where(y == 1, np.log(p), np.log(1 - p)).sum()
        yield pa.RecordBatch.from_arrays([pa.array(range(len(TEMPERS)), pa.int32()), pa.array(total)], names=["i", "loss"])

    return run


def fit(totals: dict[int, np.ndarray], shrink: float = 0.1) -> dict:
    """Prior, and of each class the mean, the Cholesky factor of its shrunk covariance, and that factor's inverse."""
    n = {c: m[0, 0] for c, m in totals.items()}
    if min(n.get(0, 0), n.get(1, 0)) < 2:
        return {"prior": n.get(1, 0) / (n.get(0, 0) + n.get(1, 0)) if sum(n.values()) else 0.5}
    mean = {c: m[0, 1:] / n[c] for c, m in totals.items()}
    cov = {c: m[1:, 1:] / n[c] - np.outer(mean[c], mean[c]) for c, m in totals.items()}
    pooled = sum(n[c] * cov[c] for c in cov) / sum(n.values())
    target = np.diag(np.maximum(np.diag(pooled), 1e-6))
    chol = {c: np.linalg.cholesky((1 - shrink) * cov[c] + shrink * target + 1e-6 * np.eye(D)) for c in cov}
    return {"prior": n[1] / sum(n.values()), "mean": mean, "chol": chol, "inverse": {c: np.linalg.inv(m) for c, m in chol.items()}, "temper": 1.0}


def posterior(model: dict, x: np.ndarray) -> np.ndarray:
    """P(class 1); the model's temper scales the density difference."""
    if "chol" not in model:
        return np.full(len(x), model["prior"])
    log = {}
    for c, lower in model["chol"].items():
        r = model["inverse"][c] @ (x - model["mean"][c]).T
        log[c] = -0.5 * (r * r).sum(axis=0) - np.log(np.diag(lower)).sum()
    odds = model["temper"] * (log[1] - log[0]) + np.log(model["prior"] / (1 - model["prior"]))
    return 1 / (1 + np.exp(-np.clip(odds, -60, 60)))


def train(known: DataFrame, shrink: float = 0.1) -> dict:
    """The model of (y, fold, statistics): densities of all rows, the temper by rows that did not make its densities."""
    parts = known.mapInArrow(runtime.trimmed(moments), "c int, judging boolean, m array<double>")
    summed = parts.groupBy("c", "judging").agg(*[F.sum(F.col("m")[i]).alias(f"s{i}") for i in range((D + 1) ** 2)]).collect()  # four rows
    part = {(r[0], r[1]): np.array([v or 0.0 for v in r[2:]]).reshape(D + 1, D + 1) for r in summed}
    zero = np.zeros((D + 1, D + 1))
    model = fit({c: part.get((c, False), zero) + part.get((c, True), zero) for c in (0, 1)}, shrink)
    other = fit({c: part.get((c, False), zero) for c in (0, 1)}, shrink)
    if "chol" in model and "chol" in other:
        judged = {r[0]: r[1] for r in known.where("fold = 0").mapInArrow(runtime.trimmed(losses(other)), "i int, loss double").groupBy("i").agg(F.sum("loss")).collect()}  # a row per temper
        if judged:
            model["temper"] = TEMPERS[min(judged, key=lambda i: (judged[i], i))]
    return model


def score(docs: DataFrame, labels: DataFrame, held_out: Column, cut: float = 0.3, shrink: float = 0.1) -> DataFrame:
    """doc_id, held_out, score, predicted for every row; labels (doc_id, quality) of rows that held_out leaves are learnt."""
    spark = docs.sparkSession
    staged, _ = runtime.stage(docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(runtime.trimmed(features), "doc_id long, " + ", ".join(f"`{c}` double" for c in NAMES)), "statistics")
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("y")).where("doc_id IS NOT NULL AND y IN (0, 1)").where(~F.coalesce(held_out, F.lit(True)))
    known, known_path = runtime.stage(staged.join(marks, "doc_id").select("y", F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(FOLDS)).alias("fold"), *NAMES), "known")
    model = train(known, shrink)
    runtime.drop(spark, known_path)

    def run(batches):
        for b in batches:
            p = posterior(model, np.column_stack([b.column(i).to_numpy() for i in range(2, D + 2)]).reshape(-1, D))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(p), pa.array((p >= cut).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return staged.select("doc_id", held_out.alias("held_out"), *NAMES).mapInArrow(runtime.trimmed(run), "doc_id long, held_out boolean, score double, predicted int")
