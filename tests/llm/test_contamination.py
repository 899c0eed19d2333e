"""Decontamination: recall on edited items, short items, and a brute-force version without sketch or windows in slices."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from strataset.llm import contamination as c

SF = "/root/testdata/sf0.01"
EDITS = {"as it is": lambda r, w, v: w, "30 % replaced": lambda r, w, v: replaced(r, w, v, 0.3), "20 % replaced": lambda r, w, v: replaced(r, w, v, 0.2), "30 % dropped": lambda r, w, v: [x for x in w if r.random() > 0.3]}


def replaced(r, words, vocabulary, share):
    out = list(words)
    for i in r.sample(range(len(out)), round(share * len(out))):
        out[i] = r.choice(vocabulary)
    return out


@pytest.fixture(scope="module")
def corpus(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    return docs, items


def test_recall_on_edited_items(spark, corpus):
    docs, items = corpus
    r = random.Random(6)
    vocabulary = [w for x in docs.limit(200).collect() for w in (x.text or "").split()]
    rows, want = [], {}
    for kind, edit in EDITS.items():
        for item, text in items:
            doc_id = 10**6 + len(rows)
            rows.append((doc_id, " ".join([*r.choices(vocabulary, k=60), *edit(r, text.split(), vocabulary), *r.choices(vocabulary, k=60)])))
            want.setdefault(kind, []).append((doc_id, item))
    got = {(x.doc_id, x.item_id) for x in c.contaminated(docs.unionByName(spark.createDataFrame(rows, "doc_id long, text string")), spark.read.parquet(f"{SF}/benchmark.parquet")).collect()}
    for kind, pairs in want.items():
        assert np.mean([p in got for p in pairs]) >= 0.9, kind
    clean = {x.doc_id for x in docs.collect() if not any(" ".join(t.split()[:8]) in " ".join((x.text or "").split()) for _, t in items)}
    assert len({d for d, _ in got if d in clean}) <= 0.002 * len(clean)


def brute(texts, rows):
    """Cosine in the space of all terms (rank not reduced), over every window, in plain loops."""
    items = c.Items(rows)
    windows = [[w for w in c.numbers(t, items.terms)] for t in texts]
    n = sum(-(-len(w) // c.WINDOW) for w in windows)
    df = np.zeros(len(items.terms))
    for w in windows:
        for at in range(0, len(w), c.WINDOW):
            for t in {int(x) for x in w[at : at + c.WINDOW] if x >= 0}:
                df[t] += 1
    idf = np.log((1 + n + len(items.passages)) / (1 + df)) + 0.01

    def vector(ids):
        v = np.zeros(len(idf))
        for x in ids:
            if x >= 0:
                v[x] += idf[x]
        return v / max(1e-12, np.linalg.norm(v))

    out = set()
    for d, ids in enumerate(windows):
        for run, owners in items.short.items():
            if any(tuple(ids[i : i + len(run)]) == run for i in range(len(ids) - len(run) + 1)):
                out |= {(d, o) for o in owners}
        for start in range(0, max(1, len(ids)), c.STRIDE):
            v = vector(ids[start : start + c.WINDOW])
            for item, p in items.passages:
                if v @ vector(p) >= 0.55:
                    got = c.lcs(p, ids[max(0, start - c.STRIDE) : start + c.WINDOW + c.STRIDE]) / len(p)
                    answer = items.answers[item]
                    if got >= 0.9 or (got >= 0.5 and c.lcs(answer, ids[max(0, start - c.MARGIN) : start + c.WINDOW + c.MARGIN]) >= 0.4 * len(answer)):
                        out.add((d, item))
    return out


@pytest.fixture(scope="module")
def small():
    r = random.Random(9)
    words = ["".join(r.choice("abcdefgh") for _ in range(r.randrange(3, 8))) for _ in range(600)]
    line = lambda n: [r.choice(words) for _ in range(n)]
    rows = [(i, " ".join(line(r.randrange(12, 60))) + ". " + " ".join(line(8)) + ".") for i in range(12)] + [(20, "one two three"), (21, "one two"), (22, "abc"), (23, None), (24, " ")]
    texts = [" ".join(line(r.randrange(0, 200))) for _ in range(20)]
    for i in range(12):
        texts.append(" ".join(line(30) + replaced(r, rows[i][1].split(), words, r.choice([0, 0.1, 0.2])) + line(30)))
    texts += ["say ONE, two three!", "one two", "one x two", "", " ".join(line(9000) + rows[3][1].split() + line(9000)), rows[0][1], rows[0][1]]
    return texts, rows


def test_equals_brute_force(spark, small, monkeypatch):
    texts, rows = small
    monkeypatch.setattr(c, "SLICE", 64)
    docs = spark.createDataFrame([(i, t, "clash") for i, t in enumerate(texts)] + [(None, texts[-1], "x"), (500, None, "x")], "doc_id long, text string, item_id string")
    bench = spark.createDataFrame([*rows, rows[0]], "item_id long, text string").withColumn("doc_id", F.lit(1))
    got = c.contaminated(docs.unionByName(docs.where("doc_id = 3")), bench).collect()
    assert len(got) == len({(x.doc_id, x.item_id) for x in got}) and {(x.doc_id, x.item_id) for x in got} == brute(texts, [x for x in rows if x[1]])


def test_blocks_of_items_and_empty_tables(spark, small, monkeypatch):
    texts, rows = small
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame(rows, "item_id long, text string")
    monkeypatch.setattr(c, "BLOCK_BYTES", 1500)
    found = {(x.doc_id, x.item_id) for x in c.contaminated(docs, bench).collect()}
    assert {(20 + i, i) for i in range(12)} <= found and (32, 20) in found and (33, 21) in found
    assert c.contaminated(docs.where("false"), bench).count() == 0 == c.contaminated(docs, bench.where("false")).count()
    assert {x.item_id for x in c.contaminated(docs, bench.where("item_id > 19")).collect()} == {20, 21}


def test_sketches_add_up_to_the_gram_matrix(spark, small):
    """In one task and in seven: counts are exact, and the sum is near A'A times the test matrix, made from all windows at once."""
    texts, rows = small
    items = c.Items([x for x in rows if x[1]])
    windows = [w[w >= 0] for t in texts for ids in [c.numbers(t, items.terms)] for w in [ids[at : at + c.WINDOW] for at in range(0, len(ids), c.WINDOW)]]
    a = np.zeros((len(windows), len(items.terms)))
    for row, w in zip(a, windows, strict=True):
        np.add.at(row, w, 1)
    exact = a.T @ (a @ c.test_matrix(len(items.terms)))
    for tasks in (1, 7):
        z, df, n = c.totals(spark.createDataFrame([(t,) for t in texts], "text string").repartition(tasks), items.terms)
        assert n == len(windows) and np.array_equal(df, (a > 0).sum(axis=0))
        assert np.linalg.norm(z - exact) < 0.7 * np.linalg.norm(exact)
