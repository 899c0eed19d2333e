"""Repeated rows, clashing columns, empty tables, very long and odd texts, for every operator."""

import math
import random

import numpy as np
from strataset import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from strataset.llm import contamination, language, licenses, packing, quality, queries, simhash, substrings, topk, url_filter

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORD = _tokenizer_assets.path("word_bpe_49k.json")
CLASH = ["key", "fp", "unit", "h", "w", "g", "gram", "code", "tree", "score", "rank", "length", "salt", "label", "node", "held_out", "y", "c", "a", "b", "run", "url", "item_id", "quality"]


@pytest.fixture(scope="module")
def docs(spark):
    r = random.Random(1)
    word = lambda: "".join(r.choice(["th", "er", "on", "an", "ü", "ing"]) for _ in range(r.randrange(1, 5)))
    rows = [(i, " ".join(word() for _ in range(r.randrange(3, 60))), r.choice(["en", "de"]), "s", 1) for i in range(30)]
    rows += [(30, None, None, None, None), (31, "", "en", "s", 0), (32, " \n ", None, "s", 3), (33, rows[2][1], "en", "s", 1), (34, "²½ Ⅷ 123 !!", "en", "s", 1)]
    rows += [(35, " ".join(word() for _ in range(60_000)), "en", "s", 1), (36, "x" * 300_000, "de", "s", 1)]
    return spark.createDataFrame(rows, DOCS)


def ops(spark):
    labels = spark.createDataFrame([(i, i % 2) for i in range(30)], "doc_id long, quality int")
    bench = spark.createDataFrame([(1, "the quick brown fox jumps over the lazy dog and then sleeps all day long in the sun"), (2, "ther onan")], "item_id long, text string")
    return {
        "op1": lambda d: contamination.contaminated(d, bench),
        "op2": lambda d: substrings.deduplicate(d).withColumn("kept", F.md5("kept")),
        "op5": lambda d: packing.pack(d, WORD).select("doc_id", "piece", "start", "length", "ids_crc32"),
        "op7": lambda d: language.identify(d, F.lit(False)).select("doc_id", "held_out", F.col("lang_pred") == "und"),
        "op8": lambda d: quality.score(d, labels, F.lit(False)).select("doc_id", F.round("score", 6)),
        "op9": lambda d: licenses.scan(d, {"x": "on an er"}),
        "op10": lambda d: simhash.near_duplicates(d),
    }


NAMES = ["op1", "op2", "op5", "op7", "op8", "op9", "op10"]


@pytest.mark.parametrize("name", NAMES)
def test_clashing_columns_and_repeated_rows(spark, docs, name):
    op = ops(spark)[name]
    rows = lambda df: sorted(map(str, df.collect()))
    plain = rows(op(docs))
    clash = docs.withColumns({c: F.lit("clash") for c in CLASH if c not in docs.columns})
    assert rows(op(clash)) == plain
    few = docs.where("doc_id IN (2, 30, 31)")
    twice = rows(op(docs.unionByName(few)))
    if name in ("op1", "op2", "op9"):  # a document or pair once
        assert twice == plain
    elif name in ("op5", "op10"):
        assert sorted(set(twice)) == sorted(set(plain)) and len(twice) == len(plain) + 3
    else:  # one more of a training row may move a weight
        assert len(twice) == len(plain) + 3


@pytest.mark.parametrize("name", NAMES)
def test_empty_tables(spark, docs, name):
    assert ops(spark)[name](docs.where("false")).count() == 0


def test_empty_vectors_and_pages(spark):
    assert topk.top_k(spark.createDataFrame([], "vec_id long, embedding array<float>"), F.col("vec_id") % 100 == 0).count() == 0
    pages = spark.createDataFrame([(1, "http://A.net/x"), (1, "http://A.net/x"), (None, None)], "page_id long, url string").withColumns({"on": F.lit(1), "host": F.lit(2), "n": F.lit(3)})
    got = [tuple(r) for r in url_filter.judge(pages, url_filter.listing(spark)).collect()]
    assert sorted(got, key=str) == sorted([(1, "a.net", "/x", "net/", "block")] * 2 + [(None, "", "", None, "allow")], key=str)


def test_topk_in_blocks_and_with_repeated_rows(spark):
    r = np.random.default_rng(3)
    v = r.integers(-3, 4, (300, 6)) / 4.0
    v[r.random(v.shape) < 0.4] = 0.0
    rows = [(i, row.tolist()) for i, row in enumerate(v)] + [(7, v[7].tolist()), (20, v[20].tolist()), (301, v[3].tolist()[:4])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    q = [[math.floor(1024 * x) for x in row] for _, row in rows]
    want = []
    for i in range(0, 302, 10):
        if i < 300:
            s = sorted((-sum(a * b for a, b in zip(q[i], w)), other) for (other, _), w in zip(rows, q) if other != i)[:4]
            want += [(i, n, other, -score) for n, (score, other) in enumerate(s, 1)]
    for block in (4096, 7):
        got = topk.top_k(df, F.col("vec_id") % 10 == 0, 4, block=block).collect()
        assert sorted(map(tuple, got)) == want


def test_slices_of_long_texts_change_nothing(spark, docs, monkeypatch):
    whole = {name: sorted(map(str, ops(spark)[name](docs).collect())) for name in ("op2", "op8")}
    texts = [r.text for r in docs.collect()]
    counts = [language.sparse(t) for t in texts if t]
    for module in (substrings, quality, language):
        monkeypatch.setattr(module, "SLICE", 4099)
    assert {name: sorted(map(str, ops(spark)[name](docs).collect())) for name in whole} == whole
    for (a, x), (b, y) in zip(counts, [language.sparse(t) for t in texts if t], strict=True):
        assert np.array_equal(a, b) and np.allclose(x, y, rtol=2e-3)  # a border counts two characters twice


def test_language_scores_equal_a_plain_sum(spark, docs):
    """The scorer's packed slices against one text at a time, feature by feature; signs and number forms are no letters."""
    import pyarrow as pa

    texts = [r.text for r in docs.collect()]
    rows = [(["en", "de"][i % 2], *map(np.array, language.sparse(t))) for i, t in enumerate(texts) if t and language.has_letter(t)]
    model = language.train(rows)
    classes, table, bias, temperature = model
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array([False] * len(texts)), pa.array(texts, pa.string())], names=["doc_id", "held_out", "text"])
    got = next(iter(language.scorer(model)([batch])))
    for text, lang, score in zip(texts, *[got.column(i).to_pylist() for i in (2, 3)], strict=True):
        if not text or not any(c.isalpha() for c in text):
            assert (lang, score) == ("und", 0.0)
            continue
        at, share = language.sparse(text)
        p = language.softmax(((share.astype(float) @ table[at] + bias) / temperature)[None])[0]
        assert lang == classes[int(p.argmax())] and score == pytest.approx(p.max(), abs=1e-4)
    assert not language.has_letter("²½Ⅷ 12 ٣") and language.has_letter("1 ä")


def test_character_grams_cross_no_border_and_count_code_points():
    a, b, c = language.grams(np.array([0x4E2D, 0x6587, 0x1F600], np.uint32))
    assert len(a) == 3 and len(b) == 2 and len(c) == 1 and max(a.max(), b.max(), c.max()) < language.DIMS


def test_sequences_are_near_the_least_number(spark):
    got = packing.pack(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), WORD).agg(F.sum("length").alias("ids"), F.count_distinct("sequence_id").alias("n")).first()
    assert got.n <= 1.01 * -(-got.ids // 2048) + 1


def test_tokenizers_that_do_not_allow_a_memo_are_given_whole_texts(spark, docs):
    from tokenizers import Tokenizer

    others = [p for p in sorted(__import__("pathlib").Path(WORD).parent.glob("*.json")) if p.name != "word_bpe_49k.json" and not packing.by_words(Tokenizer.from_file(str(p)))]
    assert packing.by_words(Tokenizer.from_file(WORD)) and others
    few = docs.where("doc_id < 6")
    tok = Tokenizer.from_file(str(others[0]))
    want = {r.doc_id: len(tok.encode(r.text, add_special_tokens=False).ids) + 1 for r in few.collect()}
    assert {r.doc_id: r.n for r in packing.pack(few, str(others[0])).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()} == want


@pytest.mark.parametrize("cell", [1, 3])
def test_crowded_cells_are_divided_until_small(spark, cell):
    """Hundreds of fingerprints within a few bits of each other, and far ones, through every level of division."""
    r = random.Random(5)
    centre = r.getrandbits(64)
    fps = {centre} | {centre ^ sum(1 << b for b in r.sample(range(64), r.randrange(1, 7))) for _ in range(150)} | {r.getrandbits(64) for _ in range(30)}
    signed = np.array(sorted(fps), np.uint64).view(np.int64).tolist()
    links = simhash.edges(spark.createDataFrame([(x,) for x in signed], "fp long"), 4, cell).collect()
    unsigned = lambda x: x & (1 << 64) - 1
    assert all((unsigned(a) ^ unsigned(b)).bit_count() <= 4 for a, b in links)
    group = {x: x for x in fps}

    def find(x):
        while group[x] != x:
            x = group[x]
        return x

    for a, b in links:
        group[find(unsigned(a))] = find(unsigned(b))
    got = {x: find(x) for x in fps}
    for x in fps:
        for y in fps:
            if (x ^ y).bit_count() <= 4:
                assert got[x] == got[y]


def test_shared_storage_is_demanded_on_a_cluster():
    from strataset import runtime

    class Conf:
        get = staticmethod(lambda name: None)

    class Context:
        master, getConf, getCheckpointDir = "spark://host:7077", staticmethod(lambda: Conf), staticmethod(lambda: None)

    class Session:
        sparkContext = Context

    with pytest.raises(RuntimeError):
        runtime.scratch_root(Session)


def test_pipeline_with_odd_rows(spark, docs):
    import corpus_pipeline

    odd = docs.unionByName(spark.createDataFrame([(None, "a text without an id", "en", "s", 1), (3, "another text under an id that is taken", "en", "s", 1)], DOCS)).withColumn("node", F.lit("clash"))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, odd, SF)
        assert out.columns == corpus_pipeline.COLUMNS and stage(spark, odd.where("false"), SF).count() == 0, name
    kept = corpus_pipeline.repeated_passages(spark, odd, SF)
    assert kept.where("doc_id IS NULL").count() == 1 and kept.where("doc_id = 3").count() == 1
    assert corpus_pipeline.near_dedup(spark, odd, SF).where("doc_id IS NULL OR doc_id = 3").count() == 3
    assert corpus_pipeline.STAGES[-1][1](spark, odd.where("false"), SF).count() == 0
