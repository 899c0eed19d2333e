import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from strataset import _tokenizer_assets
from pyspark.sql import functions as F

from strataset.llm import contamination, extraction, language, licenses, packing, quality, queries, simhash, substrings, topk, url_filter
from tests.oracle import agree

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORD = _tokenizer_assets.path("word_bpe_49k.json")


def docs_of(spark, texts, start=0):
    return spark.createDataFrame([(start + i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], DOCS)


@pytest.fixture(scope="module")
def texts():
    r = random.Random(5)
    word = lambda: "".join(r.choice(["th", "er", "on", "an", "é", "ing", "ou"]) for _ in range(r.randrange(1, 5)))
    line = lambda n: " ".join(word() for _ in range(n))
    shared = line(40)
    out = [line(r.randrange(1, 120)) for _ in range(40)]
    out += [out[3]] * 4 + [out[5] + " tail"] + [line(20) + "\n" + shared + "\n" + line(20) for _ in range(6)]
    out += [None, "", "   ", "ab" * 400, "x" * 99, "x" * 100, "x" * 250, line(5000)]
    return out


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query_agrees_with_sql(spark, name):
    agree(spark, name, queries.QUERIES[name], queries.ORACLES[name], SF)


def brute_substrings(texts, length=100):
    seen, out = set(), {}
    for i, t in enumerate(texts):
        b = (t or "").encode()
        covered = bytearray(len(b))
        for at in range(len(b) - length + 1):
            w = b[at : at + length]
            if w in seen:
                covered[at : at + length] = b"\1" * length
            seen.add(w)
        kept = bytes(x for x, c in zip(b, covered) if not c)
        out[i] = (len(b), sum(covered), len(re.findall(rb"\x01+", bytes(covered))), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize(("units", "files"), [(20_000, 100_000), (2, 1)])
def test_substrings(spark, texts, units, files, monkeypatch):
    monkeypatch.setattr(substrings, "FILES", files)
    got = substrings.deduplicate(docs_of(spark, texts), units=units).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, hashlib.sha256(r.kept).hexdigest()) for r in got} == brute_substrings(texts)


def test_substrings_of_repeated_rows(spark, texts):
    docs = docs_of(spark, texts)
    got = substrings.deduplicate(docs.unionByName(docs.limit(5)).unionByName(docs_of(spark, ["x"]).withColumn("doc_id", F.lit(None).cast("long")))).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, hashlib.sha256(r.kept).hexdigest()) for r in got} == brute_substrings(texts) and len(got) == len(texts)


def plain_fingerprint(text, n=4, seed=42):
    """By the definition, in whole numbers."""
    import xxhash

    words = re.findall(rb"[^\x20\x09-\x0D]+", bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode()))
    if not words:
        return 0
    grams = [b" ".join(words[i : i + n]) for i in range(max(1, len(words) - n + 1))]
    counts = [0] * 64
    for g in grams:
        h = xxhash.xxh64_intdigest(g, seed)
        for bit in range(64):
            counts[bit] += h >> bit & 1
    return sum(1 << bit for bit in range(64) if 2 * counts[bit] > len(grams))


def brute_components(texts, distance=4):
    fps = [plain_fingerprint(t) for t in texts]
    label = list(range(len(fps)))
    moved = True
    while moved:
        moved = False
        for i, a in enumerate(fps):
            for j, b in enumerate(fps):
                if (a ^ b).bit_count() <= distance and label[j] < label[i]:
                    label[i], moved = label[j], True
    return fps, label


@pytest.mark.parametrize("cell", [4096, 2])
def test_simhash(spark, texts, cell):
    fps, label = brute_components(texts)
    got = {r.doc_id: (int(r.fingerprint, 16), r.component_id) for r in simhash.near_duplicates(docs_of(spark, texts), cell=cell).collect()}
    assert got == {i: (f, c) for i, (f, c) in enumerate(zip(fps, label))}


def test_popcount_cells_meet_within_distance():
    import pyarrow as pa

    r = random.Random(1)
    for _ in range(300):
        a = r.getrandbits(64)
        b = a
        for bit in r.sample(range(64), r.randrange(0, 5)):
            b ^= 1 << bit
        keys = [{k for out in simhash.cells([pa.RecordBatch.from_arrays([pa.array(np.array([x], np.uint64).view(np.int64))], names=["fp"])]) for k in out.column(0).to_pylist()} for x in (a, b)]
        assert keys[0] & keys[1]


def test_packing_ids_and_layout(spark, texts):
    from tokenizers import Tokenizer

    odd = ["it's O'Neil's l'été d'accord", "a’b “q” ﬁ İstanbul ΣΑΣ 1234.5 x_y --foo-- bar...", "'S 'LL don'T", "\x1c a\x1db", "foo<|endoftext|>bar"]
    texts = texts + odd
    tok, got = Tokenizer.from_file(WORD), packing.pack(docs_of(spark, texts), WORD, 512).collect()
    rows, bins = {(r.doc_id, r.piece): r for r in got}, {}
    for i, t in enumerate(texts):
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        for piece, at in enumerate(range(0, len(ids), 512)):
            r = rows.pop((i, piece))
            assert (r.start, r.length, r.ids_crc32) == (at, len(ids[at : at + 512]), zlib.crc32(ids[at : at + 512].tobytes()))
            bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert not rows
    for b in bins.values():
        at = 0
        for offset, n in sorted(b):
            assert offset == at
            at += n
        assert at <= 512


def test_plan_places_every_piece_once():
    r = random.Random(2)
    for _ in range(20):
        counts = {n: r.randrange(1, 30) for n in r.sample(range(1, 65), r.randrange(1, 40))}
        bins, used = packing.plan(counts, 64), {}
        for lengths, many in bins:
            assert sum(lengths) <= 64 and many > 0
            for x in lengths:
                used[x] = used.get(x, 0) + many
        assert used == counts
        assert sum(m for _, m in bins) <= -(-sum(k * v for k, v in counts.items()) // 64) * 11 / 9 + 6


def test_topk_odd_vectors(spark):
    nan = float("nan")
    rows = [(100, [1.0, 2.0]), (1, [1.0, 2.0]), (2, [1.0, 2.0]), (3, None), (4, [nan, 1.0]), (5, [None, 1.0]), (6, [float("inf"), 1.0]), (7, [-1.0, -2.0]), (200, None)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit(1))
    got = [tuple(r) for r in topk.top_k(df, F.col("vec_id") % 100 == 0, 2).orderBy("rank").collect()]
    s = 5 * 1024 * 1024
    assert got == [(100, 1, 1, s), (100, 2, 2, s)]
    assert topk.top_k(df.where("false"), F.col("vec_id") % 100 == 0, 2).count() == 0


def test_urls(spark):
    urls = {"http://A.Example.NET/en/x?q": ("a.example.net", "/en/x", "example.net/en/", "allow"), "https://x.net": ("x.net", "", None, "allow"), "https://x.net/": ("x.net", "/", "net/", "block"), "no scheme": ("", "", None, "allow"), None: ("", "", None, "allow"), "http://www.spam-farm.example.org/fr/1": ("www.spam-farm.example.org", "/fr/1", "org/fr/", "allow"), "http://www.spam-farm.example.org/en/1#t": ("www.spam-farm.example.org", "/en/1", None, "block"), "http://net/a": ("net", "/a", "net/", "block")}
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumns({"host": F.lit("clash"), "key": F.lit(1)})
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(df, url_filter.listing(spark)).collect()}
    assert [got[i] for i in range(len(urls))] == list(urls.values())


@pytest.mark.parametrize("limit", [url_filter.FILTER_LIMIT, 0])
def test_bloom_has_no_false_negatives_and_few_false_positives(spark, monkeypatch, limit):
    """A million listed keys; 100,000 others: well under one in a hundred passes."""
    monkeypatch.setattr(url_filter, "FILTER_LIMIT", limit)
    n = 10**6 if limit else 20_000
    keys, blocks = spark.range(n).select(F.concat(F.lit("h"), "id").alias("key")), n // 16
    bloom = url_filter.blocked_bloom(keys, blocks)
    assert url_filter.might_contain(keys, bloom, blocks).count() == n
    others = spark.range(100_000).select(F.concat(F.lit("x"), "id").alias("key"))
    assert 0 < url_filter.might_contain(others, bloom, blocks).count() < 1000


def test_urls_against_brute_force_on_a_long_listing(spark, monkeypatch):
    """Listed hosts with hundreds of path lengths, nested hosts and paths, entries of two levels; both ways of the filter."""
    r = random.Random(3)
    hosts = [".".join(r.choices(["a", "b", "c"], k=r.randrange(1, 4))) for _ in range(20)]
    path = lambda: "/" + "".join(r.choices("xy/", k=r.choice([0, 1, 2, 3, 5, r.randrange(400)])))
    listed = [(r.choice(hosts), path(), None, r.choice(["allow", "block"]), r.randrange(2)) for _ in range(2000)]
    listed = list({(h, p): (h, p, f"{h}{p}", v, lv) for h, p, _, v, lv in listed}.values())
    urls = [f"http://{r.choice(['', 'w.', 'b.'])}{h}{p}{r.choice(['', 'x', '?q'])}" for h, p, *_ in r.choices(listed, k=400)] + ["http://else.where/"]

    def verdict(url):
        host, path = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", url).groups()
        fit = [e for e in listed if (host == e[0] or host.endswith("." + e[0])) and path.startswith(e[1])]
        e = max(fit, key=lambda e: (e[4], len(e[0] + e[1]), e[2]), default=None)  # of equally long ones the later rule
        return (e[2], e[3]) if e else (None, "allow")

    entries = url_filter.entries_of(spark.createDataFrame(listed, "host string, path string, rule string, verdict string, level int"))
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    assert len({len(e[1]) for e in listed}) > 150
    for limit in (url_filter.FILTER_LIMIT, 0):
        monkeypatch.setattr(url_filter, "FILTER_LIMIT", limit)
        got = {x.page_id: (x.rule, x.verdict) for x in url_filter.judge(df, entries).collect()}
        assert got == {i: verdict(u) for i, u in enumerate(urls)}
    assert url_filter.judge(df.where("false"), entries).count() == 0
    assert {x.verdict for x in url_filter.judge(df.unionByName(df), entries.where("false")).collect()} == {"allow"}


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style></head><body class="has-sidebar"><header><h1>Site</h1></header><nav><ul><li>Home</li></ul></nav>
<div class="cookie-notice">We use cookies</div><article><h1>Head {0}</h1><p>One &amp; {0}<br>two<p>Three <b>bold{0}<p>Share this</p><div class="ad">Buy</div></article>
<aside>Links</aside><section class="comments"><article><p>First!</p></article></section><form><p>Name</p></form><footer>&copy; me</footer></body></html>"""


def test_extraction(spark):
    rows = [(i, "http://h.org/%d" % i, PAGE.replace("{0}", str(i))) for i in range(4)] + [(9, None, None), (10, "http://b.org/", "<p>a  b<p>c"), (11, "http://b.org/2", "")]
    got = {r.page_id: (r.text, r.n_chars) for r in extraction.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i in range(4):
        assert got[i][0].startswith(f"Head {i} One & {i} two Three bold{i}")
        assert not re.search("Buy|cookies|First|Name|Site|Links|me", got[i][0])
    assert got[9] == ("", 0) and got[10] == ("a b c", 5) and got[11] == ("", 0)


def test_language(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    odd = docs_of(spark, [None, "", "123 !!", "the"], 10_000)
    got = language.identify(docs.unionByName(odd), queries.held_out(3, 1)).join(docs.select("doc_id", "lang"), "doc_id", "left").collect()
    known = [r for r in got if r.held_out and r.doc_id < 10_000]
    assert len(got) == docs.count() + 4 and np.mean([r.lang == r.lang_pred for r in known]) > .97
    assert all((r.lang_pred, r.score) == ("und", 0.0) for r in got if r.doc_id in (10_000, 10_001, 10_002))
    assert all(0 <= r.score <= 1 for r in got)
    assert {r.lang_pred for r in language.identify(odd.withColumn("lang", F.lit(None).cast("string")), F.lit(False)).collect()} == {"und"}


def test_quality(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = {r.doc_id: r for r in quality.score(docs, labels, queries.held_out(5, 0)).collect()}
    held = [(got[r.doc_id].predicted, r.quality) for r in labels.collect() if got[r.doc_id].held_out]
    assert len(got) == docs.count() and np.mean([a == b for a, b in held]) > .95
    odd = quality.score(docs_of(spark, [None, "", "a"]), labels.where("false"), F.lit(False)).collect()
    assert [r.score for r in odd] == [.5] * 3


def brute_licenses(texts):
    """Every window of every text against every template."""
    out = set()
    for i, t in enumerate(texts):
        w = licenses.words_of(t or "")
        g = [f"{a} {b}" for a, b in zip(w, w[1:])]
        for name, template in licenses.TEMPLATES.items():
            grams, n = set(licenses.bigrams_of(template)), len(licenses.words_of(template))
            dice = [(round(2 * len(set(g[s : s + n - 1]) & grams) / (len(g[s : s + n - 1]) + len(grams)), 6), -s) for s in range(len(g)) if g[s] in grams]
            if dice and max(dice)[0] >= licenses.THRESHOLD:
                out.add((i, name, max(dice)[0], -max(dice)[1]))
    return out


def test_licenses(spark, texts):
    r = random.Random(2)
    bsd, mit = licenses.TEMPLATES["bsd-3-clause"], licenses.TEMPLATES["mit-text"].split()
    wrapped = "/* " + bsd.replace("binary forms,", "binary\n * forms,").replace("provided", "provided\n *") + " */"
    lines = ["license\nby\n\nx\nReleased under the MIT license!\ny", None, "", "MIT", "released under the mit", "Licensed under the Apache License, Version 2.0", wrapped,
             "Copyright 2020 X. Released under the MIT License. All rights reserved.", " ".join(w for w in mit if r.random() > 0.05), texts[3] + " " + " ".join(mit) + " " + texts[-1], "the license of the software " * 500, *texts]
    docs = docs_of(spark, lines).withColumns({"gram": F.lit("clash"), "template_id": F.lit("clash")})
    got = licenses.scan(docs.unionByName(docs.where("doc_id < 6"))).collect()
    assert len(got) == len(set(got)) and {tuple(x) for x in got} == brute_licenses(lines)
    found = {(x.doc_id, x.template_id) for x in got}
    assert {(0, "mit"), (4, "mit"), (5, "apache-2.0"), (6, "bsd-3-clause"), (7, "mit"), (8, "mit-text"), (9, "mit-text")} <= found
    assert licenses.scan(docs.where("false")).count() == 0
    twins = {"a": "one two three", "b": "one two three"}  # a tie keeps both
    assert {x.template_id for x in licenses.scan(docs_of(spark, ["say one two three"]), twins).collect()} == {"a", "b"}


def test_contamination(spark):
    r = random.Random(3)
    words = ["".join(r.choice("abcdefgh") for _ in range(r.randrange(3, 8))) for _ in range(400)]
    line = lambda n: [r.choice(words) for _ in range(n)]
    items = [line(40), line(30), line(70)]
    near = [w for i, w in enumerate(items[1]) if i % 7]
    texts = [" ".join(line(60) + items[0] + line(60)), " ".join(line(10) + near + line(50)), " ".join(line(300)), None, "", " ".join(line(5) + [w.upper() + "," for w in items[2]]), " ".join(items[0])]
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)] + [(9, None), (10, "")], "item_id long, text string")
    got = {(x.doc_id, x.item_id) for x in contamination.contaminated(docs_of(spark, texts), bench).collect()}
    assert got == {(0, 0), (1, 1), (5, 2), (6, 0)}
    assert contamination.contaminated(docs_of(spark, texts), bench.where("false")).count() == 0


def test_no_table_is_left_in_the_catalog(spark, texts):
    before = {t.name for t in spark.catalog.listTables()}
    assert substrings.deduplicate(docs_of(spark, texts)).count() == len(texts)
    assert {t.name for t in spark.catalog.listTables()} == before


def test_lcs():
    r = random.Random(4)
    for _ in range(200):
        a, b = [[r.randrange(4) for _ in range(r.randrange(0, 12))] for _ in range(2)]
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
        assert contamination.lcs(a, b) == t[-1][-1]


def test_empty_documents(spark):
    none = docs_of(spark, ["x"]).where("false")
    labels = spark.read.parquet(f"{SF}/labels.parquet").where("false")
    assert substrings.deduplicate(none).count() == simhash.near_duplicates(none).count() == packing.pack(none, WORD).count() == licenses.scan(none).count() == 0
    assert language.identify(none, F.lit(False)).count() == quality.score(none, labels, F.lit(False)).count() == 0


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    before = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF)
        assert docs.columns == corpus_pipeline.COLUMNS
        rows = docs.collect()
        assert 0 < len(rows) <= before and all(r.n_chars == len(r.text) for r in rows)
        before = len(rows)
        docs = spark.createDataFrame(rows, DOCS)
    assert corpus_pipeline.STAGES[-1][1](spark, docs, SF).count() >= before


def test_simhash_refuses_distances_its_grid_cannot_answer(spark):
    with pytest.raises(ValueError):
        simhash.near_duplicates(docs_of(spark, ["a b c d"]), distance=5)


def brute_kept(texts, length=100):
    seen, out = set(), []
    for t in texts:
        b = t.encode()
        covered = bytearray(len(b))
        for at in range(len(b) - length + 1):
            w = b[at : at + length]
            if w in seen:
                covered[at : at + length] = b"\1" * length
            seen.add(w)
        out.append(bytes(x for x, c in zip(b, covered) if not c).decode("utf-8", "ignore"))
    return out


def plain_statistics(text):
    data = (text or "").encode()
    if not data:
        return [0.0] * 15
    n, words, lines = len(data), data.split(), data.split(b"\n")
    m = max(1, len(words))
    share = lambda test: sum(map(test, data)) / n
    upper, letters = sum(65 <= c <= 90 for c in data), max(1, sum(65 <= c <= 90 or 97 <= c <= 122 for c in data))
    stops, marks, bars = b".,;:'\"()-", b"!?", b"|<>{}[]\\"
    sign = lambda c: 33 <= c < 127 and not chr(c).isalnum() and c not in stops + marks + bars
    return [np.log1p(n), (upper / letters) ** .5, share(lambda c: 48 <= c < 58) ** .5, share(lambda c: c in stops) ** .5, share(lambda c: c in marks) ** .5, share(sign) ** .5, share(lambda c: c in bars) ** .5,
            share(lambda c: c in b" \t\n\v\f\r") ** .5, (len(lines) / m) ** .5, share(lambda c: c >= 128) ** .5, np.log1p(n / m), (sum(len(w) <= 3 for w in words) / m) ** .5,
            np.log((1 + len(set(words))) / (1 + m)), (1 - len(set(lines)) / len(lines)) ** .5, (sum(w[:1].isupper() for w in words) / m) ** .5]


def plain_quality(spark, rows, marks):
    """P(class 1) of each row by densities written out: covariances row by row, determinants and inverses of whole matrices."""
    x = {i: np.array(plain_statistics(t)) for i, t in rows.items()}
    fold = {r.doc_id: r.f for r in spark.createDataFrame([(i,) for i in marks], "doc_id long").select("doc_id", F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(5)).alias("f")).collect()}

    def log_odds(ids, at):
        by = {c: np.array([x[i] for i in ids if marks[i] == c]) for c in (0, 1)}
        cov = {c: np.cov(v.T, bias=True) for c, v in by.items()}
        pooled = sum(len(by[c]) * cov[c] for c in by) / sum(map(len, by.values()))
        log = {}
        for c, v in by.items():
            s = 0.9 * cov[c] + 0.1 * np.diag(np.maximum(np.diag(pooled), 1e-6)) + 1e-6 * np.eye(15)
            d = at - v.mean(axis=0)
            log[c] = -0.5 * np.einsum("ij,jk,ik->i", d, np.linalg.inv(s), d) - 0.5 * np.linalg.slogdet(s)[1]
        return log[1] - log[0], np.log(len(by[1]) / len(by[0]))

    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -60, 60)))
    judging = [i for i in marks if fold[i] == 0]
    y = np.array([marks[i] for i in judging])
    gap, prior = log_odds([i for i in marks if fold[i]], np.array([x[i] for i in judging]))
    loss = [-np.log(np.clip(np.where(y == 1, p, 1 - p), 1e-15, 1)).sum() for p in (sigmoid(t * gap + prior) for t in quality.TEMPERS)]
    gap, prior = log_odds(list(marks), np.array(list(x.values())))
    return sigmoid(quality.TEMPERS[int(np.argmin(loss))] * gap + prior)


def test_quality_equals_densities_written_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    rows = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    marks = {r.doc_id: r.quality for r in labels.collect() if r.doc_id in rows and zlib.crc32(str(r.doc_id).encode()) % 5}
    got = {r.doc_id: r.score for r in quality.score(docs, labels, queries.held_out(5, 0)).collect()}
    assert np.allclose([got[i] for i in rows], plain_quality(spark, rows, marks), atol=1e-6)


def grams5(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_similar(texts):
    """Least index of each component of texts with similarity 0.8, over all pairs."""
    sets, label = [grams5(t) for t in texts], list(range(len(texts)))
    links = [(i, j) for i, a in enumerate(sets) for j, b in enumerate(sets[:i]) if (len(a & b) >= 0.8 * len(a | b))]
    moved = True
    while moved:
        moved = False
        for i, j in links:
            low = min(label[i], label[j])
            moved, label[i], label[j] = moved or label[i] != low or label[j] != low, low, low
    return label


def test_pipeline_equals_brute_force_stage_by_stage(spark):
    """Each stage on its own input against loops over all rows; decontamination by cosines in the whole space."""
    import corpus_pipeline

    words = lambda t: re.findall(r"\w+", t.lower())
    stages = dict(corpus_pipeline.STAGES)
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r.text for r in sorted(docs.collect(), key=lambda r: r.doc_id)}

    def after(name, rows):
        out = stages[name](spark, docs_of_rows(rows), SF).collect()
        assert len({r.doc_id for r in out}) == len(out)
        return {r.doc_id: r.text for r in sorted(out, key=lambda r: r.doc_id)}

    def docs_of_rows(rows):
        return spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows.items()], DOCS)

    marks = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect() if r.doc_id in rows}
    good = plain_quality(spark, rows, marks) >= .3
    got = after("quality", rows)
    assert got == {i: t for (i, t), g in zip(rows.items(), good) if g} and len(got) < len(rows)

    label = brute_similar(list(got.values()))
    rows, got = got, after("near_dedup", got)
    assert got == {i: t for at, (i, t) in enumerate(rows.items()) if label[at] == at} and len(got) < len(rows)

    rows, got = got, after("repeated_passages", got)
    assert got == dict(zip(rows, brute_kept(rows.values())))

    rows, got = got, after("decontaminate", got)
    from tests.llm.test_contamination import brute

    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    items = [words(t) for _, t in bench]
    hit = {list(rows)[d] for d, _ in brute(list(rows.values()), bench)}
    assert set(rows) - set(got) == hit
    holds = lambda t: any(f" {' '.join(w)} " in f" {' '.join(words(t))} " for w in items)
    assert not any(map(holds, got.values())) and all(rows[i] == t for i, t in got.items())
    assert all(max(contamination.lcs(w, words(rows[i])) / len(w) for w in items) >= .5 for i in set(rows) - set(got))

    from tokenizers import Tokenizer

    tok, packed = Tokenizer.from_file(WORD), stages["pack"](spark, docs_of_rows(got), SF).collect()
    assert {i: sum(r.length for r in packed if r.doc_id == i) for i in got} == {i: len(tok.encode(t, add_special_tokens=False).ids) + 1 for i, t in got.items()}


def test_near_dedup_takes_similarity_on_five_word_shingles(spark):
    """Copies of similarity 0.8 to 0.95 that no 4-bit distance joins; a chain; texts just below 0.8 stay; null and repeated ids."""
    import corpus_pipeline

    r = random.Random(8)
    grams = lambda w: {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
    rows = []
    for group in range(30):
        words = [f"w{r.randrange(10**6)}" for _ in range(200)]
        rows.append(" ".join(words))
        for _ in range(3):  # each copy changes words of the one before, so that the ends of the chain are further apart
            words = list(words)
            for at in r.sample(range(200), r.randrange(1, 6)):
                words[at] = f"v{r.randrange(10**6)}"
            rows.append(" ".join(words))
    sets, label = [grams(t.split()) for t in rows], list(range(len(rows)))
    for _ in range(4):
        for i, a in enumerate(sets):
            for j in range(i // 4 * 4, i // 4 * 4 + 4):
                if len(a & sets[j]) >= 0.8 * len(a | sets[j]):
                    label[i] = label[j] = min(label[i], label[j])
    want = {i for i, x in enumerate(label) if i == x}
    docs = docs_of(spark, rows).unionByName(spark.createDataFrame([(None, "a text of its own", "en", "s", 17), (3, "another one under an id that is taken", "en", "s", 37), (None, rows[0], "en", "s", 1)], DOCS))
    got = corpus_pipeline.near_dedup(spark, docs, SF).collect()
    assert sorted((r.doc_id, r.text) for r in got if r.doc_id is not None) == sorted([(i, rows[i]) for i in want] + [(3, "another one under an id that is taken")])
    assert [r.text for r in got if r.doc_id is None] == ["a text of its own"]
    _, old = brute_components(rows)
    assert {i for i, x in enumerate(old) if i == x} != want


def test_first_shingles_and_parities_rule_out_no_similar_pair():
    """Any order of shingles: similar sets share a key, and the bound by parities never exceeds what two sets have apart."""
    from strataset.llm import resemblance

    r, met = random.Random(12), 0
    for _ in range(2000):
        n = r.choice([1, 2, 4, 5, 9, 10, 33, 100, 400])
        a = [r.getrandbits(64) for _ in range(n)]
        b = r.sample(a, r.randrange(n * 3 // 4, n + 1)) + [r.getrandbits(64) for _ in range(r.randrange(n // 5 + 1))]
        frequent = np.array(sorted(r.sample(a, n // 2)), np.uint64)
        rank = np.array(r.sample(range(1, n + 1), n // 2), np.int64)
        a, b = (np.array(sorted(x, key=lambda _: r.random()), np.uint64) for x in (a, b))
        x, y = resemblance.parities(a), resemblance.parities(b)
        size = min(len(x), len(y))
        least = (resemblance.folded(x, size) ^ resemblance.folded(y, size)).bit_count()
        assert least <= len(set(a.tolist()) ^ set(b.tolist()))
        if len(b) and resemblance.similarity(a, b) >= 0.8:
            met += 1
            assert least <= resemblance.most_apart(0.8) * (len(a) + len(b))
            assert set(resemblance.keys_of(a, frequent, rank)) & set(resemblance.keys_of(b, frequent, rank))
    assert met > 300


@pytest.mark.parametrize("block", [2048, 40])
def test_near_dedup_joins_pairs_in_crowds_of_texts_below_the_similarity(spark, monkeypatch, block):
    """400 pairs of similarity 0.8 or more, each text of which also meets 798 others at about 0.7: no hub stands for all of them."""
    import corpus_pipeline
    from strataset.llm import resemblance

    monkeypatch.setattr(resemblance, "BLOCK", block)
    r = random.Random(21)
    base = [f"w{i}" for i in range(220)]
    changed = lambda words, ats: [f"v{r.randrange(10**9)}" if at in ats else w for at, w in enumerate(words)]
    rows = []
    for i in range(400):
        one = changed(base, {at + r.randrange(40) for at in range(0, 200, 50)})
        rows += [" ".join(one), " ".join(changed(one, {r.randrange(20, 180) for _ in range(4)}))]
    sets = [resemblance.shingles(t) for t in rows]
    assert all(resemblance.similarity(sets[i], sets[i + 1]) >= 0.8 for i in range(0, 800, 2))
    label = list(range(800))
    plain = [set(x.tolist()) for x in sets]
    for i in range(800):
        for j in range(i):
            if label[i] != label[j] and len(plain[i] & plain[j]) >= 0.8 * len(plain[i] | plain[j]):
                low, high = sorted((label[i], label[j]))
                label = [low if x == high else x for x in label]
    want = {i for i, x in enumerate(label) if i == x}
    assert len(want) > 300
    assert {r.doc_id for r in corpus_pipeline.near_dedup(spark, docs_of(spark, rows), SF).collect()} == want


def rows_joined(spark, job):
    """The job's result, and the rows that all joins run by it made."""
    store = spark._jsparkSession.sharedState().statusStore()
    before = store.executionsCount()
    out, rows = job(), 0
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    ran = store.executionsList(before, 10_000)
    for i in range(ran.size()):
        at = ran.apply(i).executionId()
        nodes, metrics = store.planGraph(at).allNodes(), store.executionMetrics(at)
        for node in (nodes.apply(j) for j in range(nodes.size())):
            if "Join" in node.name():
                for m in (node.metrics().apply(j) for j in range(node.metrics().size())):
                    if m.name() == "number of output rows" and metrics.contains(m.accumulatorId()):
                        rows += int(metrics.apply(m.accumulatorId()).replace(",", ""))
    return out, rows


def test_components_walk_the_links_of_dense_groups_once(spark):
    """Eight groups of 40 nodes with all their pairs, hung on a path whose ids rise and fall; every link both ways and twice."""
    r = random.Random(4)
    ids = r.sample(range(-10**9, 10**9), 8 * 40 + 100)
    dense = [(ids[40 * g + i], ids[40 * g + j]) for g in range(8) for i in range(40) for j in range(i)]
    path = list(zip(ids[320:], ids[321:])) + [(ids[40 * g], ids[320 + 12 * g]) for g in range(7)]
    ups = list(zip(range(2 * 10**9, 2 * 10**9 + 70), range(2 * 10**9 + 1, 2 * 10**9 + 71)))
    rows = [x for a, b in dense + path + ups for x in ((a, b), (b, a), (a, b))]
    links = spark.createDataFrame(rows, "a long, b long")
    (got, made), first = rows_joined(spark, lambda: {x.node: x.label for x in simhash.components(links).collect()}), len(dense + path + ups)
    low = min(ids[:280] + ids[320:])
    assert got == {**{i: low for i in ids[:280] + ids[320:]}, **{i: min(ids[280:320]) for i in ids[280:320]}, **{i: 2 * 10**9 for i in range(2 * 10**9, 2 * 10**9 + 71)}}
    assert made < 4 * first
    assert simhash.components(links.limit(0)).count() == 0


def test_near_dedup_goes_on_with_a_link_a_text(spark, monkeypatch):
    """Groups of close copies give many links by fingerprints; later turns, that add a few texts, do not walk them again."""
    from strataset.llm import resemblance

    r = random.Random(6)
    change = lambda words, ats: [f"v{r.randrange(10**9)}" if at in ats else w for at, w in enumerate(words)]
    rows, group = [], []
    for g in range(4):
        base = [f"g{g}w{r.randrange(10**6)}" for _ in range(300)]
        close = [" ".join(change(base, {r.randrange(300)})) for _ in range(80)]
        rows += close + [" ".join(change(base, set(r.sample(range(300), 8)))) for _ in range(5)]
        group += [g] * 85
    sets, label = [set(resemblance.shingles(t).tolist()) for t in rows], list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if label[i] != label[j] and group[i] == group[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                low, high = sorted((label[i], label[j]))
                label = [low if x == high else x for x in label]
    walked = []

    def components(links):
        walked.append(links.count())
        return simhash.components(links)

    monkeypatch.setattr(resemblance, "components", components)
    docs = docs_of(spark, rows)
    node = {x.doc_id: x.node for x in docs.select("doc_id", resemblance.node(F.col("text")).alias("node")).collect()}
    got = {x.node: x.label for x in resemblance.near_copies(docs).collect()}
    assert {frozenset(i for i in node if got.get(node[i], node[i]) == x) for x in {got.get(n, n) for n in node.values()}} == {frozenset(i for i in node if label[i] == x) for x in set(label)}
    assert walked[0] > 2 * len(rows)
    assert len(walked) > 1 and max(walked[1:]) < 2 * len(rows)
