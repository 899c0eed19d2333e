"""HTML extraction: what the induced wrapper decides, tree matching against brute force, depth, odd pages."""

import random
import re
from functools import lru_cache

import pytest
from pyspark.sql import functions as F

from strataset.llm import extraction as x

HTML = "page_id long, url string, html string"


def run(spark, pages, **options):
    rows = [(i, u, h) for i, (u, h) in enumerate(pages)]
    return {r.page_id: r.text for r in x.extract(spark.createDataFrame(rows, HTML), **options).collect()}


def tree(*nodes):
    return x.encode([(label, p, 0) for label, p in nodes])


def test_tree_matching_aligns_in_order():
    a = tree(("#", -1), ("x", 0), ("y", 0), ("p", 2))
    b = tree(("#", -1), ("y", 0), ("z", 0), ("p", 1))
    assert x.align(a, b) == ["r0", "r0/x", "r1", "r3"]


def random_tree(r, n):
    nodes = [("#", -1, 0)]
    for i in range(1, n):
        nodes.append((r.choice("ab"), r.randrange(max(0, i - 4), i), r.choice([0, 0, 7])))
    return nodes


def brute_weight(a, b):
    """The most weight that simple tree matching can match, by trying every order-keeping choice."""
    kids = lambda t, i: [j for j in range(len(t)) if t[j][1] == i]

    @lru_cache(None)
    def node(i, j):
        return 0 if a[i][0] != b[j][0] else 1 + (a[i][2] == b[j][2] != 0) + forest(tuple(kids(a, i)), tuple(kids(b, j)))

    @lru_cache(None)
    def forest(u, v):
        if not u or not v:
            return 0
        return max(forest(u[1:], v), forest(u, v[1:]), node(u[0], v[0]) + forest(u[1:], v[1:]))

    return node(0, 0)


def test_matching_weighs_as_much_as_brute_force():
    r = random.Random(4)
    for _ in range(300):
        a, b = random_tree(r, r.randrange(1, 12)), random_tree(r, r.randrange(1, 12))
        met = x.match(a, b)
        assert sum(1 + (a[i][2] == b[j][2] != 0) for i, j in met.items()) == brute_weight(tuple(a), tuple(b))
        assert len(set(met.values())) == len(met) and all(a[i][0] == b[j][0] for i, j in met.items())
        assert all(met[a[i][1]] == b[j][1] for i, j in met.items() if i)


@pytest.mark.parametrize("n", [5, 70, 260])
def test_wide_nodes_are_matched_like_narrow_ones(n):
    """Children by turns of two labels, one of them put first on one side: all others still find theirs, at any width."""
    kids = [("div" if i % 3 else "section", 0, 100 + i) for i in range(n)]
    a, b = [("#", -1, 0), ("section", 0, 7), *kids], [("#", -1, 0), *kids, ("div", 0, 9)]
    met = x.match(a, b)
    assert sum(1 + (a[i][2] == b[j][2] != 0) for i, j in met.items()) >= 1 + 2 * n
    assert all(met[i + 2] == i + 1 for i in range(n))


PLAIN = "<html><body><div><p>The Daily Page</p><p>Est. 1900</p></div><div><h1>Head {0}</h1><p>First {0} here.</p>{1}<p>Last of {0}.</p></div><div><p>All rights kept by us</p></div></body></html>"


def test_templates_without_telling_labels_are_found_by_induction(spark):
    pages = [(f"http://a.org/{i}", PLAIN.format(f"w{i}", "<p>More.</p>" * (i % 3))) for i in range(6)]
    want = {i: " ".join([f"Head w{i}", f"First w{i} here.", *["More."] * (i % 3), f"Last of w{i}."]) for i in range(6)}
    assert run(spark, pages) == want
    off = run(spark, pages, min_pages=1 << 40)
    assert all(off[i] == f"The Daily Page Est. 1900 {want[i]} All rights kept by us" for i in want)


def test_copies_of_a_page_do_not_make_its_blocks_template(spark):
    """Three copies have a quotation that the other pages lack; a row repeated is one page."""
    page = lambda i, more="": ("http://b.org/x", f"<article><h1>H {i}</h1><p>Text {i}</p>{more}</article>")
    pages = [page(0), page(1), page(2), *[page(3, "<blockquote>Said once</blockquote>")] * 3, page(4), page(5)]
    got = run(spark, pages)
    assert all(got[i] == "H 3 Text 3 Said once" for i in (3, 4, 5)) and got[0] == "H 0 Text 0"
    assert all(t == "H 1 Text 1" for t in run(spark, [page(1)] * 6).values())


def test_menus_by_their_links_and_weak_words_by_the_host(spark):
    menu = lambda i: "<div><ul>" + "".join(f"<li><a href=#>Item {i} {j}</a></li>" for j in range(4)) + "</ul></div>"
    long = "is told in words enough that no one takes it for a button or a link, over more than a line " * 2
    pages = [("http://c.org/", f"{menu(i)}<div class=related><p>Case {i} {long}</p></div><div class=share><p>Tell {i}</p></div><div><p>Body {i}</p></div>") for i in range(5)]
    got = run(spark, pages)
    assert all(got[i] == f"Case {i} {long.strip()} Body {i}" for i in range(5))


@pytest.mark.parametrize("page", ["<div><h1>A x</h1><div class=lead><p>B x</p></div><div class=body><p>C x longer</p></div></div>", "<div><p>A x</p><ul><li>B x is long</li><li>C x longer</li></ul></div>", "<section><p>A x</p></section><section><p>B x of</p><p>C x longer</p></section>"])
def test_pages_without_article_keep_all_blocks(page):
    assert [t[0] for _, t in x.kept(x.Page(page + "<nav><p>N</p></nav>"))] == ["A", "B", "C"]


def test_deep_wide_odd_and_repeated_pages(spark, monkeypatch):
    deep = lambda i: "<div>" * 5000 + f"<p>deep {i}</p>" + "</div>" * 5000
    wide = lambda i: "".join(f"<div><p>w{i} {j}</p></div>" for j in range(300))
    pages = [("http://d.org/", deep(i)) for i in range(4)] + [("http://e.org/", wide(i)) for i in range(4)]
    pages += [(None, "<p>no url</p>"), ("http://f.org/", None), ("http://f.org/", ""), ("http://f.org/", "<p>a &lt; b<p>c  d"), ("http://g.org/", "<p>" + "long " * 200_000), ("no scheme", "<p>x")]
    got = run(spark, pages)
    assert [got[i] for i in range(4)] == [f"deep {i}" for i in range(4)]
    assert got[4] == " ".join(f"w0 {j}" for j in range(300))
    assert [got[i] for i in (8, 9, 10, 11, 13)] == ["no url", "", "", "a < b c d", "x"] and len(got[12]) == 999_999
    df = spark.createDataFrame([(1, "http://h.org/", "<p>a"), (1, "http://h.org/", "<p>a")], HTML).withColumns({"text": F.lit("clash"), "host": F.lit("clash"), "tree": F.lit(1)})
    assert [(r.page_id, r.text, r.n_chars) for r in x.extract(df).collect()] == [(1, "a", 1)] * 2
    assert x.extract(df.where("false")).count() == 0


def test_given_pages_against_their_article(spark):
    """The given layout states its article: its text, by another parser."""
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = {r.page_id: r.text for r in x.extract(pages).collect()}
    import html

    for r in pages.collect():
        part = re.search(r"<article>(.*?)</article>", r.html or "", re.S)
        if part:
            plain = re.sub(r"<!--.*?-->|<(script|style).*?</\1>", " ", part[1], flags=re.S)
            blocks = [" ".join(html.unescape(re.sub(r"<(?!/?(?:p|h1|br)\b)[^>]*>", "", b)).split()) for b in re.split(r"</?(?:p|h1|br)\b[^>]*>", plain)]
            assert got[r.page_id] == " ".join(b for b in blocks if b), r.page_id
