"""HTML extraction by wrapper induction over the pages of a host.

Each page is parsed once into a tree of block elements (runs of equal paragraphs, items
and cells are one node) and the text blocks of its nodes. A host's reference is the tree
of its smallest page_id that has text. Simple tree matching, in which nodes of equal text
weigh double, aligns every page with the reference, so that a block gets a slot. Over the
pages of a host a slot is template where its text never varies and at least half of the
distinct pages have it (equal pages count once); on pages without an article or main
region a slot of links is a menu. What varies is content. Labels only settle what
induction cannot see, as it varies like content: elements that are never content (nav,
footer, aside, form ...), words of class, id and role that name them, and weaker words
only where the slot's text over the host is short or made of links.

Slots are aggregated before the shuffle, so a hot host sends a few rows per task.

Defined cases: null or empty html gives an empty text; a null url has the empty
host; a host with fewer than MIN_PAGES distinct pages, or on which nothing varies, has no
template; broken markup is closed as browsers do; nesting may have any depth; repeated
rows each get a row; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import html as entities
import math
import re
import zlib
from collections import Counter
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strataset import runtime
from strataset.llm.url_filter import canonical

MIN_PAGES = 3
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?][^>]*>", re.S)
ATTRS = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe svg select button".split())
INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr br img".split())
CLOSES_P = frozenset("address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
BORDERS = frozenset("ul ol dl table html body div section article main".split())
OUTSIDE = frozenset("nav footer aside form menu dialog head".split())
#: Runs of these siblings are one node: their number is the text's, not the layout's.
REPEATED = frozenset("p li dt dd tr td th option blockquote pre h2 h3 h4 h5 h6".split())
NOISE = re.compile(r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|nav\w*|menu\w*|sidebar|footer|header|masthead|cookies?|notices?|consent|popup|modal|comments?|disqus|repl(?:y|ies)|breadcrumbs?|newsletter)(?=$|[\s_-])", re.I)
#: Words that content may carry too: the host's pages decide.
WEAK = re.compile(r"(?:^|[\s_-])(?:banner|promo\w*|side|social|share|sharing|related|subscribe|login|search|widgets?)(?=$|[\s_-])", re.I)
FLAG_NOISE, FLAG_ARTICLE, FLAG_MAIN, FLAG_WEAK = 1, 2, 4, 8
#: A weak word counts where a slot's mean text is shorter than this, or half of it is links.
SHORT = 80


class Page:
    """Nodes (label, parent, children) of block elements and the text segments between their borders."""

    def __init__(self, source: str):
        self.labels, self.parents, self.flags = ["#"], [-1], [0]
        self.segments: list[tuple[int, list[str], list[int]]] = []  # node, pieces, [characters, of these in links]
        stack: list[tuple[str, int]] = [("#", 0)]
        at, fresh, n, links, open_tags = 0, True, len(source), 0, Counter()

        def text(upto: int):
            nonlocal fresh
            if upto > at:
                if fresh or not self.segments or self.segments[-1][0] != stack[-1][1]:
                    self.segments.append((stack[-1][1], [], [0, 0]))
                    fresh = False
                self.segments[-1][1].append(source[at:upto])
                self.segments[-1][2][0] += upto - at
                if links:
                    self.segments[-1][2][1] += upto - at

        for m in TOKEN.finditer(source):
            if m.start() < at:
                continue
            text(m.start())
            at = m.end()
            if not m[2]:
                continue
            tag = m[2].lower()
            if m[1]:
                if open_tags[tag]:
                    while True:
                        t, node = stack.pop()
                        open_tags[t] -= 1
                        if node != stack[-1][1]:
                            fresh = True
                        if t == tag:
                            break
                    links = open_tags["a"]
                continue
            if tag in RAW:
                end = re.compile(rf"</{re.escape(tag)}[^>]*>", re.I).search(source, at)
                if not m[3].endswith("/"):
                    at = end.end() if end else n
                continue
            if tag in VOID:
                if tag in ("br", "hr") and self.segments and not fresh:
                    self.segments[-1][1].append(" ")
                continue
            if tag in CLOSES_P and open_tags["p"]:
                while stack[-1][0] in INLINE or stack[-1][0] == "p":
                    was = stack.pop()[0]
                    open_tags[was] -= 1
                    fresh = True
                    if was == "p":
                        break
            for closed in SIBLINGS.get(tag, ()):
                for depth in range(len(stack) - 1, 0, -1):
                    if stack[depth][0] == closed:
                        open_tags.subtract(t for t, _ in stack[depth:])
                        del stack[depth:]
                        fresh = True
                        break
                    if stack[depth][0] in BORDERS:
                        break
            marks = " ".join(v for a in ATTRS.finditer(m[3]) for v in a.groups()[1:] if v) if m[3] else ""
            noisy = bool(marks and tag not in ("html", "body", "article", "main") and NOISE.search(marks))
            open_tags[tag] += 1
            links = open_tags["a"]
            weak = bool(marks and tag not in ("html", "body", "article", "main") and WEAK.search(marks))
            if tag in INLINE and not noisy:
                stack.append((tag, stack[-1][1]))
                continue
            parent = stack[-1][1]
            inside = self.flags[parent] & (FLAG_ARTICLE | FLAG_MAIN)
            only_head = bool(re.fullmatch(r"[\s\w-]*header[\s\w-]*", marks)) and not re.search(r"site|page|top|main", marks)
            noise = self.flags[parent] & FLAG_NOISE or tag in OUTSIDE or (tag == "header" and not inside) or (noisy and not (inside and only_head))
            self.labels.append(f"{tag}.{marks}" if marks else tag)
            self.parents.append(parent)
            self.flags.append((FLAG_NOISE if noise else 0) | inside | (FLAG_ARTICLE if tag == "article" else 0) | (FLAG_MAIN if tag == "main" or "main" in marks.split() else 0) | (FLAG_WEAK if weak else self.flags[parent] & FLAG_WEAK))
            stack.append((tag, len(self.labels) - 1))
            fresh = True
        text(n)

    def blocks(self) -> list[tuple[int, str, int]]:
        """(node, text, share of it in links in per cent) in page order."""
        out = []
        for node, parts, (chars, linked) in self.segments:
            t = " ".join(entities.unescape("".join(parts)).split())
            if t:
                out.append((node, t, 100 * linked // max(1, chars)))
        return out

    def folded(self, texts: dict[int, str] | None = None) -> tuple[list[tuple[str, int, int]], list[int]]:
        """Tree with runs of equal REPEATED siblings as one node: (label, parent, code of its own text) in order, and each node's folded number."""
        children: list[list[int]] = [[] for _ in self.labels]
        for i, p in enumerate(self.parents[1:], 1):
            children[p].append(i)
        nodes, where = [[self.labels[0], -1, []]], [0] * len(self.labels)
        queue = [(0, [0])]
        for number, members in queue:
            last = None
            for child in (c for m in members for c in children[m]):
                label = self.labels[child]
                if last is None or nodes[last[0]][0] != label or label.split(".", 1)[0] not in REPEATED:
                    nodes.append([label, number, []])
                    last = (len(nodes) - 1, [])
                    queue.append(last)
                last[1].append(child)
                where[child] = last[0]
        for node, text in (texts or {}).items():
            nodes[where[node]][2].append(text)
        return [(label, p, zlib.crc32("\n".join(own).encode()) if own else 0) for label, p, own in nodes], where


def kept(page: Page) -> list[tuple[int, str]]:
    """Blocks that no label calls noise: those of the article or main region, or of the whole page where it has neither."""
    blocks = [(n, t) for n, t, _ in page.blocks() if not page.flags[n] & FLAG_NOISE]
    for flag in (FLAG_ARTICLE, FLAG_MAIN):
        inside = [(n, t) for n, t in blocks if page.flags[n] & flag]
        if inside:
            return inside
    return blocks


def encode(nodes) -> str:
    return "\x1e".join(f"{p}\x1f{code}\x1f{label}" for label, p, code in nodes)


def decode(tree: str) -> list[tuple[str, int, int]]:
    return [(label, int(p), int(code)) for p, code, label in (x.split("\x1f", 2) for x in tree.split("\x1e"))]


def classes(nodes, numbers: dict, common: set) -> list[int]:
    """A number for each node's subtree: equal where labels, own codes that both trees have, and children are equal."""
    kids: list[list[int]] = [[] for _ in nodes]
    out = [0] * len(nodes)
    for i in range(len(nodes) - 1, -1, -1):  # children come after their parents
        label, p, code = nodes[i]
        out[i] = numbers.setdefault((label, code if code in common else 0, tuple(reversed(kids[i]))), len(numbers))
        if i:
            kids[p].append(out[i])
    return out


def row_after(above, g):
    """A row of the table of best weights from that above it and the gains of one child with all others."""
    if isinstance(above, np.ndarray):
        return np.maximum.accumulate(np.concatenate(([0], np.maximum(above[1:], above[:-1] + g))))
    row = [0]
    for j, x in enumerate(g):
        row.append(max(above[j + 1], row[j], above[j] + x))
    return row


def pairing(u: list[int], v: list[int], gains) -> tuple[list[tuple[int, int]], int]:
    """Places of the pairs that match most weight in order, and that weight; gains(c) has c's gain with each of v.

    Equal last and first children are each other's partner, which no other choice exceeds. Of the table between them every
    step-th row is kept and the rows between are made again on the way back, so that memory grows less than the table.
    """
    found, low, m, n = [], 0, len(u), len(v)
    while m and n and u[m - 1] == v[n - 1]:
        m, n = m - 1, n - 1
        found.append((m, n))
    while low < min(m, n) and u[low] == v[low]:
        found.append((low, low))
        low += 1
    weight = sum(int(gains(u[i])[j]) for i, j in found)
    if low == min(m, n):
        return found, weight
    rows = m - low
    step = math.isqrt(rows) + 1
    # lists for short rows, arrays for long ones: the same numbers, in less time
    row = [0] * (n - low + 1) if n - low < 64 else np.zeros(n - low + 1, np.int64)
    kept = [row]
    for i in range(rows):
        row = row_after(row, gains(u[low + i])[low:n])
        if (i + 1) % step == 0:
            kept.append(row)
    weight += int(row[-1])
    i, j = rows, n - low
    for block in range((rows - 1) // step, -1, -1):
        start = block * step
        if i <= start or not j:
            continue
        made = [kept[block]]
        for at in range(start, i):
            made.append(row_after(made[-1], gains(u[low + at])[low:n]))
        while i > start and j:
            g = gains(u[low + i - 1])[low + j - 1]
            now, above = made[i - start], made[i - start - 1]
            if g and now[j] == above[j - 1] + g:
                found.append((low + i - 1, low + j - 1))
                i, j = i - 1, j - 1
            elif now[j] == above[j]:
                i -= 1
            else:
                j -= 1
    return found, weight


def match(a, b) -> dict[int, int]:
    """Simple tree matching without recursion: which node of b each matched node of a has.

    Matched are nodes of equal label, in order, below matched parents, so that most weight is matched; a node weighs one,
    and two where its own text is that of its partner. Equal subtrees are weighed once, and subtrees that have no text in
    common as the same ones without texts, so a wide node costs the pairs of its different children.
    """
    numbers: dict[tuple, int] = {}
    common = {x[2] for x in a} & {x[2] for x in b} - {0}
    class_a, class_b = classes(a, numbers, common), classes(b, numbers, common)
    plain_of = dict(zip(class_a + class_b, classes(a, numbers, set()) + classes(b, numbers, set()), strict=True))
    shapes = list(numbers)
    held: list[frozenset] = []
    for _, code, kids in shapes:  # children have lower numbers
        held.append(frozenset({code} if code else ()).union(*[held[k] for k in kids]))
    gain: dict[tuple[int, int], int] = {}

    def plain(x):
        return plain_of.get(x, x)

    def key(x, y):
        return (x, y) if not held[x].isdisjoint(held[y]) else (plain(x), plain(y))

    def by_code(different):
        places: dict[int, list[int]] = {}
        for i, d in enumerate(different):
            for code in held[d]:
                places.setdefault(code, []).append(i)
        return places

    def alike(c, different, places):
        """Places of those that have a text in common with c, and its label."""
        return {i for code in held[c] for i in places.get(code, ()) if shapes[c][0] == shapes[different[i]][0]}

    def needed(u, v):
        """Pairs of classes whose gains the children u and v are matched by."""
        different = sorted(set(v))
        places, out = by_code(different), set()
        for p in {plain(c) for c in u}:
            out.update((p, q) for q in {plain(d) for d in different} if shapes[p][0] == shapes[q][0])
        for c in set(u):
            out.update((c, different[i]) for i in alike(c, different, places))
        return [p for p in out if p not in gain]

    def gains_with(v):
        """For a child's class its gains with each of v."""
        different = sorted(set(v))
        places, plains = by_code(different), [plain(d) for d in different]
        place = {d: i for i, d in enumerate(different)}
        where, bases = [place[d] for d in v], {}
        wide = np.array(where, np.int64) if len(v) >= 64 else None

        def of(c):
            p = plain(c)
            base = bases.get(p)
            if base is None:
                with_plain = {q: gain[p, q] if shapes[p][0] == shapes[q][0] else 0 for q in set(plains)}
                base = [with_plain[q] for q in plains]
                base = bases[p] = base if wide is None else np.array(base, np.int64)
            few = base.copy()
            for i in alike(c, different, places):
                few[i] = gain[c, different[i]]
            return [few[i] for i in where] if wide is None else few[wide]

        return of

    def weigh(x, y):
        stack = [key(x, y)]
        while stack:
            x, y = stack[-1]
            if (x, y) in gain:
                stack.pop()
                continue
            u, v = shapes[x][2], shapes[y][2]
            own = 1 + (shapes[x][1] == shapes[y][1] != 0)
            todo = needed(u, v) if u and v else ()
            if todo:
                stack.extend(todo)
                continue
            stack.pop()
            gain[x, y] = own + (pairing(u, v, gains_with(v))[1] if u and v else 0)

    kids_a: list[list[int]] = [[] for _ in a]
    kids_b: list[list[int]] = [[] for _ in b]
    for kids, nodes in ((kids_a, a), (kids_b, b)):
        for i, node in enumerate(nodes[1:], 1):
            kids[node[1]].append(i)
    weigh(class_a[0], class_b[0])
    out, queue = {}, [(0, 0)]
    for x, y in queue:
        out[x] = y
        if kids_a[x] and kids_b[y]:
            u, v = [class_a[c] for c in kids_a[x]], [class_b[d] for d in kids_b[y]]
            for pair in needed(u, v):
                weigh(*pair)
            queue += sorted((kids_a[x][i], kids_b[y][j]) for i, j in pairing(u, v, gains_with(v))[0])
    return out


def align(tree: str, reference: str) -> list[str]:
    """Slot of every node of a tree: the reference node it matches, or a path of its own."""
    a = decode(tree)
    if tree == reference:
        return [f"r{i}" for i in range(len(a))]
    met = match(a, decode(reference))
    slots = [""] * len(a)
    for i, (label, p, _) in enumerate(a):
        slots[i] = f"r{met[i]}" if i in met else f"{slots[p]}/{label}" if len(slots[p]) < 400 else f"{zlib.crc32(slots[p].encode())}/{label}"
    return slots


PARSED = "page_id long, url string, host string, tree string, code long, nodes array<int>, kinds array<int>, links array<int>, texts array<string>"


def parse(batches):
    for b in batches:
        out: list[list] = [[] for _ in range(6)]
        for source in b.column(3).to_pylist():
            page = Page(source or "")
            blocks = page.blocks()
            own: dict[int, str] = {}
            for n, t, _ in blocks:
                own[n] = f"{own[n]}\n{t}" if n in own else t
            nodes, where = page.folded(own)
            texts = [t for _, t, _ in blocks]
            code = int.from_bytes(blake2b("\n".join(texts).encode(), digest_size=8).digest(), "little", signed=True) if texts else None
            for c, x in zip(out, (encode(nodes), code, [where[n] for n, _, _ in blocks], [page.flags[n] for n, _, _ in blocks], [k for _, _, k in blocks], texts), strict=True):
                c.append(x)
        types = (pa.string(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.list_(pa.string()))
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), *[pa.array(c, t) for c, t in zip(out, types, strict=True)]], names=["page_id", "url", "host", "tree", "code", "nodes", "kinds", "links", "texts"])


class Slots:
    """Slots of the last trees; trees of one shape and text are aligned once."""

    def __init__(self):
        self.memo: dict[tuple[str, str], list[str]] = {}

    def of(self, tree: str, reference: str) -> list[str]:
        if len(self.memo) > 2000:
            self.memo.clear()
        got = self.memo.get((tree, reference))
        if got is None:
            got = self.memo[tree, reference] = align(tree, reference)
        return got


SEEN = "host string, slot string, code long, page long, chars long, linked long, weak boolean, free boolean"


def observe(batches):
    """A row for each slot of each page: codes of its text and of the page, characters, of these in links, whether a weak word marks it,
    and whether the page has no article or main region."""
    memo = Slots()
    for b in batches:
        out: list[list] = [[] for _ in range(8)]
        host, tree, code, nodes, kinds, links, texts, reference = (b.column(i).to_pylist() for i in range(8))
        for h, t, page, ns, ks, ls, xs, r in zip(host, tree, code, nodes, kinds, links, texts, reference, strict=True):
            if page is None:
                continue
            slots = memo.of(t, r)
            free = not any(k & (FLAG_ARTICLE | FLAG_MAIN) and not k & FLAG_NOISE for k in ks)
            own: dict[str, list] = {}
            for n, k, link, x in zip(ns, ks, ls, xs, strict=True):
                v = own.setdefault(slots[n], [[], 0, 0, False])
                v[0].append(x)
                v[1] += len(x)
                v[2] += len(x) * link // 100
                v[3] = v[3] or bool(k & FLAG_WEAK)
            for s, (all_texts, chars, linked, weak) in own.items():
                for c, x in zip(out, (h, s, zlib.crc32("\n".join(all_texts).encode()), page, chars, linked, weak, free), strict=True):
                    c.append(x)
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.string(), pa.string(), *[pa.int64()] * 4, pa.bool_(), pa.bool_()), strict=True)], names=["host", "slot", "code", "page", "chars", "linked", "weak", "free"])


def content(slots, kinds, texts, nodes, fixed: set, menus: set, minor: set) -> list[str]:
    """A page's content, given the verdicts on its host's slots."""
    shown = [(k, n, x) for n, k, x in zip(nodes, kinds, texts, strict=True) if not k & FLAG_NOISE]
    region = next((f for f in (FLAG_ARTICLE, FLAG_MAIN) if any(k & f for k, _, _ in shown)), 0)
    out = []
    for k, n, x in shown:
        if region and not k & region:
            continue
        slot = slots[n]
        if slot not in fixed and not (k & FLAG_WEAK and slot in minor) and (region or slot not in menus):
            out.append(x)
    return out


def compose(batches):
    memo = Slots()
    for b in batches:
        page_id, url, tree, nodes, kinds, texts, reference, fixed, menus, minor = (b.column(i).to_pylist() for i in range(10))
        out = []
        for t, ns, ks, xs, r, *verdicts in zip(tree, nodes, kinds, texts, reference, fixed, menus, minor, strict=True):
            fx, me, mi = (set(v or ()) for v in verdicts)
            slots = memo.of(t, r) if r is not None and xs and (fx or me or mi) else [""] * (max(ns, default=0) + 1)
            out.append(" ".join(content(slots, ks, xs, ns, fx, me, mi)))
        yield pa.RecordBatch.from_arrays([pa.array(page_id, pa.int64()), pa.array(url, pa.string()), pa.array(out, pa.string()), pa.array([len(x) for x in out], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame, min_pages: int = MIN_PAGES) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    parsed, _ = runtime.stage(pages.select(F.col("page_id").cast("long"), "url", canonical(F.col("url"))[0].alias("host"), "html").mapInArrow(parse, PARSED), "parsed", "zstd")
    some = parsed.where("code IS NOT NULL")
    first = some.groupBy("host").agg(F.min(F.struct(F.coalesce("page_id", F.lit(1 << 62)), "tree")).alias("m"), F.approx_count_distinct("code", 0.02).alias("pages")).select("host", F.col("m.tree").alias("reference"), "pages")
    references, _ = runtime.sized_broadcast(first, "references")
    seen = some.join(references, "host").select("host", "tree", "code", "nodes", "kinds", "links", "texts", "reference").mapInArrow(observe, SEEN)
    slots = seen.groupBy("host", "slot").agg(
        F.min("code").alias("least"), F.max("code").alias("most"), F.approx_count_distinct("page", 0.02).alias("n"),
        F.sum("chars").alias("chars"), F.sum("linked").alias("linked"), F.count(F.lit(1)).alias("rows"), F.max("weak").alias("weak"), F.max("free").alias("free"))
    same = F.col("least") == F.col("most")
    often = F.col("n") >= F.greatest(F.lit(min_pages), F.col("pages") / 2)
    menu = F.col("free") & (F.col("n") >= min_pages) & (F.col("linked") >= 0.9 * F.col("chars"))
    minor = F.col("weak") & ((F.col("chars") < SHORT * F.col("rows")) | (2 * F.col("linked") >= F.col("chars")))
    judged = slots.join(references.select("host", "pages"), "host")
    wrapper = judged.groupBy("host").agg(
        F.collect_list(F.when(same & often, F.col("slot"))).alias("fixed"), F.collect_list(F.when(menu, F.col("slot"))).alias("menus"),
        F.collect_list(F.when(minor, F.col("slot"))).alias("minor"), F.max(~same).alias("varies"))  # fmt: skip # a host's slots, not its pages
    wrapper = wrapper.select("host", F.when(F.col("varies"), F.col("fixed")).alias("fixed"), "menus", "minor")
    wrappers, _ = runtime.sized_broadcast(first.join(wrapper, "host", "left").drop("pages"), "wrappers")
    return parsed.join(wrappers, "host", "left").select("page_id", "url", "tree", "nodes", "kinds", "texts", "reference", "fixed", "menus", "minor").mapInArrow(compose, "page_id long, url string, text string, n_chars long")
