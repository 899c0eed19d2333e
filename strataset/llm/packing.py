"""Best-fit packing of token sequences by exact-complement hashing.

The plan depends only on how many pieces have each length, so it is made from a
histogram of at most ``capacity`` rows: single, pair and triple length sums that
fill a gap exactly are looked up under availability counts and consumed with
multiplicities; what is left goes best-fit, longest first. Every row is then
placed by its rank within its length, by a binary search in the sorted table of its
length, without moving texts or tokens again.

Words are encoded once and remembered only where the tokenizer is seen to lower-case,
to drop white space and to end words by a mark; with any other, whole texts are encoded.

Defined cases: a null or empty text is one piece holding only the end id; equal
rows are separate pieces; an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strataset import runtime

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
#: Words kept by one Python worker.
MEMO_WORDS = 600_000
#: Characters of text, and words of a long text, that are looked up together.
SLICE, SLICE_WORDS = 1 << 21, 1 << 18
#: Rows of a batch that are taken out of it together.
ROWS = 1024


class Remembered:
    """Words met and their ids, as rows of one table. When it holds more than `most` words it forgets them all."""

    def __init__(self, most: int, learn):
        self.most, self.learn = most, learn
        self.forget()

    def forget(self) -> None:
        self.rows: dict[str, int] = {}
        self.ids, self.starts = np.zeros(0, "<u4"), np.zeros(1, np.int64)

    def ids_of(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all words in order, and where each word's end."""
        if len(self.rows) > self.most:
            self.forget()
        at = np.fromiter(map(self.rows.get, words, repeat(-1)), np.int64, len(words))
        unknown = np.flatnonzero(at < 0).tolist()
        if unknown:
            new = list({words[i] for i in unknown})
            data = self.learn(new)
            self.rows.update(zip(new, range(len(self.starts) - 1, len(self.starts) - 1 + len(new)), strict=True))
            self.starts = np.concatenate((self.starts, self.starts[-1] + np.cumsum(np.fromiter(map(len, data), np.int64, len(data)) // 4)))
            self.ids = np.concatenate((self.ids, np.frombuffer(b"".join(data), "<u4")))
            at[unknown] = [self.rows[words[i]] for i in unknown]
        first = self.starts[at]
        sizes = self.starts[at + 1] - first
        ends = np.cumsum(sizes)
        return self.ids[np.arange(ends[-1] if len(ends) else 0) + np.repeat(first - ends + sizes, sizes)], ends


#: A word of plain Latin letters with a run of marks behind it is encoded as those two parts.
PLAIN = re.compile("([a-zA-Z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+)([!-&(-/:-@\\[-`{-~]*)")


#: Texts by which a tokenizer is probed.
PROBES = ("It's a TEST, isn't it? (No.)  Two  spaces\tand\nlines", "caf\u00e9 \u0130stanbul na\u00efve \u00dcBER stra\u00dfe x_y --foo-- 1234.5 e.g. a/b", "\u65e5\u672c\u8a9e \ud55c\uad6d\uc5b4 \u0440\u0443\u0441\u0441\u043a\u0438\u0439 \u05e2\u05d1\u05e8 \U0001f600\U0001f600", "a", "A b", " lead", "trail ")


def by_words(tok) -> bool:
    """Whether the ids of a text are those of its words between blanks, in lower case, each with a mark at its end."""
    ids = lambda t: tok.encode(t, add_special_tokens=False).ids
    names = {i: t for t, i in tok.get_vocab().items()}
    for text in PROBES:
        words = text.split()
        if ids(text) != [i for w in words for i in ids(w)]:
            return False
        for w in words:
            m = PLAIN.fullmatch(w)
            if m and ids(w) != ids(m[1].lower()) + (ids(m[2]) if m[2] else []):
                return False
            if m and [names.get(i, "").endswith("</w>") for i in ids(m[1].lower())] != [False] * (len(ids(m[1].lower())) - 1) + [True]:
                return False
    return True


def encoder(path: str):
    """texts -> little-endian uint32 ids of each. Words between white space are encoded once and remembered:
    the tokenizer drops white space before merging, so no id spans two of them."""
    from tokenizers import Tokenizer

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    cache = runtime.worker_cache()
    if ("encoder", path) not in cache:
        cache["encoder", path] = made_encoder(Tokenizer.from_file(path))
    return cache["encoder", path]


def made_encoder(tok):
    names = {i: t for t, i in tok.get_vocab().items()}
    ends_word = np.array([names.get(i, "").endswith("</w>") for i in range(max(names) + 1)])

    def ids_of(texts: list[str]) -> list[bytes]:
        out = []
        for at in range(0, len(texts), 5_000):
            out += [np.array(e.ids, "<u4").tobytes() for e in tok.encode_batch_fast(texts[at : at + 5_000], add_special_tokens=False)]
        return out

    def ids_of_parts(parts: list[str]) -> list[bytes]:
        """Each part is one word to the tokenizer, so its ids are those up to the next id that ends a word."""
        out = []
        for at in range(0, len(parts), 10_000):
            some = parts[at : at + 10_000]
            ids = np.array(tok.encode_batch_fast([" ".join(some)], add_special_tokens=False)[0].ids, "<u4")
            ends = (4 * np.flatnonzero(ends_word[ids]) + 4).tolist()
            if len(ends) != len(some):
                out += ids_of(some)
                continue
            data = ids.tobytes()
            out += [data[a:b] for a, b in zip([0, *ends], ends, strict=False)]
        return out

    def learn(words: list[str]) -> list[bytes]:
        heads, tails = [], []  # of each word its letters and the marks behind them; None where it is not so
        for w in words:
            if w.isascii() and w.isalpha():
                heads.append(w.lower())
                tails.append("")
            elif m := PLAIN.fullmatch(w):
                heads.append(m[1].lower())
                tails.append(m[2])
            else:
                heads.append(None)
                tails.append(w)
        letters, marks = list(set(heads) - {None}), list(set(tails))
        known = dict(zip(letters, ids_of_parts(letters), strict=True))
        known[None] = b""
        ends = dict(zip(marks, ids_of(marks), strict=True))
        return [known[h] + ends[t] for h, t in zip(heads, tails, strict=True)]

    memo = Remembered(MEMO_WORDS, learn) if by_words(tok) else None

    def slices(texts: list[str]) -> Iterator[list[str]]:
        some, size = [], 0
        for text in texts:
            if some and size + len(text) > SLICE:
                yield some
                some, size = [], 0
            some.append(text)
            size += len(text)
        yield some

    def ids_of_long(text: str) -> bytes:
        out, rest = [], [text]
        while rest:
            words = rest[0].split(None, SLICE_WORDS)
            rest = [words.pop()] if len(words) > SLICE_WORDS else []
            out.append(memo.ids_of(words)[0].tobytes())
        return b"".join(out)

    def encode_all(texts: list[str]) -> Iterator[bytes]:
        for some in slices(texts):
            # str.split would cut at these marks, the tokenizer does not
            apart = [memo is None or "\x1c" in t or "\x1d" in t or "\x1e" in t or "\x1f" in t for t in some]
            if len(some) == 1 and not apart[0] and len(some[0]) > SLICE:
                yield ids_of_long(some[0])
                continue
            words = [[] if a else t.split() for t, a in zip(some, apart, strict=True)]
            ids, ends = memo.ids_of([w for ws in words for w in ws]) if memo else (None, None)
            upto = np.cumsum([len(ws) for ws in words])
            lo = 0
            for text, a, n in zip(some, apart, upto.tolist(), strict=True):
                if a:
                    yield ids_of([text])[0]
                else:
                    hi = int(ends[n - 1]) if n else 0
                    yield ids[lo:hi].tobytes()
                    lo = hi

    return encode_all


def pieces(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """Tokenise whole texts, append the end id, cut only what exceeds capacity."""
    end = int(end_id).to_bytes(4, "little")
    step = 4 * capacity

    def cut(batches):
        encode_all = encoder(tokenizer)
        for b in batches:
            out: list[list] = [[], [], [], [], []]
            for first in range(0, b.num_rows, ROWS):
                ids_and_texts = b.slice(first, ROWS)
                for doc_id, ids in zip(ids_and_texts.column(0).to_pylist(), encode_all([t or "" for t in ids_and_texts.column(1).to_pylist()]), strict=True):
                    ids += end
                    for piece, at in enumerate(range(0, len(ids), step)):
                        part = ids[at : at + step]
                        for col, v in zip(out, (doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part)), strict=True):
                            col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(runtime.trimmed(cut, keep=True), PIECES)


def plan(counts: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Patterns of lengths with how often each is used; every piece is in exactly one."""
    left = np.zeros(capacity + 1, np.int64)
    for length, n in counts.items():
        left[length] = n
    bins: list[tuple[tuple[int, ...], int]] = []

    def usable(lengths: tuple[int, ...]) -> int:
        return min(int(left[x]) // lengths.count(x) for x in set(lengths))

    def consume(lengths: tuple[int, ...]) -> int:
        n = usable(lengths)
        if n > 0:
            for x in lengths:
                left[x] -= n
            bins.append((lengths, n))
        return n

    def complements(gap: int, most: int) -> Iterator[tuple[int, ...]]:
        """Available lengths of at most `most` that sum to gap: singles, then pairs, then triples, largest part first."""
        if gap <= most and left[gap]:
            yield (gap,)
        have = np.flatnonzero(left[: min(gap, most + 1)])
        pair = have[(have * 2 >= gap) & (left[gap - have] > 0)][::-1]
        yield from ((int(a), gap - int(a)) for a in pair)
        for a in have[have * 3 >= gap][::-1]:
            rest = gap - int(a)
            b = have[(have <= a) & (have * 2 >= rest) & (have < rest)]
            for x in b[left[rest - b] > 0][::-1]:
                yield int(a), int(x), rest - int(x)

    for length in range(capacity, 0, -1):
        if left[length] and length == capacity:
            consume((length,))
        elif left[length]:
            for parts in complements(capacity - length, length):
                if not left[length]:
                    break
                consume((length, *parts))
    # best fit of the rest, longest first, whole groups of equal bins at once
    open_bins: dict[int, list[list]] = {}
    for length in range(capacity, 0, -1):
        n = int(left[length])
        while n:
            gap = next((g for g in range(length, capacity + 1) if open_bins.get(g)), None)
            if gap is None:
                each = capacity // length
                for size, many in ((each, n // each), (n % each, 1)):
                    if size and many:
                        open_bins.setdefault(capacity - size * length, []).append([(length,) * size, many])
                n = 0
            else:
                group = open_bins[gap][-1]
                per = min(gap // length, n)
                many = min(group[1], n // per)
                group[1] -= many
                if not group[1]:
                    open_bins[gap].pop()
                open_bins.setdefault(gap - per * length, []).append([group[0] + (length,) * per, many])
                n -= per * many
    return bins + [(tuple(p), m) for groups in open_bins.values() for p, m in groups]


def slots(bins: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, last rank + 1, first sequence, offset): ranks of a length are dealt to patterns in order."""
    used: dict[int, int] = {}
    out, sequence = [], 0
    for lengths, many in bins:
        offset = 0
        for x in lengths:
            lo = used.get(x, 0)
            out.append((x, lo, lo + many, sequence, offset))
            used[x] = lo + many
            offset += x
        sequence += many
    return out


def pack(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """Pack (doc_id, text) into sequences of at most capacity tokens; one row per piece."""
    spark = docs.sparkSession
    cut, _ = runtime.stage(pieces(docs, tokenizer, capacity, end_id), "pieces")
    counts = {r[0]: r[1] for r in cut.groupBy("length").count().collect()}  # at most `capacity` rows
    table = slots(plan(counts, capacity))
    by_length: dict[int, list] = {}
    for length, lo, _, sequence, offset in table:
        by_length.setdefault(length, []).append((lo, sequence, offset))
    places = spark.sparkContext.broadcast({n: np.array(sorted(rows), np.int64) for n, rows in by_length.items()})  # a row per pattern and part, bounded by the lengths

    def place(batches):
        """(doc_id, piece, start, length, ids_crc32, rank) -> the sequence of the last pattern of its length that begins at or below the rank."""
        for b in batches:
            length, rank = b.column(3).to_numpy(), b.column(5).to_numpy()
            sequence, offset = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            for n in np.unique(length).tolist():
                at, t = np.flatnonzero(length == n), places.value[n]
                row = t[np.searchsorted(t[:, 0], rank[at], side="right") - 1]
                sequence[at], offset[at] = row[:, 1] + rank[at] - row[:, 0], row[:, 2]
            yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    # Ranks within a length are made inside salted groups, then shifted by the groups before them.
    salted = cut.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(runtime.shuffle_width(spark))))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    shift = salted.groupBy("length", "salt").count().select("length", "salt", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("shift"))
    ranked = salted.withColumn("rank", F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "piece"))).join(shift, ["length", "salt"]).withColumn("rank", F.col("rank") - 1 + F.col("shift"))
    return ranked.select("doc_id", "piece", "start", "length", "ids_crc32", F.col("rank").cast("long")).mapInArrow(runtime.trimmed(place), PIECES + ", sequence_id long, offset long")
