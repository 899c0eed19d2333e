"""Licence scan by Dice coefficient over word bigrams, in DataFrame functions only.

The whole text is normalised (A-Z lower-cased, runs of anything but a-z and 0-9 become one
space), so a notice may wrap over lines or share one with other text. A template of n
words is compared with every window of n words (fewer at the end of the text) by
``2 |A n B| / (|A| + |B|)``, where A counts the window's bigrams and B the template's
distinct ones. Only windows that begin with a bigram of the template are tried: one that
does not can be moved on without losing a common bigram.

Bounds prune before windows are made. A text can only match if it holds one of the key
words derived from the templates; and, by the sizes of the two sets, a template with t
distinct bigrams needs at least ``threshold t / (2 - threshold)`` of them in the text.

Defined cases: null or empty texts and texts of fewer than two words match nothing; rows
with the same doc_id are one document per distinct text; ties between templates all stay,
ties between windows go to the first; a null doc_id is a document like any other; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Licence notices and short licences as their publishers word them.
TEMPLATES = {
    "apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "mit": "Released under the MIT License.",
    "mit-text": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "isc-text": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS.",
    "gpl-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "bsd-3-clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
}
THRESHOLD = 0.8
#: Common words, taken as key words last.
COMMON = frozenset("a and are by following for in is of or that the this to under with work".split())


def words_of(text: str) -> list[str]:
    return re.sub("[^a-z0-9]+", " ", "".join(c.lower() if "A" <= c <= "Z" else c for c in text)).strip().split()


def bigrams_of(text: str) -> list[str]:
    w = words_of(text)
    return sorted({f"{a} {b}" for a, b in zip(w, w[1:], strict=False)})


def least_common(t: int, threshold: float) -> int:
    """Distinct bigrams of a template of t that any match has: a window of as few as those only."""
    return next(h for h in range(1, t + 2) if 2 * h >= threshold * (h + t) - 1e-9)


def key_words(templates: dict[str, str], threshold: float) -> list[str]:
    """Words of which every matching window holds at least one.

    Without any of a template's key words a text can share only the bigrams free of them;
    key words are added, rare and long ones first, until those are too few.
    """
    keys: set[str] = set()
    for text in templates.values():
        grams = bigrams_of(text)
        for w in sorted(set(words_of(text)), key=lambda x: (x in COMMON, -len(x), x)):
            if sum(not keys & set(g.split()) for g in grams) < least_common(len(grams), threshold):
                break
            keys.add(w)
    return sorted(keys)


def scan(docs: DataFrame, templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, template_id, best_dice, word (at which the best window begins, from 0) for every template a document matches."""
    spark = docs.sparkSession
    templates = {k: t for k, t in (templates or TEMPLATES).items() if bigrams_of(t)}
    rows = [(k, g, len(words_of(t)), len(bigrams_of(t)), least_common(len(bigrams_of(t)), threshold)) for k, t in templates.items() for g in bigrams_of(t)]
    table = F.broadcast(spark.createDataFrame(rows, "template_id string, gram string, n int, t int, need int"))  # fixed list
    found = F.lit(False)
    for w in key_words(templates, threshold):
        found = found | F.contains(F.lower("text"), F.lit(w))
    low = F.translate("text", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    known = F.array(*[F.lit(g) for g in sorted({r[1] for r in rows})])
    words = docs.select("doc_id", "text").where(found).select("doc_id", F.xxhash64("text").alias("copy"), F.split(F.trim(F.regexp_replace(low, "[^a-z0-9]+", " ")), " ").alias("w"))
    # pairs of neighbours by zip_with: the optimiser may copy the split into a lambda that reads w by place, once a word
    grams = words.where(F.size("w") >= 2).select("doc_id", "copy", F.size("w").alias("size"), F.zip_with(F.slice("w", F.lit(1), F.size("w") - 1), F.slice("w", F.lit(2), F.size("w") - 1), lambda x, y: F.concat(x, F.lit(" "), y)).alias("g"))
    # templates' bigrams in a text are few, so the rest of it goes no further than this
    hits = grams.where(F.arrays_overlap("g", known)).select("doc_id", "copy", "size", F.posexplode("g").alias("pos", "gram")).distinct().join(table, "gram")
    by = ["doc_id", "copy", "template_id"]
    most = max((r[2] for r in rows), default=2)
    ahead = Window.partitionBy(*by).orderBy("pos").rangeBetween(0, most - 2)
    inside = F.size(F.array_distinct(F.transform(F.filter(F.collect_list(F.struct("pos", "gram")).over(ahead), lambda x: x["pos"] <= F.col("pos") + F.col("n") - 2), lambda x: x["gram"])))
    total = F.size(F.collect_set("gram").over(Window.partitionBy(*by)))
    length = F.least(F.col("n") - 1, F.col("size") - 1 - F.col("pos"))
    tried = hits.withColumn("total", total).where(F.col("total") >= F.col("need")).withColumn("dice", 2 * inside / (length + F.col("t")))
    best = tried.where(F.col("dice") >= threshold).groupBy("doc_id", "template_id").agg(F.min(F.struct((-F.col("dice")).alias("d"), "pos")).alias("m"))
    return best.select("doc_id", "template_id", F.round(-F.col("m.d"), 6).alias("best_dice"), F.col("m.pos").alias("word"))


def oracle(templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> str:
    values = ", ".join(f"('{k}', {bigrams_of(t)!r}, {len(words_of(t))})" for k, t in (templates or TEMPLATES).items())
    return f"""
WITH t(template_id, grams, n) AS (VALUES {values}),
w AS (SELECT doc_id, string_split(trim(regexp_replace(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^a-z0-9]+', ' ', 'g')), ' ') AS w FROM documents WHERE text IS NOT NULL),
g AS (SELECT doc_id, list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) AS g FROM w WHERE len(w) >= 2),
c AS (SELECT doc_id, template_id, grams, n, g FROM g, t WHERE list_has_any(g, grams)),
s AS (SELECT doc_id, template_id, grams, n, g, unnest(range(1, len(g) + 1)) AS s FROM c),
x AS (SELECT doc_id, template_id, s, len(grams) AS t, grams, list_slice(g, s, s + n - 2) AS win FROM s WHERE list_contains(grams, g[s])),
d AS (SELECT doc_id, template_id, s, 2 * len(list_intersect(list_distinct(win), grams)) / (len(win) + t) AS dice FROM x)
SELECT doc_id, template_id, round(max(dice), 6) AS best_dice, cast(arg_min(s, (-dice, s)) - 1 AS INTEGER) AS word FROM d WHERE dice >= {threshold} GROUP BY ALL
"""
