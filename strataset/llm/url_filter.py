"""URL filters: a blocked Bloom filter in front of an exact hash join.

A listing is a table of canonical URLs, host and path prefix, with a verdict. A page is
looked up under every suffix of its host at label borders, and, of suffixes that are
listed hosts, with every prefix of its path whose length that host's entries have. A
split-block Bloom filter over listed hosts and URLs (a block of 4 x 64 bits a key) is sent
to all tasks as one array of measured size and discards nearly all look-ups before
anything is shuffled; exact hash joins on host and URL remove its false positives, and the
longest entry wins. A listing whose filter would pass FILTER_LIMIT bytes has its filter
joined as a table by block instead; the answer is the same.

The work is done once per distinct (host, path); pages then pick up the verdict
by a join that adaptive execution may split, so a hot host is not one task.

Defined cases: a null url or one without ``://`` has an empty host and path and
meets no entry; repeated rows each get a row; of equal entries the first by rule and
verdict counts; an empty listing gives the default; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strataset import runtime

#: Fixed values: (host, path prefix, verdict).
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]
#: Listed canonical URLs used where no rule fits.
LISTED = ["adult-x.example.com/", "ads-track.example.com/", "ads-track.example.org/", "casino-win.example.net/", "cheap-pills.example.com/", "cheap-pills.example.net/", "free-bets.example.net/", "spam-farm.example.org/"]
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
URL = r"(?s)^.*?://([^/?#]*)([^?#]*)"
KEYS_PER_BLOCK = 16
#: Bytes of a filter that is sent to tasks: 16 keys take 32.
FILTER_LIMIT = 32 << 20


def canonical(url) -> tuple:
    """Columns (host, path) of a url column."""
    host = F.translate(F.regexp_extract(url, URL, 1), UPPER, LOWER)
    return F.coalesce(host, F.lit("")), F.coalesce(F.regexp_extract(url, URL, 2), F.lit(""))


def lanes(key) -> list:
    """One bit in each of the four words of a key's block."""
    h = F.xxhash64(key, F.lit("lanes"))
    at = [F.shiftrightunsigned(h, 6 * i).bitwiseAND(F.lit(63)).cast("int") for i in range(4)]
    return [F.call_function("shiftleft", F.lit(1).cast("long"), x) for x in at]


def blocked_bloom(keys: DataFrame, blocks: int) -> DataFrame:
    """(block, w0..w3): the filter as a table, built by aggregation."""
    bits = [x.alias(f"b{i}") for i, x in enumerate(lanes(F.col("key")))]
    return keys.select(F.pmod(F.xxhash64("key"), F.lit(blocks)).alias("block"), *bits).groupBy("block").agg(*[F.bit_or(f"b{i}").alias(f"w{i}") for i in range(4)])


def by_table(probes: DataFrame, bloom: DataFrame, blocks: int) -> DataFrame:
    """Probes whose bits are all in their block, with the filter joined as a table."""
    bits = {f"b{i}": x for i, x in enumerate(lanes(F.col("key")))}
    hit = F.lit(True)
    for i in range(4):
        hit = hit & (F.col(f"w{i}").bitwiseAND(F.col(f"b{i}")) != 0)
    return probes.withColumn("block", F.pmod(F.xxhash64("key"), F.lit(blocks))).withColumns(bits).join(bloom, "block").where(hit).drop("block", *bits, *[f"w{i}" for i in range(4)])


def packed(bloom: DataFrame, blocks: int) -> np.ndarray:
    """The filter as blocks x 4 words; at most FILTER_LIMIT bytes come to the driver."""
    words = np.zeros((blocks, 4), np.int64)
    got = bloom.select("block", "w0", "w1", "w2", "w3").toArrow()
    at = got.column(0).to_numpy()
    for i in range(4):
        words[at, i] = got.column(i + 1).to_numpy()
    return words


def might_contain(probes: DataFrame, bloom: DataFrame, blocks: int) -> DataFrame:
    """Probes (key, ...) that may be in the filter; no key of it is ever missed."""
    if 32 * blocks > FILTER_LIMIT:
        return by_table(probes, bloom, blocks)
    shared = probes.sparkSession.sparkContext.broadcast(packed(bloom, blocks))

    @F.pandas_udf("boolean")
    def holds(block: pd.Series, lane: pd.Series) -> pd.Series:
        words = shared.value[block.to_numpy(np.int64)].view(np.uint64)
        h, hit = lane.to_numpy(np.int64).view(np.uint64), np.ones(len(lane), bool)
        for i in range(4):
            hit &= (words[:, i] >> ((h >> np.uint64(6 * i)) & np.uint64(63))) & np.uint64(1) == 1
        return pd.Series(hit)

    return probes.where(holds(F.pmod(F.xxhash64("key"), F.lit(blocks)), F.xxhash64("key", F.lit("lanes"))))


def entries_of(listed: DataFrame) -> DataFrame:
    """A listing of any size from a table (host, path, rule, verdict, level): entries of a higher level outrank others, then longer ones."""
    key = F.concat("host", "path")
    weight = F.col("level").cast("long") * F.lit(1 << 40) + F.length(key)
    one = listed.where("host IS NOT NULL AND path IS NOT NULL").select(F.col("host").alias("on"), key.alias("key"), F.length("path").alias("path_len"), weight.alias("weight"), "rule", "verdict")
    return one.groupBy("on", "key", "path_len", "weight").agg(F.min(F.struct("rule", "verdict")).alias("m")).select("on", "key", "path_len", "weight", "m.rule", "m.verdict")


def listing(spark: SparkSession, rules=RULES, listed=LISTED) -> DataFrame:
    """Entries of rules and, below them, of listed URLs that are blocked."""
    rows = [(h, p, h + p, v, 1) for h, p, v in rules]
    rows += [(u[: u.index("/")], u[u.index("/") :], None, "block", 0) for u in listed]
    return entries_of(spark.createDataFrame(rows, "host string, path string, rule string, verdict string, level int"))


def judge(pages: DataFrame, entries: DataFrame, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages (page_id, url)."""
    entries, _ = runtime.stage(entries, "entries")
    host, path = canonical(F.col("url"))
    urls = pages.select("page_id", host.alias("host"), path.alias("path"))
    hosts = entries.groupBy("on").agg(F.collect_set("path_len").alias("lengths"))
    keys = hosts.select(F.col("on").alias("key")).unionByName(entries.select("key")).distinct()
    blocks = max(1, -(-keys.count() // KEYS_PER_BLOCK))
    bloom = blocked_bloom(keys, blocks)
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    distinct = urls.where(F.col("host") != "").select("host", "path").distinct()
    under = might_contain(distinct.select("host", "path", F.explode(suffixes).alias("key")), bloom, blocks).join(hosts, F.col("key") == F.col("on"))
    prefixes = F.filter("lengths", lambda n: n <= F.length("path"))
    probes = under.select("host", "path", "on", F.explode(prefixes).alias("n")).select("host", "path", F.concat("on", F.substring(F.col("path"), F.lit(1), F.col("n"))).alias("key"))
    hits = might_contain(probes, bloom, blocks).join(entries, "key")
    best = hits.groupBy("host", "path").agg(F.max(F.struct("weight", "rule", "verdict")).alias("hit"))
    return urls.join(best, ["host", "path"], "left").select("page_id", "host", "path", F.col("hit.rule").alias("rule"), F.coalesce("hit.verdict", F.lit(default)).alias("verdict"))


LISTED_SQL = ", ".join(f"('{u.split('/')[0]}', '/', NULL, 'block', {len(u)})" for u in LISTED)
ORACLE = rf"""
WITH u AS (SELECT page_id,
    coalesce(translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
    coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path FROM pages),
r(h, p, rule, verdict, weight) AS (VALUES ('net', '/', 'net/', 'block', 1004), ('example.net', '/en/', 'example.net/en/', 'allow', 1015),
    ('example.com', '/de/', 'example.com/de/', 'block', 1015), ('org', '/fr/', 'org/fr/', 'allow', 1007),
    {LISTED_SQL}),
m AS (SELECT page_id, host, path, rule, verdict, row_number() OVER (PARTITION BY page_id ORDER BY weight DESC NULLS LAST) AS n
    FROM u LEFT JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p))
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM m WHERE n = 1
"""
