"""The thin opN_ queries over whole tables, and SQL where SQL can state them."""

from __future__ import annotations

from strataset import _tokenizer_assets
from pyspark.sql import functions as F

from strataset.llm import contamination, extraction, language, licenses, packing, quality, simhash, substrings, topk, url_filter


def table(spark, sf_dir: str, name: str):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held_out(modulus: int, remainder: int):
    return F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(modulus)) == remainder


def op1_decontamination(spark, sf_dir):
    return contamination.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_suffix_dedup(spark, sf_dir):
    return substrings.deduplicate(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op3_url_filter(spark, sf_dir):
    return url_filter.judge(table(spark, sf_dir, "pages"), url_filter.listing(spark))


def op4_html_extraction(spark, sf_dir):
    return extraction.extract(table(spark, sf_dir, "pages"))


def op5_packing(spark, sf_dir):
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), 2048, 0)


def op6_topk(spark, sf_dir):
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0, 10, 1024)


def op7_language(spark, sf_dir):
    return language.identify(table(spark, sf_dir, "documents"), held_out(3, 1))


def op8_quality(spark, sf_dir):
    return quality.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), held_out(5, 0), 0.3)


def op9_licenses(spark, sf_dir):
    return licenses.scan(table(spark, sf_dir, "documents"))


def op10_simhash(spark, sf_dir):
    return simhash.near_duplicates(table(spark, sf_dir, "documents"), 4, 42, 4)


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_decontamination, op2_suffix_dedup, op3_url_filter, op4_html_extraction, op5_packing, op6_topk, op7_language, op8_quality, op9_licenses, op10_simhash, pipeline)}

OP6_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: cast(floor(1024 * cast(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
    WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id AS vec_id, cast(list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2])) AS BIGINT) AS score
    FROM v q, v c WHERE q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, cast(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""

ORACLES = {"op3_url_filter": url_filter.ORACLE, "op6_topk": OP6_SQL, "op9_licenses": licenses.oracle()}
