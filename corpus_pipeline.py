"""A training corpus from documents: quality, near-dedup, substring dedup, decontamination, packing.

Each stage takes (spark, docs, sf_dir); all but the last return the columns of
documents. run() writes every stage to shared storage and reads it again.

Defined cases: null texts are empty; rows without a doc_id are kept by every stage (near-dedup keeps one of
equal or similar ones, after all that have an id); rows that share a doc_id are judged by their own texts until
repeated_passages makes them one document; extra columns are dropped; an empty table stays empty.
"""

from __future__ import annotations

from strataset import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strataset import runtime
from strataset.llm import contamination, packing, quality, resemblance, substrings

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def by_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, trained on all labelled documents, rejects go."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    judged = quality.score(docs, labels, F.lit(False))
    rejected = judged.groupBy("doc_id").agg(F.max("predicted").alias("best")).where("best = 0").select("doc_id")
    return docs.join(rejected, "doc_id", "left_anti").select(COLUMNS)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of texts with a similarity of 0.8 or more (five-word shingles) the document with the least doc_id stays, once.

    A null doc_id comes after all others; texts that share a doc_id are judged each by itself; of equal rows one stays.
    """
    docs = docs.select(COLUMNS)
    keyed = docs.withColumn("node", resemblance.node(F.col("text")))
    labels = resemblance.near_copies(docs)
    rows, _ = runtime.stage(keyed.groupBy("doc_id", "node").agg(F.count(F.lit(1)).alias("many")), "rows")
    named = rows.groupBy("node").agg(F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "node")).alias("m"))
    named, _ = runtime.stage(named.join(labels, "node", "left").select("m", F.coalesce("label", "node").alias("label")), "named")
    stay, _ = runtime.stage(named.groupBy("label").agg(F.min("m").alias("m")).select(F.col("m.doc_id").alias("stay_id"), F.col("m.node").alias("stay_node")), "stay")
    # what goes and what comes twice is less than what stays: texts move only where these tables are large
    stays = F.col("doc_id").eqNullSafe(F.col("stay_id")) & (F.col("node") == F.col("stay_node"))
    gone, _ = runtime.sized_broadcast(rows.join(stay, stays, "left_anti").select(F.col("doc_id").alias("gone_id"), F.col("node").alias("gone_node")), "gone")
    again, _ = runtime.sized_broadcast(rows.where("many > 1").join(stay, stays, "left_semi").select(F.col("doc_id").alias("again_id"), F.col("node").alias("again_node")), "again")
    kept = keyed.join(gone, F.col("doc_id").eqNullSafe(F.col("gone_id")) & (F.col("node") == F.col("gone_node")), "left_anti")
    if again.isEmpty():
        return kept.select(COLUMNS)
    repeated = F.col("doc_id").eqNullSafe(F.col("again_id")) & (F.col("node") == F.col("again_node"))
    return kept.join(again, repeated, "left_anti").unionByName(kept.join(again, repeated, "left_semi").dropDuplicates(["doc_id", "node"])).select(COLUMNS)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes of strings of 100 bytes that also start earlier are cut out; characters cut in half go with them.

    Rows that share a doc_id become one document, that of the least text; rows without a doc_id have no
    place in the order and stay as they are.
    """
    docs = docs.select(COLUMNS)
    again, _ = runtime.stage(docs.where("doc_id IS NOT NULL").groupBy("doc_id").count().where("count > 1").select("doc_id"), "again")
    one = docs
    if not again.isEmpty():
        least = docs.join(again, "doc_id", "left_semi").groupBy("doc_id").agg(F.min(F.struct("text", "lang", "source", "n_chars")).alias("m")).select("doc_id", "m.*")
        one = docs.join(again, "doc_id", "left_anti").unionByName(least)
    kept = substrings.deduplicate(one).select("doc_id", F.try_validate_utf8("kept").alias("whole"), F.make_valid_utf8("kept").alias("mended"))
    text = F.coalesce("whole", F.replace("mended", F.lit("\ufffd"), F.lit("")))
    cut = one.select("doc_id", "lang", "source").join(kept, "doc_id").select("doc_id", text.alias("text"), "lang", "source", F.length(text).cast("long").alias("n_chars"))
    return cut.unionByName(docs.where("doc_id IS NULL").select(COLUMNS))


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    hits = contamination.contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return docs.join(hits.select("doc_id").distinct(), "doc_id", "left_anti").select(COLUMNS)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("quality", by_quality), ("near_dedup", near_dedup), ("repeated_passages", repeated_passages), ("decontaminate", decontaminate), ("pack", pack)]

#: No stage can be stated in SQL; tests hold the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs, _ = runtime.stage(stage(spark, docs, sf_dir), name)
    return docs
