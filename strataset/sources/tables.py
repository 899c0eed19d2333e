"""Scans and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from strataset import runtime


def table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None, where=None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    df = df if where is None else df.where(where)
    return df.select(*cols) if cols else df


def roundtrip(df: DataFrame, fmt: str, **options) -> DataFrame:
    """Write df in a format (csv, json, orc, parquet) and scan it again under its own schema."""
    path = runtime.new_path(df.sparkSession, fmt)
    df.write.format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)


class FileSplits:
    """A folder's files as splits, in any format Spark reads: a wave lists and opens its own files only."""

    def __init__(self, spark: SparkSession, path: str, fmt: str = "parquet", make=None, schema=None):
        self.spark, self.fmt, self.make = spark, fmt, make
        whole = spark.read.format(fmt).load(path) if schema is None else spark.read.format(fmt).schema(schema).load(path)
        self.schema, self.splits = whole.schema, sorted(whole.inputFiles())

    def take(self, splits: list[str]) -> DataFrame:
        df = self.spark.read.format(self.fmt).schema(self.schema).load(splits)
        return self.make(df) if self.make else df


def split_stream(spark: SparkSession, path: str, schema, per_trigger: int = 1) -> DataFrame:
    """A layout of splits replayed as a stream, per_trigger files a batch; any storage that Spark reads."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)
