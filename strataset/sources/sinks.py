"""Sinks of a synopsis: files in any format by group folders, or Arrow for an analyst's own tool."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame

from strataset import runtime


def write(df: DataFrame, fmt: str, path: str, partition_by: list[str] | None = None, mode: str = "errorifexists", **options) -> str:
    """df in a format, in folders by the given columns; rows of a folder meet in few files."""
    if partition_by:
        df = df.repartition(runtime.shuffle_width(df.sparkSession), *partition_by)
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)
    return path


def arrow(df: DataFrame, most_rows: int = 1_000_000) -> pa.Table:
    """A synopsis as one Arrow table on the driver; larger results are refused, as they belong in files."""
    got = df.limit(most_rows + 1).toArrow()
    if got.num_rows > most_rows:
        raise ValueError(f"more than {most_rows} rows: write them to files")
    return got
