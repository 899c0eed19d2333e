"""Shared-storage staging, size-checked broadcasts and other session helpers."""

from __future__ import annotations

import sys
import tempfile
import types
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Broadcast sides are checked against this many bytes of in-memory estimate.
BROADCAST_LIMIT = 32 << 20


def scratch_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or, in local mode only, one of our own where it is unset."""
    sc = spark.sparkContext
    root = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not root:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="strataset-"))
        root = sc.getCheckpointDir()
    return root.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"


def stage(df: DataFrame, name: str, compression: str = "snappy") -> tuple[DataFrame, str]:
    """Write df to shared storage and read it back: lineage is cut and survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.option("compression", compression).parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def drop(spark: SparkSession, *paths: str) -> None:
    """Delete staged tables that nothing reads any more."""
    jvm = spark.sparkContext._jvm
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    for path in paths:
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(conf).delete(p, True)


def _fs(spark: SparkSession, path: str):
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def write_text(spark: SparkSession, path: str, text: str) -> None:
    """A small file in shared storage; it appears whole or not at all."""
    p, fs = _fs(spark, path + ".tmp")
    out = fs.create(p, True)
    out.write(bytearray(text.encode()))
    out.close()
    fs.rename(p, _fs(spark, path)[0])


def read_text(spark: SparkSession, path: str) -> str:
    return "\n".join(r[0] for r in spark.read.text(path, wholetext=True).collect())  # one small file


def bytes_in(spark: SparkSession, folder: str) -> int:
    p, fs = _fs(spark, folder)
    return fs.getContentSummary(p).getLength()


def names_in(spark: SparkSession, folder: str) -> list[str]:
    p, fs = _fs(spark, folder)
    return sorted(x.getPath().getName() for x in fs.listStatus(p)) if fs.exists(p) else []


def sized_broadcast(df: DataFrame, name: str, limit: int = BROADCAST_LIMIT) -> tuple[DataFrame, str]:
    """Stage df; hint a broadcast only where its measured in-memory size is under limit."""
    staged, path = stage(df, name)
    return (F.broadcast(staged) if measure(staged)[1] <= limit else staged), path


def measure(df: DataFrame) -> tuple[int, int]:
    """(rows, bytes in memory) by the length of each value."""
    width = sum(F.coalesce(F.octet_length(F.col(f"`{c}`").cast("string")), F.lit(0)) for c in df.columns) + 16
    return tuple(x or 0 for x in df.select(F.count(F.lit(1)), F.sum(width)).first())


def release() -> None:
    """Give a Python worker's unused memory back: workers are kept, and so would be the most that any of their tasks took."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def worker_cache() -> dict:
    """A dictionary that outlives a task in a reused Python worker."""
    held = sys.modules.setdefault("_strataset_worker_cache", types.ModuleType("_strataset_worker_cache"))
    return held.__dict__.setdefault("cache", {})


def trimmed(run, keep: bool = False):
    """A mapInArrow function that releases its worker's unused memory when a task ends. A worker's cache lives on only
    while its tasks keep it, so a stage does not bear what earlier ones remembered."""

    def whole(batches):
        if not keep and worker_cache():
            worker_cache().clear()
            release()
        yield from run(batches)
        release()

    return whole


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
