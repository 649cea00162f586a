"""Shared helpers: input columns, shared scratch tables, memory-bounded Arrow chunks."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The separators of all word contracts, as a pattern for Java and RE2 alike.
WORD = r"[^\x20\x09-\x0D]+"
#: Bytes of text that a Python kernel looks at in one go.
CHUNK_BYTES = 2 << 20


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path below spark.checkpoint.dir, the folder that all machines share.

    Only where that setting is absent (tests on one machine) a temporary folder is chosen.
    """
    top = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not top:
        top = tempfile.mkdtemp(prefix="tailsieve-")
        spark.sparkContext.setCheckpointDir(top)
        top = spark.sparkContext.getCheckpointDir()
    return f"{top.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def saved(df: DataFrame, name: str, by: list[str] | None = None) -> DataFrame:
    """The rows of df, written once to the shared folder and read from there; cuts the lineage."""
    spark = df.sparkSession
    path = scratch(spark, name)
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(*by) if by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder that this code has written, on whatever file system it lies."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release(spark: SparkSession) -> None:
    """Lets Spark's cleaner remove shuffle files of finished steps before the next one needs the disk."""
    for _ in range(2):  # the cleaner works behind the collector
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.6)


def partitions(spark: SparkSession, bytes_in: float, per: float = 24e6) -> int:
    """Shuffle partitions for so many bytes; grows with the input without a ceiling."""
    return int(max(int(spark.conf.get("spark.sql.shuffle.partitions")), bytes_in // per + 1))


def held_out(doc_id: str = "doc_id"):
    """crc32 of the id's decimal text, modulo 3, is 1 (a null id counts as empty text)."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % 3 == 1


def trim() -> None:
    """Gives freed memory back to the system, as Python workers live on for other stages."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(None)
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)


def chunks(batches, column: str = "text", most: int = CHUNK_BYTES):
    """Slices of Arrow batches with at most `most` bytes of text each, or one row."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    for batch in batches:
        if not batch.num_rows:
            continue
        size = pc.binary_length(batch.column(column).cast(pa.large_binary()))
        size = np.cumsum(size.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
        at, before = 0, 0
        while at < len(size):
            to = max(at + 1, int(np.searchsorted(size, before + most, side="right")))
            yield batch.slice(at, to - at)
            at, before = to, int(size[to - 1])
    trim()
