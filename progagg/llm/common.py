"""Shared folder, table reading and small helpers for the training-data operators."""

from __future__ import annotations

import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

from progagg.session import scratch_folder

BATCH_BYTES = 4 << 20
BATCH_KEY = "spark.sql.execution.arrow.maxBytesPerBatch"


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder."""
    return f"{scratch_folder(spark)}/{name}-{uuid.uuid4().hex}"


def bound_batches(spark: SparkSession) -> None:
    """From now on Arrow batches of BATCH_BYTES at most go to the session's Python workers: rows can be large, and each batch is held several times."""
    spark.conf.set(BATCH_KEY, str(BATCH_BYTES))


@contextmanager
def small_batches(spark: SparkSession):
    """``bound_batches`` while this lasts."""
    before = spark.conf.get(BATCH_KEY)
    bound_batches(spark)
    try:
        yield
    finally:
        spark.conf.set(BATCH_KEY, before)


def give_back() -> None:
    """Hand this Python worker's free memory back to the system: Spark keeps idle workers, with all that their allocators hold."""
    import ctypes
    import sys

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None) if sys.platform == "linux" else None  # glibc has it
    if trim:
        trim(0)


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors."""
    path = scratch(df.sparkSession, name)
    with small_batches(df.sparkSession):
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def forget(*frames: DataFrame) -> None:
    """Delete stored tables that nothing reads any more, and let Spark drop the shuffle files of plans that are gone."""
    import gc

    for df in frames:
        if (path := getattr(df, "_stored_at", None)) is not None:
            spark = df.sparkSession
            own = spark._jvm.org.apache.hadoop.fs.Path(path)
            own.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(own, True)
    if frames:
        gc.collect()
        frames[0].sparkSession._jvm.System.gc()


def read_tasks(files: DataFrame) -> int:
    """Tasks to read a file index with: one a file, as far as the session's task slots are put to use several times over."""
    return max(1, min(files.count(), 8 * files.sparkSession.sparkContext.defaultParallelism))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def open_fs(uri: str):
    """pyarrow file system and path of a URI or plain path, for executors that write binary files."""
    from pyarrow import fs

    if "://" in uri or uri.startswith("file:"):
        if uri.startswith("file:") and not uri.startswith("file://"):
            uri = "file://" + uri[len("file:"):]
        return fs.FileSystem.from_uri(uri)
    return fs.LocalFileSystem(), uri
