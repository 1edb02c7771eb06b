"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

_PATH = "_keysplit_path"


def shared_folder(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; where it is unset, a temporary one on a single machine, as in tests."""
    context = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not named:
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="keysplit-"))
        named = context.getCheckpointDir()
    return named.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Writes a table to the shared folder and reads it back, so that later jobs don't compute it again."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/keysplit-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    setattr(out, _PATH, path)
    return out


def discard(*tables: DataFrame | None) -> None:
    """Deletes tables made by `cut`, from which nothing more will be computed."""
    for table in tables:
        path = getattr(table, _PATH, None)
        if path is not None:
            jvm, session = table.sparkSession._jvm, table.sparkSession._jsparkSession
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(session.sessionState().newHadoopConf()).delete(where, True)


def release_memory() -> None:
    """Gives memory that training, or an earlier task of this worker, has freed back to the system, where the C library can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def bounded_batches(spark: SparkSession, rows: int = 1000) -> None:
    """At most so many rows in an Arrow batch, so that batches of long texts fit beside an executor's heap."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", rows)


@contextmanager
def small_batches(spark: SparkSession, rows: int = 64) -> Iterator[None]:
    """Arrow batches of fewer rows in the jobs run meanwhile, for rows of many KB: an executor's JVM holds a batch outside its heap, and what it freed there goes back late."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    bounded_batches(spark, rows)
    try:
        yield
    finally:
        spark.conf.set(key, before)
