"""Tables written once and read back, in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession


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


def _new_path(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/keysplit-{uuid.uuid4().hex}"


def written(df: DataFrame, *by: str) -> DataFrame:
    """The same rows from files, in folders by some columns, so that what follows neither computes nor scans again what made them."""
    path = _new_path(df.sparkSession)
    df.write.partitionBy(*by).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def appended(tables: Iterable[DataFrame]) -> DataFrame:
    """The rows of all tables from files, each table written by a job of its own before the next."""
    path = None
    for df in tables:
        path = path or _new_path(df.sparkSession)
        df.write.mode("append").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
