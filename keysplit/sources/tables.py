"""Reading and writing tables: declared schemas, columnar files, bucketed tables, file streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..functions.keys import On, key_pairs
from ..operators.split import split

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}

FORMATS = ("parquet", "csv", "json", "orc", "text")


def declared(name: str) -> T.StructType:
    """The schema of a known table."""
    return T.StructType.fromDDL(SCHEMAS[name])


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A table of the data folder. Types come from the files' footers; the declared columns must be there."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    missing = [c for c in declared(name).names if c not in df.columns] if name in SCHEMAS else []
    if missing:
        raise ValueError(f"{name} lacks columns {', '.join(missing)}")
    return df


def read_files(spark: SparkSession, path: str, kind: str = "parquet", schema: str | T.StructType | None = None, **options) -> DataFrame:
    """Files of any supported format; text-like ones should come with a schema, which saves a pass that infers it."""
    if kind not in FORMATS:
        raise ValueError(f"kind is one of {', '.join(FORMATS)}, not {kind!r}")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(kind).load(path)


def read_stream(spark: SparkSession, path: str, schema: str | T.StructType, files_per_batch: int = 1, kind: str = "parquet") -> DataFrame:
    """A folder of files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).format(kind).load(path)


def write_files(df: DataFrame, path: str, kind: str = "parquet", partition_by: list[str] | None = None, mode: str = "error") -> None:
    writer = df.write.mode(mode).format(kind)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_split(df: DataFrame, path: str, on: On, k: int, mode: str = "error") -> None:
    """Files partitioned by the bucket of the key, one task for each bucket."""
    split(df, on, k).write.mode(mode).partitionBy("bucket").parquet(path)


def write_bucketed(df: DataFrame, name: str, on: On, k: int, sort: bool = True, mode: str = "error") -> None:
    """A table in the warehouse whose later joins on the key need no exchange."""
    keys = [a for a, _ in key_pairs(on)]
    writer = df.repartition(k, *keys).write.mode(mode).bucketBy(k, *keys)
    (writer.sortBy(*keys) if sort else writer).saveAsTable(name)


def sql(spark: SparkSession, text: str, **tables: DataFrame) -> DataFrame:
    """Plain SQL over the given frames, named by {name} in the text; join hints go through Spark's own parser."""
    return spark.sql(text, **tables)
