"""The queries of the training-data operators, each over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat, embed_dedup, lm, ngram_join, packing, quality, search, sharding, subwords, toxicity
from .shared import bounded_batches


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.op_rows(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


def op2_bm25_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.top_k(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subwords.digests(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = spark.read.parquet
    return toxicity.op_rows(read(f"{sf_dir}/documents.parquet"), read(f"{sf_dir}/labels.parquet"))


def op5_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.similar(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op6_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = spark.read.parquet
    return quality.op_rows(read(f"{sf_dir}/documents.parquet"), read(f"{sf_dir}/labels.parquet"))


def op8_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.op_rows(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op10_embed_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embed_dedup.similar(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


def _bounded(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        bounded_batches(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {
        "op1_chat_format": op1_chat_format,
        "op2_bm25_search": op2_bm25_search,
        "op3_sentencepiece": op3_sentencepiece,
        "op4_toxicity": op4_toxicity,
        "op5_ngram_join": op5_ngram_join,
        "op6_sharding": op6_sharding,
        "op7_quality": op7_quality,
        "op8_lm_score": op8_lm_score,
        "op9_packing": op9_packing,
        "op10_embed_dedup": op10_embed_dedup,
    }
    return {name: _bounded(query) for name, query in found.items()}


def oracle_sql() -> dict[str, str]:
    return {"op6_sharding": sharding.oracle_sql()}
