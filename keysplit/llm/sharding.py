"""Sharding by rendezvous hashing: each key goes to the shard with the highest weighted score.

The score of a key on a shard depends on nothing else, so one more shard takes keys only into itself, and taking a
shard away moves only its own keys. Everything is DataFrame expressions. Hashes come from md5, which other
engines share.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

HASH_SPACE = float(1 << 48)
LANES, LANE = 256, -1  # a shard number that no shard has


def draw(key: Column, shard: int) -> Column:
    """A 48-bit hash of the key and the shard's number."""
    text = F.concat(F.coalesce(key.cast("string"), F.lit("null")), F.lit(f":{shard}"))
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long")


def rendezvous(key: Column, weights: Sequence[float]) -> Column:
    """Number of the shard with the best score; equal weights compare hashes, others weight / -ln(hash). The lower number wins ties."""
    if not weights or min(weights) < 0 or max(weights) <= 0:
        raise ValueError("weights must be non-negative and one must be positive")
    alike = len(set(weights)) == 1
    best = None
    for shard, weight in enumerate(weights):
        if weight == 0:
            continue
        hashed = draw(key, shard)
        score = hashed.cast("double") if alike else F.lit(float(weight)) / -F.log((hashed + F.lit(0.5)) / F.lit(HASH_SPACE))
        entry = F.struct(score.alias("score"), F.lit(-shard).alias("below"))
        best = [entry] if best is None else [*best, entry]
    return -(F.greatest(*best) if len(best) > 1 else best[0])["below"]


def place(rows: DataFrame, shard: str, lane: Column, order: Sequence[str], slots: str = "slot") -> DataFrame:
    """Adds a number to each row, gapless from 0 within its shard.

    A shard is numbered in lanes, parts of a fixed number: rows are counted in lanes, the counts give each lane its first number, and rows count on
    within it. So no task holds more than a lane, and only shards x lanes counts meet in one.
    """
    dealt = rows.withColumn("_lane", lane)
    counts = dealt.groupBy(shard, "_lane").agg(F.count("*").alias("_n"))
    before = Window.partitionBy(shard).orderBy("_lane").rowsBetween(Window.unboundedPreceding, -1)
    firsts = counts.select(shard, "_lane", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_first"))
    within = Window.partitionBy(shard, "_lane").orderBy(*order)
    numbered = dealt.withColumn("_at", F.row_number().over(within) - 1)
    return numbered.join(F.broadcast(firsts), [shard, "_lane"]).withColumn(slots, (F.col("_first") + F.col("_at")).cast("long")).drop("_lane", "_first", "_at")


def shard_documents(docs: DataFrame, shards: int = 8, weights: Sequence[float] | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for every row of docs.

    The law is `key`: doc_id and the number of shards decide. grown_shard is the shard if there were one more, of weight one
    or of the mean weight. A null text has size 1 and the checksum of an empty text; a null doc_id hashes as a text of its own.
    Rows that repeat a doc_id go to the same shard and to slots of their own.
    """
    given = list(weights) if weights is not None else [1.0] * shards
    more = [*given, sum(given) / len(given)]
    key = F.col("doc_id")
    # both numbers of shards share all hashes but the last: the new shard takes a key only with a better score
    small = docs.select(
        "doc_id",
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit(""))).alias("text_crc32"),
        F.lit("key").alias("law"),
        rendezvous(key, given).cast("int").alias("shard"),
        rendezvous(key, more).cast("int").alias("grown_shard"),
    )
    placed = place(small, "shard", F.pmod(draw(key, LANE), F.lit(LANES)), ["doc_id", "text_crc32", "size"])
    return placed.select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")


def oracle_sql(shards: int = 8) -> str:
    """The rows of shard_documents with equal weights, in DuckDB SQL. The checksum runs over half bytes with a table made from its polynomial."""
    table = []
    for i in range(16):
        for _ in range(4):
            i = i >> 1 ^ (0xEDB88320 if i & 1 else 0)
        table.append(i)
    draw_ = lambda s: f"CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), 'null') || ':{s}'), 1, 12) AS BIGINT)"
    best = lambda n: f"list_position([{', '.join(f'd{s}' for s in range(n))}], greatest({', '.join(f'd{s}' for s in range(n))})) - 1"
    halves = "list_transform(range(0, 2 * strlen(t)), lambda i: instr('0123456789ABCDEF', h[xor(i, 1) + 1]) - 1)"
    crc = f"xor(4294967295, list_reduce(list_prepend(CAST(4294967295 AS BIGINT), {halves}), lambda c, n: xor(c >> 4, {table}[(xor(c, n) & 15) + 1])))"
    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, hex(encode(coalesce(text, ''))) AS h, {', '.join(f'{draw_(s)} AS d{s}' for s in range(shards + 1))}, {draw_(LANE)} % {LANES} AS lane FROM documents),
s AS (SELECT doc_id, strlen(t) + 1 AS size, CAST({crc} AS BIGINT) AS text_crc32, CAST({best(shards)} AS INTEGER) AS shard, CAST({best(shards + 1)} AS INTEGER) AS grown_shard, lane FROM d)
SELECT doc_id, size, text_crc32, 'key' AS law, shard, row_number() OVER (PARTITION BY shard ORDER BY lane, doc_id, text_crc32, size) - 1 AS slot, grown_shard FROM s
"""
