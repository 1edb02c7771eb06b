"""Arrow helpers shared by the text operators: batches in, flat byte or code-point arrays and row offsets out."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CHUNK_BYTES = 1 << 20


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column, end to end, and its n + 1 row offsets; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    ends = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1]
    flat = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return flat[ends[0] : ends[-1]], ends - ends[0]


def row_chunks(offsets: np.ndarray, size: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Consecutive row ranges of about `size` bytes; a longer row forms a range by itself."""
    first, n = 0, len(offsets) - 1
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + size, "right")) - 1
        last = min(n, max(first + 1, last))
        yield first, last
        first = last


def code_points(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of UTF-8 bytes, with offsets counted in characters."""
    starts = np.concatenate(([0], np.cumsum((flat & 0xC0) != 0x80)))
    points = np.frombuffer(flat.tobytes().decode("utf-8", "replace").encode("utf-32-le", "surrogatepass"), np.uint32)
    return points, starts[offsets]


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted distinct values; much quicker on integers than numpy's hash-based unique."""
    values = np.sort(values)
    if len(values) < 2:
        return values
    return values[np.concatenate(([True], values[1:] != values[:-1]))]


def row_of(offsets: np.ndarray) -> np.ndarray:
    """Row number of every element."""
    return np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))


def remainder(key: Column, modulus: int) -> Column:
    """crc32 of a key written as text, modulo `modulus`; null keys count as the text 'null'."""
    return F.pmod(F.crc32(F.coalesce(key.cast("string"), F.lit("null"))), F.lit(modulus))


def labelled_sample(
    docs: DataFrame,
    labels: DataFrame,
    label: str,
    folds: int,
    held_out: int,
    rows: int,
    max_bytes: int,
) -> list[tuple[str, int]]:
    """At most `rows` labelled texts and `max_bytes` bytes outside the held-out fold, in the order of a key hash.

    The bound makes it safe to bring the sample to the driver; a text over a 64th of it is not trained on. Rows with a null key, label or text are left out;
    a key with several labels has the largest, and each of its texts is a row of the sample.
    """
    key = F.col("doc_id")
    picked = (
        labels.select("doc_id", F.col(label).cast("int").alias("y"))
        .where(key.isNotNull() & F.col("y").isNotNull() & (remainder(key, folds) != held_out))
        .groupBy("doc_id")
        .agg(F.max("y").alias("y"))
        .withColumn("place", F.xxhash64("doc_id"))
        .orderBy("place", "doc_id")
        .limit(rows)
    )
    found = docs.select("doc_id", "text").where(F.col("text").isNotNull()).join(F.broadcast(picked), "doc_id")
    found = found.withColumn("size", F.octet_length("text")).where(F.col("size") <= max_bytes // 64).orderBy("place", "doc_id", "text").limit(rows)
    out, used = [], 0
    for row in found.select("text", "y", "size").toLocalIterator():
        used += row["size"]
        if used > max_bytes:
            break
        out.append((row["text"], int(row["y"] > 0)))
    return out


_POWERS: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """First n powers of an odd base modulo 2**64, and of its inverse. Workers keep the longest so far, up to a bound."""
    if _POWERS and len(_POWERS[0]) >= n:
        return _POWERS[0][:n], _POWERS[1][:n]
    size = max(1 << 17, 1 << (n - 1).bit_length()) if n <= 1 << 22 else n
    up, down = np.full(size, 0x9E3779B97F4A7C15, np.uint64), np.full(size, pow(0x9E3779B97F4A7C15, -1, 1 << 64), np.uint64)
    up[0] = down[0] = 1
    up, down = np.multiply.accumulate(up), np.multiply.accumulate(down)
    if size <= 1 << 22:
        _POWERS[:] = [up, down]
    return up[:n], down[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """Finalizer that spreads every input bit over 64 bits."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def ascii_lower(flat: np.ndarray) -> np.ndarray:
    return flat + ((flat >= 65) & (flat <= 90)).astype(np.uint8) * np.uint8(32)


def word_hashes(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words (runs without ASCII white space, ASCII case ignored) and their row offsets."""
    n = len(flat)
    if n == 0:
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    flat = ascii_lower(flat)
    word = ~((flat == 32) | ((flat >= 9) & (flat <= 13)))
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    start = word.copy()
    start[1:] &= ~word[:-1] | edge[1:n]
    stop = word.copy()
    stop[:-1] &= ~word[1:] | edge[1:n]
    up, down = powers(n)
    total = np.cumsum((flat.astype(np.uint64) + np.uint64(1)) * up, dtype=np.uint64)
    first, last = np.flatnonzero(start), np.flatnonzero(stop)
    before = np.where(first > 0, total[first - 1], np.uint64(0))
    return mix((total[last] - before) * down[first]), np.searchsorted(first, offsets)


def shingles(words: np.ndarray, offsets: np.ndarray, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of `width` words and their row offsets; a row of fewer words has one shingle of all of them."""
    sizes = np.diff(offsets)
    n = len(words)
    counts = np.where(sizes >= width, sizes - width + 1, np.minimum(sizes, 1))
    factor = np.uint64(0xD6E8FEB86659FD93)
    sums = np.zeros(n, np.uint64)
    for j in range(width):
        sums[: n - j] = sums[: n - j] * factor + words[j:]
    inside = np.zeros(n, bool)
    place = np.arange(n) - np.repeat(offsets[:-1], sizes)
    inside[place < np.repeat(counts, sizes)] = True
    for row in np.flatnonzero((sizes > 0) & (sizes < width)):
        h = 0
        for w in words[offsets[row] : offsets[row + 1]].tolist():
            h = (h * int(factor) + w + 1) % (1 << 64)
        sums[offsets[row]] = h
    return mix(sums[inside]), np.concatenate(([0], np.cumsum(counts)))
