"""Quality: a byte-level convolutional network in numpy.

Learned filters respond to windows of bytes at every second position of a document. Responses are max-pooled over
chunks of two blocks; each chunk overlaps the next by one block, and together they cover the whole document. The mean
and the maximum over chunks feed one logistic unit. A null text counts as empty; an empty text is one chunk of padding.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import text as tx
from .shared import release_memory

WIDTH, STRIDE, BLOCK, FILTERS = 6, 2, 256, 12


@dataclass
class QualityModel:
    tables: np.ndarray  # (WIDTH, 256, FILTERS): response of each filter to each byte at each place of its window
    bias: np.ndarray  # (FILTERS,)
    mean_weight: np.ndarray
    max_weight: np.ndarray
    intercept: float


def padded(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes with each row on block boundaries, zeros after its end, and the first block of each row (n + 1 values)."""
    sizes = np.diff(offsets)
    blocks = np.concatenate(([0], np.cumsum((sizes + WIDTH + BLOCK - 1) // BLOCK)))
    out = np.zeros(int(blocks[-1]) * BLOCK + WIDTH, np.uint8)
    shift = np.repeat(blocks[:-1] * BLOCK - offsets[:-1], sizes)
    out[np.arange(len(flat)) + shift] = flat
    return out, blocks


def responses(data: np.ndarray, final: np.ndarray, model: QualityModel) -> np.ndarray:
    """(blocks, positions, filters) responses of windows that begin at every STRIDE-th byte.

    In blocks marked final, windows that would reach into the next row respond with a very low value.
    """
    n = (len(data) - WIDTH) // STRIDE
    total = np.take(model.tables[0], data[0 : n * STRIDE : STRIDE], axis=0)
    for j in range(1, WIDTH):
        total += np.take(model.tables[j], data[j : j + n * STRIDE : STRIDE], axis=0)
    total = total.reshape(-1, BLOCK // STRIDE, FILTERS)
    total[final, -((WIDTH - 1) // STRIDE) :] = -1e9
    return total


def pooled(best: np.ndarray, blocks: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Chunk responses, the block that each came from, and the chunk numbers of rows, from block maxima."""
    second = np.minimum(np.arange(len(best)) + 1, np.repeat(blocks[1:], np.diff(blocks)) - 1)
    later = best[second] > best
    source = np.where(later, second[:, None], np.arange(len(best))[:, None])
    return np.maximum(np.take_along_axis(best, source, 0), 0), source, np.repeat(np.arange(len(blocks) - 1), np.diff(blocks))


def _logit(chunk: np.ndarray, blocks: np.ndarray, model: QualityModel) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    mean = np.add.reduceat(chunk, blocks[:-1]) / np.diff(blocks)[:, None]
    most = np.maximum.reduceat(chunk, blocks[:-1])
    return model.intercept + mean @ model.mean_weight + most @ model.max_weight, mean, most


def scores(column: pa.Array, model: QualityModel) -> np.ndarray:
    """Probability that each text of an Arrow string column is of high quality."""
    flat, offsets = tx.text_bytes(column)
    out = np.zeros(len(offsets) - 1)
    for first, last in tx.row_chunks(offsets, 1 << 18):
        data, blocks = padded(flat[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first])
        best, final = np.empty((int(blocks[-1]), FILTERS), np.float32), np.zeros(int(blocks[-1]), bool)
        final[blocks[1:] - 1] = True
        for b in range(0, len(best), 512):  # a very long row is convolved part by part
            best[b : b + 512] = responses(data[b * BLOCK : min(b + 512, len(best)) * BLOCK + WIDTH], final[b : b + 512], model).max(axis=1)
        chunk, _, _ = pooled(best + model.bias, blocks)
        out[first:last] = _logit(chunk, blocks, model)[0]
    return 1 / (1 + np.exp(-np.clip(out, -40, 40)))


def train(sample: list[tuple[str, int]], epochs: int = 8, rate: float = 0.02, ridge: float = 1e-4, seed: int = 7) -> QualityModel:
    """Fits the network to (text, label) pairs with mini-batches in a fixed random order."""
    rng = np.random.default_rng(seed)
    y = np.array([v for _, v in sample], np.float64)
    prior = (y.sum() + 1) / (len(y) + 2)
    p = {
        "tables": rng.normal(0, 0.15, (WIDTH, 256, FILTERS)).astype(np.float32),
        "bias": np.zeros(FILTERS, np.float32),
        "mean_weight": np.resize([0.2, -0.2], FILTERS).astype(np.float32),
        "max_weight": np.resize([0.1, -0.1], FILTERS).astype(np.float32),
        "intercept": np.array(np.log(prior / (1 - prior)), np.float32),
    }
    model = lambda: QualityModel(p["tables"], p["bias"], p["mean_weight"], p["max_weight"], float(p["intercept"]))
    if not 0 < y.sum() < len(y):
        p["mean_weight"][:], p["max_weight"][:] = 0, 0
        return model()
    m, v, step = {k: np.zeros_like(x) for k, x in p.items()}, {k: np.zeros_like(x) for k, x in p.items()}, 0
    size, total = 32, 0
    total = epochs * -(-len(y) // size)
    for _ in range(epochs):
        order = rng.permutation(len(y))
        for k in range(0, len(order), size):
            step += 1
            pick = order[k : k + size]
            grads = _gradients([sample[i][0] for i in pick], y[pick], model())
            fall = rate * (1 - (step - 1) / total) * np.sqrt(1 - 0.99**step) / (1 - 0.9**step)
            for name, g in grads.items():
                g = g + ridge * p[name] * (name != "intercept")
                m[name] = 0.9 * m[name] + 0.1 * g
                v[name] = 0.99 * v[name] + 0.01 * g * g
                p[name] = (p[name] - fall * m[name] / (np.sqrt(v[name]) + 1e-6)).astype(np.float32)
    return model()


def _gradients(texts: list[str], y: np.ndarray, model: QualityModel) -> dict[str, np.ndarray]:
    data, blocks = padded(*tx.text_bytes(pa.array(texts, pa.large_string())))
    final = np.zeros(int(blocks[-1]), bool)
    final[blocks[1:] - 1] = True
    r = responses(data, final, model)
    at = r.argmax(axis=1)
    best = np.take_along_axis(r, at[:, None, :], 1)[:, 0] + model.bias
    chunk, source, row = pooled(best, blocks)
    logit, mean, most = _logit(chunk, blocks, model)
    e = (1 / (1 + np.exp(-np.clip(logit, -40, 40))) - y) / len(y)
    back = (e / np.diff(blocks))[row][:, None] * model.mean_weight
    top = chunk >= most[row]
    share = np.add.reduceat(top, blocks[:-1], dtype=np.float64)[row]
    back = (back + e[row][:, None] * model.max_weight * top / share) * (chunk > 0)
    place = source * FILTERS + np.arange(FILTERS)
    at_block = np.bincount(place.ravel(), back.ravel(), best.size).reshape(best.shape)
    start = np.arange(len(best))[:, None] * BLOCK + at * STRIDE
    tables = np.zeros((WIDTH, 256 * FILTERS))
    for j in range(WIDTH):
        tables[j] = np.bincount((data[start + j].astype(np.int64) * FILTERS + np.arange(FILTERS)).ravel(), at_block.ravel(), 256 * FILTERS)
    return {"tables": tables.reshape(model.tables.shape), "bias": at_block.sum(0), "mean_weight": e @ mean, "max_weight": e @ most, "intercept": e.sum()}


def fit(docs: DataFrame, labels: DataFrame, rows: int = 4000, max_bytes: int = 24_000_000) -> QualityModel:
    """Trains on at most `rows` labelled texts and `max_bytes` bytes with crc32(doc_id) mod 4 other than 2."""
    model = train(tx.labelled_sample(docs, labels, "quality", 4, 2, rows, max_bytes))
    release_memory()
    return model


def score(docs: DataFrame, model: QualityModel, key: str = "doc_id", threshold: float = 0.7) -> DataFrame:
    """One row for each row of docs: the key, score and predicted (1 from the threshold up)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = scores(batch.column(1), model)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p), pa.array((p >= threshold).astype(np.int32))], [key, "score", "predicted"])

    kind = docs.schema[key].dataType
    schema = T.StructType([T.StructField(key, kind), T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())])
    return docs.select(key, "text").mapInArrow(run, schema)


def keep_good(docs: DataFrame, model: QualityModel, threshold: float = 0.7) -> DataFrame:
    """The rows of docs, all columns kept, whose text scores at least the threshold. One pass, no shuffle."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(scores(batch.column(at), model) >= threshold))

    return docs.mapInArrow(run, docs.schema)


def op_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", (tx.remainder(F.col("doc_id"), 4) == 2).alias("held_out"), "score", "predicted")
