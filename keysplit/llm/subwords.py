"""SentencePiece encoding and decoding through a suffix array.

The distinct space-led words of a batch are laid end to end and indexed by a suffix array. Every piece of the vocabulary is found by
binary search, all at once; the ranges give edges (position, length, piece), which are sorted by position. Then the
edges are relaxed. The public model is of the BPE kind, so relaxing means joining neighbours along the edge with the best
score, leftmost first, until no edge joins two neighbours; a best-path search would give other ids than the model's own.
Characters without a piece become byte pieces.
"""

from __future__ import annotations

import heapq
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import merging
from . import text as tx

SPACE = "▁".encode()
LONGEST_WORD = 192
_WORDS = re.compile(rb" +[^ ]*")


def suffix_array(data: np.ndarray, reach: int) -> np.ndarray:
    """Positions in the order of the `reach` bytes that follow them, by doubling from eight."""
    n = len(data)
    key = leading(data)
    width = 8
    while True:
        order = np.argsort(key, kind="stable" if width > 8 else None)
        if width >= reach:
            return order
        ordered = key[order]
        rank = np.empty(n, np.uint64)
        rank[order] = np.cumsum(np.concatenate(([0], ordered[1:] != ordered[:-1]))).astype(np.uint64)
        after = np.zeros(n, np.uint64)
        after[:-width] = rank[width:] + np.uint64(1)
        key = rank << np.uint64(32) | after
        width *= 2


def leading(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on as one number; zeros follow the end."""
    padded = np.concatenate((data, np.zeros(8, np.uint8))).astype(np.uint64)
    out = np.zeros(len(data), np.uint64)
    for k in range(8):
        out = out << np.uint64(8) | padded[k : k + len(data)]
    return out


def ranges(data: np.ndarray, order: np.ndarray, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """First and last (exclusive) place of each piece in the suffix array."""
    words = max(-(-max(map(len, pieces)) // 8), 1)
    keys = np.concatenate((leading(data), np.zeros(8 * words, np.uint64)))
    want = np.zeros((words, len(pieces)), np.uint64)
    mask = np.zeros((words, len(pieces)), np.uint64)
    for i, piece in enumerate(pieces):
        for w in range(-(-len(piece) // 8)):
            part = piece[8 * w : 8 * w + 8]
            want[w, i] = int.from_bytes(part.ljust(8, b"\0"), "big")
            mask[w, i] = (1 << 64) - (1 << 8 * (8 - len(part)))
    sizes = np.array(list(map(len, pieces)))
    groups = [np.flatnonzero((sizes > 8 * w)) for w in range(words)]

    def compare(at: np.ndarray) -> np.ndarray:
        """-1, 0 or 1: the suffixes' starts against the pieces."""
        out = np.zeros(len(at), np.int8)
        for w, longer in enumerate(groups):
            here = longer[out[longer] == 0]
            seen = keys[at[here] + 8 * w] & mask[w, here]
            out[here] = (seen > want[w, here]).astype(np.int8) - (seen < want[w, here])
        return out

    bounds = []
    for upper in (0, 1):
        low, high = np.zeros(len(pieces), np.int64), np.full(len(pieces), len(order))
        while (low < high).any():
            middle = (low + high) // 2
            right = compare(order[np.minimum(middle, len(order) - 1)]) < upper
            active = low < high
            low = np.where(active & right, middle + 1, low)
            high = np.where(active & ~right, middle, high)
        bounds.append(low)
    return bounds[0], bounds[1]


def _spaces(piece: bytes) -> int:
    """Bytes of the spaces that begin a piece."""
    n = 0
    while piece.startswith(SPACE, n):
        n += len(SPACE)
    return n


class SubwordModel:
    """Encoder and decoder of a model file. Keeps words it has met, up to a bound."""

    def __init__(self, path: str, most_words: int = 500_000) -> None:
        import sentencepiece

        library = sentencepiece.SentencePieceProcessor(model_file=path)
        self.most_words, self.known = most_words, {}
        n = library.get_piece_size()
        plain = [i for i in range(n) if not (library.is_control(i) or library.is_unknown(i) or library.is_byte(i) or library.is_unused(i))]
        self.pieces = [library.id_to_piece(i).encode() for i in plain]
        self.ids = np.array(plain, np.int64)
        scores = np.array([library.get_score(i) for i in plain])
        distinct = tx.distinct(-scores)
        self.rank = np.searchsorted(distinct, -scores).astype(np.int32)  # equal scores rank alike
        self.sizes = np.array(list(map(len, self.pieces)))
        self.by_text = {p: k for k, p in enumerate(self.pieces)}
        if any(SPACE in p[_spaces(p) :] for p in self.pieces):
            raise ValueError("a piece of this model spans words")
        byte_ids = {library.id_to_piece(i): i for i in range(n) if library.is_byte(i)}
        self.bytes = np.array([byte_ids.get(f"<0x{b:02X}>", library.unk_id()) for b in range(256)], np.int64)
        self.shown: list[bytes] = [b""] * n
        for i, p in zip(plain, self.pieces):
            self.shown[i] = p.replace(SPACE, b" ")
        for b, i in enumerate(self.bytes.tolist()):
            self.shown[i] = bytes([b])

    def encode(self, texts: list[bytes]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each UTF-8 text; an empty text has none."""
        rows = [_WORDS.findall(b" " + t.replace(SPACE, b" ")) if t else [] for t in texts]
        if len(self.known) > self.most_words:
            self.known.clear()
        missing = sorted(set().union(*rows) - self.known.keys()) if rows else []
        short = [w for w in missing if len(w) <= LONGEST_WORD]
        for first in range(0, len(short), 200_000):
            self._learn(short[first : first + 200_000])
        for w in missing:
            if len(w) > LONGEST_WORD:
                self.known[w] = self._alone(w.replace(b" ", SPACE))
        known = self.known
        out = [b"".join([known[w] for w in row]) for row in rows]
        for w in missing:
            if len(w) > 4096:
                del known[w]
        return out

    def decode(self, ids: np.ndarray) -> bytes:
        shown = self.shown
        text = b"".join([shown[i] for i in ids.tolist()])
        return text[1:] if text.startswith(b" ") else text

    def _learn(self, words: list[bytes]) -> None:
        spelled = [w.replace(b" ", SPACE) for w in words]
        data = np.frombuffer(b"\xff".join(spelled) + b"\xff", np.uint8)
        order = suffix_array(data, int(self.sizes.max()))
        low, high = ranges(data, order, self.pieces)
        found = high - low
        piece = np.repeat(np.arange(len(self.pieces)), found)
        position = order[np.arange(len(piece)) + np.repeat(low - np.concatenate(([0], np.cumsum(found)[:-1])), found)]
        edges = np.sort(position << 21 | self.sizes[piece] << 15 | piece)
        position, size, piece = edges >> 21, edges >> 15 & 63, edges & 0x7FFF
        first = np.searchsorted(position, np.arange(len(data)))
        lengths = np.zeros(len(data), np.uint64)
        np.bitwise_or.at(lengths, position, np.uint64(1) << size.astype(np.uint64))
        best = self.rank[piece]

        def edge(at: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            """Whether the text has an edge there, and its number."""
            length = length.astype(np.uint64)
            bit = np.uint64(1) << np.minimum(length, np.uint64(63))
            there = (lengths[at] & bit != 0) & (length < 64)
            return there, np.where(there, first[at] + np.bitwise_count(lengths[at] & (bit - np.uint64(1))), 0)

        def ranks(left: np.ndarray, right: np.ndarray) -> np.ndarray:
            there, number = edge(left >> 6, (left & 63) + (right & 63))
            return np.where(there, best[number], merging.NONE).astype(np.int32)

        starts = np.flatnonzero(((data & 0xC0) != 0x80) & (data != 0xFF))
        stops = np.flatnonzero(data == 0xFF)
        wide = np.append(starts[1:], len(data)) - starts
        last = np.searchsorted(starts, stops) - 1
        wide[last] = stops - starts[last]
        ends = np.concatenate(([0], last + 1))
        symbols, ends = merging.merge(starts << 6 | wide, ends, ranks, lambda a, b, r: a + (b & 63), leftmost=True)
        at, length = symbols >> 6, symbols & 63
        there, number = edge(at, length)
        each = np.where(there, 1, length)
        out = np.repeat(np.where(there, self.ids[piece[number]] if len(piece) else 0, 0), each)
        spot = np.concatenate(([0], np.cumsum(each)))
        for k in np.flatnonzero(~there).tolist():
            out[spot[k] : spot[k + 1]] = self.bytes[data[at[k] : at[k] + length[k]]]
        ids, ends = out.astype("<u4").tobytes(), (spot[ends] * 4).tolist()
        self.known.update((w, ids[a:b]) for w, a, b in zip(words, ends[:-1], ends[1:]))

    def _alone(self, word: bytes) -> bytes:
        """One long word: neighbours wait in a heap by rank and place."""
        parts: list[bytes | None] = [c.encode() for c in word.decode("utf-8", "replace")]
        before, after = list(range(-1, len(parts) - 1)), [*range(1, len(parts)), -1]
        heap: list[tuple[int, int, bytes]] = []

        def offer(a: int, b: int) -> None:
            if a >= 0 and b >= 0 and (k := self.by_text.get(joined := parts[a] + parts[b])) is not None:
                heapq.heappush(heap, (int(self.rank[k]), a, joined))

        for i in range(len(parts) - 1):
            offer(i, i + 1)
        while heap:
            _, a, joined = heapq.heappop(heap)
            b = after[a]
            if parts[a] is None or b < 0 or parts[a] + parts[b] != joined:
                continue
            parts[a], parts[b] = joined, None
            after[a] = after[b]
            if after[b] >= 0:
                before[after[b]] = a
            offer(before[a], a)
            offer(a, after[a])
        ids: list[int] = []
        for p in parts:
            if p is not None:
                k = self.by_text.get(p)
                ids += [int(self.ids[k])] if k is not None else self.bytes[np.frombuffer(p, np.uint8)].tolist()
        return np.array(ids, "<u4").tobytes()


_MODELS: dict[str, SubwordModel] = {}


def model(path: str) -> SubwordModel:
    if path not in _MODELS:
        _MODELS[path] = SubwordModel(path)
    return _MODELS[path]


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids (array of int) of every text. A null text counts as empty and has no ids."""
    path = path or _default()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, coded, _ in _coded(batches, path):
            sizes = np.concatenate(([0], np.cumsum([len(c) // 4 for c in coded])))
            values = pa.array(np.frombuffer(b"".join(coded), "<u4").astype(np.int32))
            yield pa.RecordBatch.from_arrays([keys, pa.ListArray.from_arrays(sizes.astype(np.int32), values)], ["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, ids array<int>")


def decode(coded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text of every array of ids; null counts as empty."""
    path = path or _default()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [model(path).decode(np.array(ids or [], np.int64)).decode("utf-8", "replace") for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return coded.select(F.col("doc_id").cast("long"), "ids").mapInArrow(run, "doc_id long, text string")


def digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_crc32 (little-endian 32-bit ids), text_crc32 of the decoded text, round_trip, of every text."""
    path = path or _default()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, coded, texts in _coded(batches, path):
            back = [model(path).decode(np.frombuffer(c, "<u4")) for c in coded]
            columns = [
                keys,
                pa.array([len(c) // 4 for c in coded], pa.int64()),
                pa.array([zlib.crc32(c) for c in coded], pa.int64()),
                pa.array([zlib.crc32(b) for b in back], pa.int64()),
                pa.array([b == t for b, t in zip(back, texts)]),
            ]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_tokens", "ids_crc32", "text_crc32", "round_trip"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_tokens long, ids_crc32 long, text_crc32 long, round_trip boolean")


def _coded(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[tuple[pa.Array, list[bytes], list[bytes]]]:
    for batch in batches:
        flat, offsets = tx.text_bytes(batch.column(1))
        for first, last in tx.row_chunks(offsets, 1 << 23):
            data = flat[offsets[first] : offsets[last]].tobytes()
            at = (offsets[first : last + 1] - offsets[first]).tolist()
            texts = [data[a:b] for a, b in zip(at[:-1], at[1:])]
            yield batch.column(0).slice(first, last - first), model(path).encode(texts), texts


def _default() -> str:
    from keysplit import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")
