"""Sum-of-squares packing of tokenized documents into sequences of bounded length.

Documents become ids of a public tokenizer and a final id; only documents longer than a sequence are cut. Pieces are dealt by a hash to
lanes of bounded size. In a lane, pieces come longest first, and each goes to the open sequence that
leaves the smallest sum of squared counts of open sequences per residual gap; a new one opens only if no gap is wide enough.
"""

from __future__ import annotations

import json
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import merging
from . import text as tx
from .shared import cut

LONGEST_WORD = 64
_TAIL = b".,!?;:%&*#$|"
_SMALL = frozenset(range(ord("a"), ord("z") + 1))


class WordEncoder:
    """Ids of whole texts by a word-end BPE file, exactly as the tokenizers library gives them without special tokens.

    Its normalizer and splitter never join text across ASCII white space, so each white-space separated unit is encoded once and kept
    in dictionaries of bounded size: when the new one is full it becomes the old one, from which units that come again are
    taken over. Units of letters are merged together in bulk; all others go through the library.
    """

    def __init__(self, path: str, most_units: int = 120_000) -> None:
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.most_units = most_units
        self.known: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        vocab, suffix = model["vocab"], model["end_of_word_suffix"]
        shown = _byte_characters()
        self.inner = np.array([vocab[c] for c in shown], np.int64)
        self.last = np.array([vocab[c + suffix] for c in shown], np.int64)
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.result = np.array([vocab[a + b] for a, b in pairs], np.int64)
        self.ranks = merging.PairTable(np.array([vocab[a] << 20 | vocab[b] for a, b in pairs]), np.arange(len(pairs), dtype=np.int32))

    def encode(self, texts: list[bytes]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each UTF-8 text."""
        flat, ends = np.frombuffer(b"".join(texts), np.uint8), np.concatenate(([0], np.cumsum([len(t) for t in texts], dtype=np.int64)))
        ids, at = self.ids(flat, ends)
        return [ids[a:b].tobytes() for a, b in zip(at[:-1], at[1:])]

    def ids(self, flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, end to end, and their offsets. Each distinct unit of the texts is looked up once."""
        if len(self.known) > self.most_units:
            self.known, self.old = {}, self.known
        data = np.ascontiguousarray(flat[offsets[0] : offsets[-1]]).tobytes()
        texts = _strings(data, offsets - offsets[0])
        if b"<|" in data or b"\xcc" in data or b"\xcd" in data:
            # lower-casing first could form a special token or let a combining mark join its letter
            marked = [b"<|" in t or b"\xcc" in t or b"\xcd" in t for t in _pieces(texts)]
            lower = pc.if_else(pa.array(marked, pa.bool_()), texts, pc.ascii_lower(texts))
        else:
            lower = pc.ascii_lower(texts)
        split = pc.ascii_split_whitespace(lower)
        coded = split.flatten().dictionary_encode()
        units = _pieces(coded.dictionary)
        self.known[b""] = b""  # what white space at an end leaves
        found = list(map(self.known.get, units))
        if None in found:
            missing = {u for u, ids in zip(units, found) if ids is None}
            again = missing & self.old.keys()
            self.known.update((u, self.old[u]) for u in again)
            self._learn(missing - again)
            found = list(map(self.known.__getitem__, units))
        sizes = np.fromiter(map(len, found), np.int64, len(found)) // 4
        code = coded.indices.to_numpy()
        each = sizes[code]
        ends = np.concatenate(([0], np.cumsum(each)))
        spot = np.arange(int(ends[-1])) + np.repeat((np.cumsum(sizes) - sizes)[code] - ends[:-1], each)
        return np.frombuffer(b"".join(found), "<u4")[spot], ends[split.offsets.to_numpy() - split.offsets[0].as_py()]

    def _learn(self, missing: set[bytes]) -> None:
        parts: dict[bytes, bytes] = {}  # units of a core and a tail of marks
        cores = set()
        for unit in missing:
            core = unit.rstrip(_TAIL)
            if len(core) < len(unit) and core and core[-1] in _SMALL:
                parts[unit] = core
                cores.add(core)
                cores.add(unit[len(core) :])
            else:
                cores.add(unit)
        for core in cores & self.old.keys():
            self.known[core] = self.old[core]
        cores -= self.known.keys()
        words, spelled, others = [], [], []
        for core in cores:
            plain = core if core.isalpha() and core.islower() else self._letters(core)
            if plain is not None and len(plain) <= LONGEST_WORD:
                words.append(core)
                spelled.append(plain)
            else:
                others.append(core)
        if words:
            ends = np.concatenate(([0], np.cumsum([len(s) for s in spelled])))
            flat = np.frombuffer(b"".join(spelled), np.uint8)
            symbols = self.inner[flat]
            symbols[ends[1:] - 1] = self.last[flat[ends[1:] - 1]]
            ids, at = merging.merge(symbols, ends, lambda a, b: self.ranks(a << 20 | b), lambda a, b, r: self.result[r])
            data, at = ids.astype("<u4").tobytes(), (at * 4).tolist()
            self.known.update((w, data[a:b]) for w, a, b in zip(words, at[:-1], at[1:]))
        for core in others:
            ids = self.library.encode(core.decode("utf-8", "replace"), add_special_tokens=False).ids
            self.known[core] = np.array(ids, "<u4").tobytes()
        self.known.update((unit, self.known[core] + self.known[unit[len(core) :]]) for unit, core in parts.items())

    @staticmethod
    def _letters(core: bytes) -> bytes | None:
        """The unit as the normalizer leaves it, if it is one run of letters."""
        text = core.decode("utf-8", "replace")
        # only letters on which every edition of Unicode agrees; the rest is the library's work
        if not text.isalpha() or max(text) >= "\u0250" or "İ" in text:
            return None
        if text.islower() and unicodedata.is_normalized("NFC", text):
            return core
        text = unicodedata.normalize("NFC", text).lower()
        return text.encode() if text.isalpha() and max(text) < "\u0250" else None


def _strings(data: bytes, offsets: np.ndarray) -> pa.Array:
    """Bytes as strings, without a check: the kernels used on them change ASCII bytes only."""
    return pa.LargeStringArray.from_buffers(len(offsets) - 1, pa.py_buffer(offsets.astype(np.int64)), pa.py_buffer(data))


def _pieces(texts: pa.Array) -> list[bytes]:
    _, ends, data = texts.buffers()
    at = np.frombuffer(ends, np.int64)[texts.offset : texts.offset + len(texts) + 1].tolist() if len(texts) else [0]
    held = data.to_pybytes() if data is not None else b""
    return [held[a:b] for a, b in zip(at[:-1], at[1:])]


def _byte_characters() -> list[str]:
    """The printable character that byte-level vocabularies show for each byte: itself where printable, else 256 and up in turn."""
    shown, spare = [], 256
    for b in range(256):
        if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255:
            shown.append(chr(b))
        else:
            shown.append(chr(spare))
            spare += 1
    return shown


_ENCODERS: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    """The encoder of a file; workers keep it, with the words it has met, from task to task."""
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def pieces(docs: DataFrame, path: str, capacity: int, final_id: int = 0) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every document, cut where it is longer than the capacity. A null text is empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end = np.array([final_id], "<u4").tobytes()
        for batch in batches:
            flat, offsets = tx.text_bytes(batch.column(1))
            for first, last in tx.row_chunks(offsets, 1 << 21):
                ids, at = encoder(path).ids(flat, offsets[first : last + 1])
                row, number, start, length, crc = [], [], [], [], []
                for i, (a, b) in enumerate(zip(at[:-1].tolist(), at[1:].tolist())):
                    for k, c in enumerate(range(a, b + 1, capacity)):
                        part = ids[c : min(c + capacity, b)].tobytes()
                        if c + capacity > b:
                            part += end
                        row.append(first + i)
                        number.append(k)
                        start.append(c - a)
                        length.append(len(part) // 4)
                        crc.append(zlib.crc32(part))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array(row)), pa.array(number, pa.int32()), *(pa.array(c, pa.int64()) for c in (start, length, crc))],
                    ["doc_id", "piece", "start", "length", "ids_crc32"],
                )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def place(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(sequence, offset) of each piece, taken in the given order."""
    sequence, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    counts = np.zeros(capacity + 1, np.int64)
    open_by_gap: list[list[int]] = [[] for _ in range(capacity + 1)]
    used = 0
    barred = np.iinfo(np.int64).max
    for i, size in enumerate(lengths.tolist()):
        before = counts[size:]
        change = 2 * (counts[: capacity + 1 - size] - before) + 2
        change[0] = 1 - 2 * before[0]
        change[before == 0] = barred
        at = int(change.argmin())
        if change[at] == barred:
            sequence[i], gap = used, capacity
            used += 1
        else:
            gap = size + at
            sequence[i] = open_by_gap[gap].pop()
            counts[gap] -= 1
        offset[i] = capacity - gap
        if gap > size:
            open_by_gap[gap - size].append(int(sequence[i]))
            counts[gap - size] += 1
    return sequence, offset


def pack(cut_pieces: DataFrame, capacity: int, lane_rows: int = 200_000) -> DataFrame:
    """Adds sequence_id and offset to pieces. A lane is one task's work and holds about `lane_rows` pieces."""
    rows = cut_pieces.count()
    lanes = max(1, -(-rows // lane_rows))

    def run(lane: pa.Table) -> pa.Table:
        order = [("length", "descending"), *((c, "ascending") for c in ("doc_id", "piece", "start", "ids_crc32"))]
        lane = lane.sort_by(order)
        sequence, offset = place(lane.column("length").to_numpy(), capacity)
        base = lane.column("lane")[0].as_py() << 32
        return lane.drop_columns("lane").append_column("sequence_id", pa.array(sequence + base)).append_column("offset", pa.array(offset))

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    # the place in the written table parts rows that are equal in every column
    dealt = cut_pieces.withColumn("lane", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", F.monotonically_increasing_id()), F.lit(lanes)).cast("int"))
    return dealt.groupBy("lane").applyInArrow(run, schema)


def pack_documents(docs: DataFrame, path: str | None = None, capacity: int = 2048) -> DataFrame:
    """Every piece of every document with its place. Rows that repeat a doc_id are packed like others."""
    if path is None:
        from keysplit import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    return pack(cut(pieces(docs, path, capacity)), capacity)
