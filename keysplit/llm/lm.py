"""Language-model scoring by online logistic context mixing, beside a smoothed unigram base.

A text is lower-cased (A-Z) and split at ASCII white space; the model predicts its words, a space after each, and an end mark, so
model and base give probabilities of the same sequence. A binary code (Huffman, by the byte before, from the counts of all
training texts) turns each byte into a few bits. For every bit, tables of counts under hashed contexts (the last bytes, the word so far) give log-odds; the counts
come from all training texts. Weights chosen by a gate (the place in the word) mix them; each text starts from
weights fitted by Newton steps over all training texts, each bit without its own count, and learns on as it is read. A last stage corrects the mixed odds by what the text has shown so far in
their range. The sum over bits is the log probability.
"""

from __future__ import annotations

import heapq
from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as tx
from .shared import cut, discard, release_memory, small_batches

REACH = 31  # no context looks further back
ORDERS = (2, 3, 4, 6)  # bytes of the plain contexts; two more models have a long context and the word so far
LONG = 14  # a long context, which finds copied passages
MODELS = len(ORDERS) + 2
PLACES, BUCKETS = 6, 24
GATES = PLACES * 4  # the place in the word, whether the word so far and the longest plain context are known
SLOT_BITS, MOST_SLOT_BITS, BLOCK_BITS = 20, 22, 14  # slots of a table: at least, at most, in a block
TASKS_A_CORE = 4  # tables are written by so many counting tasks for each core, however many files there are
FIRST, STEP, THEN = 1024, 64, 1024  # bytes: weights change every STEP bytes in the first ones, then every THEN
WINDOW = 1 << 20
GROUP, COUNT_GROUP = 1 << 17, 1 << 16  # bytes scored and counted at once
PART = 1 << 12  # bytes whose bits are worked on at once, so that arrays stay in the cache
COUNTED = 16  # groups counted at once; more bytes repeat in more of them
SYMBOL_BITS = 17  # of a state and a byte
LINE = 64  # slots of a context that lie together
LARGE_PAGE = 1 << 21
END = 10  # can't occur in a word
ALPHA = 0.4
RATE, REFINE = 0.004, 0.01
START, ROUNDS = 0.23, 1  # weights before the first Newton step, and steps, each of which reads all training texts
_SPREAD = np.uint64(0x9FB21C651E98DF25)


# ---- sequences and codes


def joined(words: list[bytes]) -> bytes:
    return b" ".join(words) + (b" \n" if words else b"\n")


def sequence(text: bytes) -> bytes:
    return joined(text.lower().split())


@dataclass(frozen=True)
class Code:
    """A tree for each state, which the byte before chooses. A symbol is state << 8 | byte."""

    sizes: np.ndarray  # bits of each symbol's code
    starts: np.ndarray  # where a symbol's code begins in `steps`
    steps: np.ndarray  # the tree node that each bit leaves from, and in the lowest place the bit
    states: np.ndarray  # by the byte before
    slot_bits: int  # of the tables of contexts

    @property
    def nodes(self) -> np.ndarray:
        return self.steps >> 1

    @property
    def bits(self) -> np.ndarray:
        return (self.steps & 1).astype(np.int8)

    @property
    def places(self) -> np.ndarray:
        """What a node adds to the slot of a context."""
        return node_places(self.slot_bits).take(self.nodes)


def slot_bits(size: int) -> int:
    """Tables grow with the bytes that are counted, up to what a task can hold."""
    return min(MOST_SLOT_BITS, max(SLOT_BITS, int(size).bit_length()))


def huffman(weights: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(256) sizes of the codes of all bytes, and the nodes and bits of the codes one after another."""
    heap = [(float(w), b) for b, w in enumerate(weights)]
    heapq.heapify(heap)
    parent, side = np.zeros(511, np.int64), np.zeros(511, np.int8)
    for new in range(256, 511):
        (a, x), (b, y) = heapq.heappop(heap), heapq.heappop(heap)
        parent[[x, y]], side[y] = new, 1
        heapq.heappush(heap, (a + b, new))
    at, nodes, bits = np.arange(256), [], []
    while (at < 510).any():
        bits.append(np.where(at < 510, side[at], -1))
        at = np.where(at < 510, parent[at], 510)
        nodes.append(at - 256)
    bit, node = np.array(bits[::-1]).T, np.array(nodes[::-1]).T  # from the root down, -1 before a shorter code
    return (bit >= 0).sum(axis=1), node[bit >= 0], bit[bit >= 0]


def byte_code(rows: list[bytes], slots: int = SLOT_BITS, least: int = 50) -> Code:
    """The code of rows."""
    return code_of(byte_pairs(rows), slots, least)


def byte_pairs(rows: list[bytes]) -> np.ndarray:
    """(256, 256) how often a byte comes after another; a row's first comes after 0."""
    flat, offsets = _joined(rows)
    pair = flat.astype(np.int64)
    pair[1:] |= pair[:-1] << 8
    starts = offsets[:-1][offsets[:-1] < len(flat)]
    pair[starts] = flat[starts]
    return np.bincount(pair, minlength=1 << 16).reshape(256, 256)


def code_of(after: np.ndarray, slots: int, least: int = 50) -> Code:
    """Trees fitted on counts of byte pairs: one for each byte that comes `least` times before another, one for all others."""
    every = after.sum(axis=0) + 1.0
    trees, states = [every], np.zeros(256, np.int32)
    for last in np.flatnonzero(after.sum(axis=1) >= least):
        states[last] = len(trees)
        trees.append(after[last] + 10 * every / every.sum())
    made = [huffman(w) for w in trees]
    sizes, nodes, bits = (np.concatenate([m[k] for m in made]) for k in range(3))
    return Code(sizes.astype(np.uint8), np.cumsum(sizes) - sizes, (nodes << 1 | bits).astype(np.int16), states, slots)


def cell_moves(slots: int) -> np.ndarray:
    """By a step of a code: what its node and bit add to the cell of a count."""
    return (node_places(slots)[:, None] << 1 | np.arange(2)).ravel()


def node_places(slots: int) -> np.ndarray:
    """The most used nodes of the tree lie beside each other in a context's line of LINE slots; the others are spread by a hash."""
    rank = np.arange(255)[::-1]  # the root is the last node made
    spread = (rank.astype(np.uint32) * np.uint32(0x9E3779B1)) >> np.uint32(32 - slots)
    return np.where(rank < LINE, rank, spread).astype(np.int64)


# ---- contexts


def _later(values: np.ndarray, by: int) -> np.ndarray:
    out = np.zeros_like(values)
    out[by:] = values[:-by]
    return out


def contexts(flat: np.ndarray, offsets: np.ndarray, slots: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashed contexts (MODELS, n) of each byte, its gate, and the byte before (0 at a start). Nothing crosses a row's start."""
    n = len(flat)
    out = np.empty((MODELS, n), np.int32)

    def put(k: int, values: np.ndarray) -> None:
        values *= _SPREAD
        values >>= np.uint64(64 - slots)
        out[k] = values

    near = np.minimum(np.diff(offsets), LONG)  # first bytes of each row
    start = np.repeat(offsets[:-1], near)
    place = np.arange(len(start)) - np.repeat(np.cumsum(near) - near, near)
    early = start + place
    before = _later(flat.astype(np.uint64), 1)
    for size in (1, 2, 4):  # the last eight bytes, the nearest in the lowest bits
        before |= _later(before, size) << np.uint64(8 * size)
    some = place < 8
    before[early[some]] &= (np.uint64(1) << (8 * place[some]).astype(np.uint64)) - np.uint64(1)
    for k, size in enumerate(ORDERS):
        values = before & np.uint64((1 << 8 * size) - 1)
        values += np.uint64(size)
        put(k, values)
    up, down = tx.powers(n)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum((flat.astype(np.uint64) + np.uint64(1)) * up, out=total[1:])
    values, rest = np.empty(n, np.uint64), max(0, n - LONG)
    np.subtract(total[LONG:-1], total[:rest], out=values[LONG:])
    values[LONG:] *= down[:rest]
    values[early] = (total[early] - total[start]) * down[start]
    values += np.uint64(LONG << 8)
    put(MODELS - 2, values)
    fresh = np.empty(n, bool)
    fresh[1:] = flat[:-1] == 32
    fresh[early[place == 0]] = True
    begun = np.flatnonzero(fresh)
    times = np.diff(begun, append=n)
    length = np.arange(n) - np.repeat(begun, times)
    values, scale = total[:-1] - np.repeat(total[begun], times), np.repeat(down[begun], times)
    far = np.flatnonzero(length > REACH)
    values[far], scale[far], length[far] = total[far] - total[far - REACH], down[far - REACH], REACH
    values *= scale
    values += length.astype(np.uint64)
    put(MODELS - 1, values)
    gate = np.array([0, 1, 2, 3, 4, 4, 4, 5], np.int8).take(length, mode="clip")
    return out, gate, (before & np.uint64(255)).astype(np.uint8)


def longest_first(group: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """An order by group and, within one, by the bits of a code, most first."""
    most = int(sizes.max(initial=0))
    key = group * (most + 1) + (most - sizes)
    return np.argsort(key.astype(np.min_scalar_type(int(key.max(initial=0)))), kind="stable")  # keys of two bytes are not compared but dealt


def spelled(symbols: np.ndarray, sizes: np.ndarray, code: Code) -> tuple[list[int], np.ndarray]:
    """Of symbols, longest codes first: how many have a first bit, a second one and so on; and the steps of all these bits in this order."""
    deep = (len(sizes) - np.cumsum(np.bincount(sizes))[:-1]).tolist()
    first = code.starts.take(symbols)
    return deep, code.steps.take(np.concatenate([first[:n] + j for j, n in enumerate(deep)]))


def with_bits(ufunc: np.ufunc, of_symbols: np.ndarray, of_bits: np.ndarray, deep: list[int], out: np.ndarray) -> np.ndarray:
    """A function of each bit's value and that of its symbol, the longest codes first."""
    low = 0
    for n in deep:
        ufunc(of_symbols[..., :n], of_bits[..., low : low + n], out=out[..., low : low + n])
        low += n
    return out


def folded(ufunc: np.ufunc, of_symbols: np.ndarray, of_bits: np.ndarray, deep: list[int]) -> np.ndarray:
    """Takes the values of a symbol's bits into its own, the longest codes first."""
    low = 0
    for n in deep:
        ufunc(of_symbols[..., :n], of_bits[..., low : low + n], out=of_symbols[..., :n])
        low += n
    return of_symbols


def symbols(flat: np.ndarray, before: np.ndarray, code: Code) -> np.ndarray:
    return code.states.take(before) << 8 | flat


def known(longest: np.ndarray, word: np.ndarray) -> np.ndarray:
    """0 to 3 for each byte, by whether the longest plain context and the word so far have odds at its first bit."""
    return (longest != 0) + 2 * (word != 0).astype(np.int8)


def windows(flat: np.ndarray, size: int) -> Iterator[tuple[int, int, int]]:
    """(first byte to look at, first byte to read, end) of the parts of a long row."""
    for at in range(0, len(flat), size):
        yield max(0, at - REACH - 1), at, min(len(flat), at + size)


# ---- learning


def add_counts(low: np.ndarray, carried: list[tuple[np.ndarray, np.ndarray]], cell: np.ndarray, times: np.ndarray) -> None:
    """Adds to counts of two bytes, half of what a task would hold otherwise. What a cell can't hold is kept beside them: cells, and how many times 2^16."""
    if times.sum(dtype=np.int64) < 1 << 16:  # no cell can pass 2^16 twice, so one that did is smaller than before
        before = low.take(cell)
        np.add.at(low, cell, times.astype(np.uint16))
        over = np.flatnonzero(low.take(cell) < before)
        if len(over):
            over = tx.distinct(cell[over])
            carried.append((over, np.ones(len(over), np.int64)))
        return
    cell, at = np.unique(cell, return_inverse=True)
    total = low[cell].astype(np.int64)
    np.add.at(total, at, times)
    low[cell] = total & 0xFFFF
    over = np.flatnonzero(total >> 16)
    if len(over):
        carried.append((cell[over], total[over] >> 16))


def whole_counts(low: np.ndarray, carried: list[tuple[np.ndarray, np.ndarray]], first: int, last: int) -> np.ndarray:
    """Counts of the cells from first to before last."""
    out = low[first:last].astype(np.int64)
    for cell, times in carried:
        inside = (cell >= first) & (cell < last)
        out[cell[inside] - first] += times[inside] << 16  # an entry names a cell once
    return out


def count_tables(docs: DataFrame, code: Code) -> DataFrame:
    """(kind, model, block, data, token, n): partial tables and partial token counts of each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release_memory()
        tables, carried = np.zeros((MODELS, 2 << code.slot_bits), np.uint16), [[] for _ in range(MODELS)]
        tokens: Counter[bytes] = Counter()
        for batch in batches:
            flat, offsets = tx.text_bytes(batch.column(0))
            for first, last in tx.row_chunks(offsets, WINDOW):
                data = flat[offsets[first] : offsets[last]].tobytes()
                at = (offsets[first : last + 1] - offsets[first]).tolist()
                sequences = []
                for a, b in zip(at[:-1], at[1:]):
                    words = data[a:b].lower().split()
                    tokens.update(words)
                    sequences.append(joined(words))
                _count(sequences, code, tables, carried)
                if len(tokens) > 300_000:
                    yield from _token_rows(tokens)
                    release_memory()
        yield from _token_rows(tokens)
        size = 2 << BLOCK_BITS
        for model in range(MODELS):
            for block in range((2 << code.slot_bits) // size):
                part = whole_counts(tables[model], carried[model], block * size, (block + 1) * size)
                if part.any():
                    yield _batch([0], [model], [block], [packed(part)], [None], [0])

    tasks = TASKS_A_CORE * docs.sparkSession.sparkContext.defaultParallelism
    return docs.select("text").coalesce(tasks).mapInArrow(run, "kind int, model int, block int, data binary, token binary, n long")


def packed(counts: np.ndarray) -> bytes:
    """A block of counts in as few bytes a count as the largest needs; the first byte says how many."""
    kind = np.min_scalar_type(int(counts.max()))
    return bytes([kind.itemsize]) + pa.compress(counts.astype(kind).tobytes(), codec="zstd", asbytes=True)


def unpacked(data: bytes) -> np.ndarray:
    size = data[0]
    return np.frombuffer(pa.decompress(data[1:], decompressed_size=(2 << BLOCK_BITS) * size, codec="zstd", asbytes=True), f"u{size}")


def _batch(kind, model, block, data, token, n) -> pa.RecordBatch:
    arrays = [pa.array(kind, pa.int32()), pa.array(model, pa.int32()), pa.array(block, pa.int32()), pa.array(data, pa.binary()), pa.array(token, pa.binary()), pa.array(n, pa.int64())]
    return pa.RecordBatch.from_arrays(arrays, ["kind", "model", "block", "data", "token", "n"])


def _token_rows(tokens: Counter[bytes], rows: int = 20_000) -> Iterator[pa.RecordBatch]:
    """Empties the counts into batches of bounded size."""
    while some := [tokens.popitem() for _ in range(min(rows, len(tokens)))]:
        k = len(some)
        yield _batch([1] * k, [None] * k, [None] * k, [None] * k, [t for t, _ in some], [n for _, n in some])
    tokens.clear()


def _read(rows: list[bytes], code: Code) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(MODELS, n) contexts of bytes, their gates and their symbols."""
    for group in _groups(rows, COUNT_GROUP):
        flat, offsets = _joined(group)
        for look, read, end in windows(flat, COUNT_GROUP) if len(group) == 1 else [(0, 0, len(flat))]:
            part = offsets if len(group) > 1 else np.array([0, end - look])
            hashed, gate, before = contexts(flat[look:end], part, code.slot_bits)
            yield hashed[:, read - look :], gate[read - look :], symbols(flat[read:end], before[read - look :], code)


def _count(rows: list[bytes], code: Code, tables: np.ndarray, carried: list | None = None) -> None:
    """Adds the bits of rows to tables, which have two bytes a cell if what they can't hold is to be carried. A byte that repeats after one context is spelled once, and slots are met in their order."""
    found, moves = _read(rows, code), cell_moves(code.slot_bits)
    while some := list(islice(found, COUNTED)):
        symbol = np.concatenate([s for _, _, s in some])
        for model in range(MODELS):
            pairs = np.concatenate([hashed[model] for hashed, _, _ in some], dtype=np.int64)
            pairs <<= SYMBOL_BITS
            pairs |= symbol
            pairs.sort()
            new = np.ones(len(pairs) + 1, bool)
            np.not_equal(pairs[1:], pairs[:-1], out=new[1:-1])
            bounds = np.flatnonzero(new)
            for at in range(0, len(bounds) - 1, PART):
                limits = bounds[at : at + PART + 1]
                part, every = pairs[limits[:-1]], np.diff(limits).astype(np.int32)
                symbol_of = part & ((1 << SYMBOL_BITS) - 1)
                sizes = code.sizes.take(symbol_of)
                order = longest_first(0, sizes)
                deep, taken = spelled(symbol_of.take(order), sizes.take(order), code)
                cell = moves.take(taken)
                with_bits(np.bitwise_xor, (part >> SYMBOL_BITS << 1).take(order), cell, deep, cell)
                times = every.take(order)
                times = np.concatenate([times[:n] for n in deep])
                if carried is None:
                    np.add.at(tables[model], cell, times)
                else:
                    add_counts(tables[model], carried[model], cell, times)
        some.clear()


def _groups(rows: list[bytes], size: int = WINDOW) -> Iterator[list[bytes]]:
    """Rows in groups of about `size` bytes; a longer row by itself."""
    group, held = [], 0
    for row in rows:
        if group and held + len(row) > size:
            yield group
            group, held = [], 0
        group.append(row)
        held += len(row)
    if group:
        yield group


def _joined(rows: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(b"".join(rows), np.uint8), np.concatenate(([0], np.cumsum([len(r) for r in rows], dtype=np.int64)))


def merged_tables(partial: DataFrame, slots: int) -> Iterator[np.ndarray]:
    """Counts over all tasks, one model's table after another. Their size is bounded; tasks add them up block by block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, total = None, None
        for batch in batches:
            for model, block, data in zip(*(batch.column(k).to_pylist() for k in range(3))):
                if (model, block) != key:
                    if key is not None:
                        yield pa.RecordBatch.from_arrays([pa.array([key[0]], pa.int32()), pa.array([key[1]], pa.int32()), pa.array([packed(total)], pa.binary())], ["model", "block", "data"])
                    key, total = (model, block), np.zeros(2 << BLOCK_BITS, np.int64)
                total += unpacked(data)
        if key is not None:
            yield pa.RecordBatch.from_arrays([pa.array([key[0]], pa.int32()), pa.array([key[1]], pa.int32()), pa.array([packed(total)], pa.binary())], ["model", "block", "data"])

    rows = partial.where("kind = 0").select("model", "block", "data").repartition("model", "block").sortWithinPartitions("model", "block")
    with small_batches(partial.sparkSession):
        merged = cut(rows.mapInArrow(run, "model int, block int, data binary"))
    for model in range(MODELS):
        table = np.zeros(2 << slots, np.float32)
        for row in merged.where(F.col("model") == model).select("block", "data").toLocalIterator():
            size = 2 << BLOCK_BITS
            table[row["block"] * size : (row["block"] + 1) * size] = unpacked(row["data"])
        yield table
    discard(merged)


def odds(pairs: np.ndarray) -> np.ndarray:
    """Log-odds of a one from (..., 2) counts of zeros and ones."""
    return np.log((pairs[..., 1] + ALPHA) / (pairs[..., 0] + ALPHA))


def in_large_pages(table: np.ndarray) -> np.ndarray:
    """A copy that begins with a page, so that a context's line lies in one line of the cache; numpy asks for large pages."""
    memory = np.empty(table.nbytes + LARGE_PAGE, np.uint8)
    first = -memory.ctypes.data % LARGE_PAGE
    out = memory[first : first + table.nbytes].view(table.dtype).reshape(table.shape)
    out[...] = table
    return out


@dataclass(frozen=True)
class ContextMixer:
    code: Code
    tables: np.ndarray  # (MODELS, slots) log-odds in sixteenths
    weights: np.ndarray  # (GATES, MODELS) at the start of each text

    def __setstate__(self, state: dict) -> None:
        """A task that gets a mixer keeps its tables in large pages only."""
        self.__dict__.update(state | {"tables": in_large_pages(state["tables"])})


def rounded(counts: np.ndarray) -> np.ndarray:
    """Log-odds of a table of counts in sixteenths."""
    return np.clip(np.rint(odds(counts.reshape(-1, 2)) * 16), -127, 127).astype(np.int8)


def without_own(counts: np.ndarray) -> np.ndarray:
    """(2 * slots) log-odds in sixteenths of a table of counts as a zero or a one that is counted in it meets them: without itself."""
    pairs = counts.reshape(-1, 2)
    out = np.empty(pairs.shape, np.int8)
    for bit in range(2):
        left = pairs.astype(np.float32)
        left[:, bit] = np.maximum(left[:, bit] - 1, 0)
        out[:, bit] = rounded(left)
    return out.reshape(-1)


def slopes(rows: list[bytes], code: Code, tables: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """(GATES, MODELS + 1, MODELS) sums over the bits of rows at the given weights: first derivatives, and second ones below. Tables are those of `without_own`."""
    out = np.zeros((GATES, MODELS + 1, MODELS))
    wide, moves = weights.T.astype(np.float32), cell_moves(code.slot_bits)
    for hashed, gate, symbol in _read(rows, code):
        root = code.steps.take(code.starts.take(symbol)) & 1  # the first node's place is 0
        cell = gate * 4 + known(*(tables[model].take(hashed[model] << 1 | root) for model in (-2, -1)))
        sizes = code.sizes.take(symbol)
        order = longest_first(cell.astype(np.int64), sizes)
        symbol, sizes, hashed = symbol[order], sizes[order], np.ascontiguousarray(hashed.T)  # a byte's contexts lie together
        limits = np.append(0, np.cumsum(np.bincount(cell, minlength=GATES))).tolist()
        for g, low, high in zip(range(GATES), limits[:-1], limits[1:]):
            for a in range(low, high, PART):
                b = min(a + PART, high)
                slots = hashed.take(order[a:b], axis=0).T.astype(np.int64, order="C")
                slots <<= 1
                deep, taken = spelled(symbol[a:b], sizes[a:b], code)
                slot = with_bits(np.bitwise_xor, slots, moves.take(taken), deep, np.empty((MODELS, len(taken)), np.int64))
                x = np.empty(slot.shape, np.float32)
                for model in range(MODELS):
                    x[model] = tables[model].take(slot[model], mode="wrap")
                x *= np.float32(1 / 16)
                p = 1 / (1 + np.exp(-np.clip(wide[:, g] @ x, -12, 12)))
                out[g, 0] += x @ ((taken & 1) - p)
                out[g, 1:] += (x * (p * (1 - p))) @ x.T
    return out


def stepped(weights: np.ndarray, sums: np.ndarray) -> np.ndarray:
    """Weights after a Newton step by the sums of `slopes`, drawn a little to equal ones."""
    held = 10 * (weights - 1.0 / MODELS)
    return weights + np.stack([np.linalg.solve(s[1:] + np.eye(MODELS) * 10, s[0] - h) for s, h in zip(sums, held)])


def fit_weights(rows: list[bytes], code: Code, counts: Iterable[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Weights of each gate by logistic regression on rows, each bit without its own count; and the tables of log-odds."""
    tables, without = both_tables(counts, code)
    weights = np.full((GATES, MODELS), START)
    for _ in range(ROUNDS):
        weights = stepped(weights, slopes(rows, code, without, weights))
    return weights.astype(np.float32), tables


def both_tables(counts: Iterable[np.ndarray], code: Code) -> tuple[np.ndarray, np.ndarray]:
    """Log-odds of all counts, and those without a bit's own."""
    tables, without = np.empty((MODELS, 1 << code.slot_bits), np.int8), np.empty((MODELS, 2 << code.slot_bits), np.int8)
    for model, table in enumerate(counts):
        tables[model], without[model] = rounded(table), without_own(table)
    return tables, without


def summed(training: DataFrame, made: Callable[[list[bytes]], np.ndarray]) -> np.ndarray:
    """The sum of what `made` returns for the sequences of all texts, an array of fixed size. Tasks add up their own, few tasks a core."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release_memory()
        total = made([])
        for batch in batches:
            flat, offsets = tx.text_bytes(batch.column(0))
            for first, last in tx.row_chunks(offsets, WINDOW):
                data = flat[offsets[first] : offsets[last]].tobytes()
                at = (offsets[first : last + 1] - offsets[first]).tolist()
                total = total + made([sequence(data[a:b]) for a, b in zip(at[:-1], at[1:])])
        yield pa.RecordBatch.from_arrays([pa.array([pa.compress(np.ascontiguousarray(total), codec="zstd", asbytes=True)], pa.binary())], ["data"])

    tasks = TASKS_A_CORE * training.sparkSession.sparkContext.defaultParallelism
    total = made([])
    for row in training.select("text").coalesce(tasks).mapInArrow(run, "data binary").collect():  # in the order of tasks
        total = total + np.frombuffer(pa.decompress(row["data"], decompressed_size=total.nbytes, codec="zstd", asbytes=True), total.dtype).reshape(total.shape)
    return total


# ---- scoring


def _steps(longest: int) -> np.ndarray:
    return np.concatenate((np.arange(0, min(longest, FIRST), STEP), np.arange(FIRST, longest, THEN))).astype(np.int64)


def log2(values: np.ndarray) -> np.ndarray:
    """Of positive numbers; in single precision, which is faster, if all have a place there."""
    if values.max() < 1e38:
        return np.log(values.astype(np.float32)) * np.float32(1 / np.log(2))
    return np.log2(values)


class Lanes:
    """The weights and corrections of several texts that are read side by side."""

    def __init__(self, lanes: int, mixer: ContextMixer) -> None:
        self.weights = np.asfortranarray(np.tile(mixer.weights, (lanes, 1)))
        self.shift = np.zeros(lanes * BUCKETS, np.float32)


def log2_probability(flat: np.ndarray, offsets: np.ndarray, mixer: ContextMixer, lanes: Lanes, read: int = 0, place0: int = 0) -> np.ndarray:
    """Log2 probability of each row from byte `read` on (only for a single row); the lanes learn as they are read."""
    code, tables = mixer.code, mixer.tables
    hashed, gate, before = contexts(flat, offsets, code.slot_bits)
    symbol = symbols(flat, before, code)[read:]
    hashed, gate, offsets = hashed[:, read:], gate[read:], np.maximum(offsets - read, 0)
    rows = len(offsets) - 1
    lane = np.repeat(np.arange(rows), np.diff(offsets))
    place = np.arange(len(symbol)) - offsets[lane] + place0
    steps = _steps(int(place.max()) + 1) if len(place) else np.zeros(0, np.int64)
    step = 1 + np.minimum(place, FIRST - 1) // STEP + np.maximum(place - (FIRST - THEN), 0) // THEN
    sizes = code.sizes.take(symbol)
    order = longest_first(step, sizes)  # weights are the same within a step
    symbol, sizes, lane, gate = symbol[order], sizes[order], lane[order], gate[order]
    places, signs = node_places(code.slot_bits).repeat(2), np.tile(np.array([1, -1], np.float32), 255)  # by a step of the code
    weights, sixteenth, cells = lanes.weights.T, np.float32(1 / 16), rows * GATES
    of_model = (np.arange(MODELS) * cells)[:, None]
    total = np.zeros(rows)
    limits = np.append(0, np.cumsum(np.bincount(step, minlength=len(steps) + 1)[1:])).tolist()
    for start, end in zip(limits[:-1], limits[1:]):
        if start == end:
            continue
        scaled = weights * sixteenth
        slope, drift = np.zeros(MODELS * cells), np.zeros(len(lanes.shift))
        for a in range(start, end, PART):
            b = min(a + PART, end)
            deep, taken = spelled(symbol[a:b], sizes[a:b], code)
            slots = hashed.take(order[a:b], axis=1).astype(np.int64)
            slot = with_bits(np.bitwise_xor, slots, places.take(taken), deep, np.empty((MODELS, len(taken)), np.int64))
            x = np.empty(slot.shape, np.float32)  # log-odds in sixteenths
            for model in range(MODELS):
                x[model] = tables[model].take(slot[model], mode="wrap")
            text = lane[a:b]
            cell = text * GATES + gate[a:b] * 4 + known(x[-2, : b - a], x[-1, : b - a])
            mixed = with_bits(np.multiply, scaled.take(cell, axis=1), x, deep, np.empty_like(x)).sum(axis=0)
            np.maximum(mixed, np.float32(0.5 - BUCKETS / 2), out=mixed)
            np.minimum(mixed, np.float32(BUCKETS / 2 - 0.5), out=mixed)
            bucket = (mixed + np.float32(BUCKETS / 2)).astype(np.int64)
            with_bits(np.add, text * BUCKETS, bucket, deep, bucket)
            mixed += lanes.shift.take(bucket)
            sign = signs.take(taken)
            mixed *= sign
            worth = np.exp(mixed, out=mixed)
            worth += 1  # one over the probability given to the bit that came
            error = (1 / worth - 1) * sign
            x *= error
            slopes = folded(np.add, np.zeros((MODELS, b - a), np.float32), x, deep)
            slopes *= sixteenth
            slope += np.bincount((cell + of_model).ravel(), slopes.ravel(), len(slope))
            drift += np.bincount(bucket, error, len(drift))
            total -= np.bincount(text, log2(folded(np.multiply, np.ones(b - a), worth, deep)), rows)
        weights += np.float32(RATE) * np.clip(slope, -25, 25).astype(np.float32).reshape(MODELS, cells)
        lanes.shift += np.float32(REFINE) * drift.astype(np.float32)
        np.clip(lanes.shift, -2, 2, out=lanes.shift)
    return total


def scores(rows: list[bytes], mixer: ContextMixer) -> np.ndarray:
    """Log10 probability of each sequence. Texts of like length are read side by side."""
    by_length = sorted(range(len(rows)), key=lambda i: len(rows[i]))
    out = []
    for group in _groups([rows[i] for i in by_length], GROUP):
        flat, offsets = _joined(group)
        lanes = Lanes(len(group), mixer)
        if len(group) > 1 or len(flat) <= WINDOW:
            out.append(log2_probability(flat, offsets, mixer, lanes))
        else:
            total = np.zeros(1)
            for look, read, end in windows(flat, WINDOW):
                total += log2_probability(flat[look:end], np.array([0, end - look]), mixer, lanes, read - look, read)
            out.append(total)
    found = np.zeros(len(rows))
    if out:
        found[by_length] = np.concatenate(out) * np.log10(2)
    return found


def fit(training: DataFrame, size: int) -> tuple[ContextMixer, DataFrame]:
    """The mixer, and (token, n) of all training texts, which have `size` bytes."""
    code = code_of(summed(training, byte_pairs), slot_bits(size))
    partial = cut(count_tables(training, code))
    tables, without = both_tables(merged_tables(partial, code.slot_bits), code)
    weights = np.full((GATES, MODELS), START)
    shared = training.sparkSession.sparkContext.broadcast(ContextMixer(code, without, weights))
    del without
    for _ in range(ROUNDS):
        weights = stepped(weights, summed(training, lambda rows, now=weights: slopes(rows, shared.value.code, shared.value.tables, now)))
    shared.destroy()
    tokens = partial.where("kind = 1").groupBy("token").agg(F.sum("n").alias("n"))
    return ContextMixer(code, tables, weights.astype(np.float32)), tokens


def score(docs: DataFrame, held_out: str, folds: int = 10, frequent: int = 300_000) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte of every row of docs.

    held_out: SQL condition; the model learns from the rows where it doesn't hold. The counts of the `frequent` most frequent tokens
    go to every task, those of all others are joined. A null text counts as empty and has one token, its end.
    """
    training = docs.where(f"not ({held_out})").select("doc_id", "text")
    ends, size = training.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    mixer, tokens = fit(training, size)
    tokens = cut(tokens)
    row = tokens.agg(F.count("*").alias("v"), F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()
    n = int(row["n"]) + ends
    v = int(row["v"]) + int(ends > 0)
    bottom = n + 0.1 * (v + 1)
    known = {bytes(r["token"]): int(r["n"]) for r in tokens.orderBy(F.desc("n"), "token").limit(frequent).toLocalIterator()}

    logs = {t: float(np.log10((c + 0.1) / bottom)) for t, c in known.items()}
    end_log, none_log = float(np.log10((ends + 0.1) / bottom)), float(np.log10(0.1 / bottom))
    context = docs.sparkSession.sparkContext
    shared = context.broadcast((mixer, logs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, table = shared.value
        number = TaskContext.get().partitionId() << 40
        for batch in batches:
            flat, offsets = tx.text_bytes(batch.column(2))
            for first, last in tx.row_chunks(offsets, 1 << 21):
                data = flat[offsets[first] : offsets[last]].tobytes()
                at = (offsets[first : last + 1] - offsets[first]).tolist()
                base, seen, size, rare, sequences = [], [], [], [], []
                for a, b in zip(at[:-1], at[1:]):
                    words = data[a:b].lower().split()
                    found = list(map(table.get, words))
                    missing = [w for w, x in zip(words, found) if x is None] if None in found else []
                    base.append(sum(filter(None, found)) + end_log)  # no logarithm is 0
                    seen.append(len(words) - len(missing) + int(ends > 0))
                    size.append(len(words) + 1)
                    rare.append(missing)
                    sequences.append(joined(words))
                total = scores(sequences, model)
                bits = -total / np.log10(2) / np.array([len(s) for s in sequences])
                k = last - first
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.arange(number, number + k)),
                        batch.column(0).slice(first, k),
                        batch.column(1).slice(first, k),
                        pa.array(size, pa.int64()),
                        pa.array(seen, pa.int64()),
                        pa.array(base, pa.float64()),
                        pa.array(total),
                        pa.array(bits),
                        pa.array(rare, pa.list_(pa.binary())),
                    ],
                    ["row", "doc_id", "held_out", "n_tokens", "seen", "base", "score", "bits_per_byte", "rare"],
                )
                number += k

    picked = docs.select(F.col("doc_id").cast("long"), F.expr(held_out).alias("held_out"), "text")
    scored = cut(picked.mapInArrow(run, "row long, doc_id long, held_out boolean, n_tokens long, seen long, base double, score double, bits_per_byte double, rare array<binary>"))
    rare = scored.select("row", F.explode("rare").alias("token")).groupBy("row", "token").agg(F.count("*").alias("times"))
    counted = rare.join(tokens, "token", "left")
    more = counted.groupBy("row").agg(
        F.sum(F.when(F.col("n").isNotNull(), F.col("times")).otherwise(0)).alias("more"),
        F.sum(F.col("times") * F.when(F.col("n").isNotNull(), F.log10((F.col("n") + F.lit(0.1)) / F.lit(bottom))).otherwise(F.lit(none_log))).alias("part"),
    )
    return scored.drop("rare").join(more, "row", "left").select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("seen") + F.coalesce("more", F.lit(0))).cast("long").alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("part", F.lit(0.0))).alias("base_score"),
        "score",
        "bits_per_byte",
    )


def op_rows(docs: DataFrame) -> DataFrame:
    return score(docs, "pmod(crc32(coalesce(cast(doc_id as string), 'null')), 10) = 0")
