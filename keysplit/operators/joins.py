"""Equi-joins by four methods with one result: nested loop, sort-merge, partition hash, and partition hash with filters."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keys import On, bucket_of, encoded, encoded_keys, key_pairs
from ..model.tree import pieces
from . import bitfilter
from .split import routed, split_staged
from .written import appended, written

METHODS = ("auto", "nl", "sm", "ph", "phf", "smf")
HOWS = ("inner", "left", "right", "full", "left_semi", "left_anti")
BROADCAST_BYTES = 64 << 20
MAX_PASSES = 8
TABLE_BYTES = 128 << 20  # of the hash table of one pass of a nested loop
MAX_SLICES = 64  # tasks of such a pass that hold its table
SHARES = 8  # of a table, so that a task holds an eighth of it at most where tasks share it and are as many; more tasks hold more between them
FEW_ROWS = 4096  # that no task minds
ROW_BYTES = 96  # of a row in such a table, besides its values and those of its key
COUNTED_BYTES = TABLE_BYTES >> 5  # of files; compressed columns have made tables of 24 times their size
MAX_BUCKETS = 1 << 16
UNKNOWN_BYTES = 1 << 55
#: which operand a filter may thin without changing the result
_THINS = {"inner": "ab", "left_semi": "ab", "left": "b", "left_anti": "b", "right": "a", "full": ""}


def estimated_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of a DataFrame, without a job. Where Catalyst knows nothing, rows are counted."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if size < UNKNOWN_BYTES:
        return size
    return df.count() * sum(20 if f.dataType.typeName() in ("string", "binary", "array", "map", "struct") else 8 for f in df.schema.fields)


def table_bytes(df: DataFrame, keys: Sequence[str]) -> int:
    """Size of the hash table that a broadcast of df makes: all rows, and their keys once more. Takes a job."""
    wide = [c for f in df.schema.fields if f.dataType.typeName() in ("string", "binary", "array", "map", "struct", "variant") for c in [f.name] * (1 + (f.name in keys))]
    long = [F.coalesce(F.octet_length(F.col(c) if df.schema[c].dataType.typeName() in ("string", "binary") else F.col(c).cast("string")), F.lit(0)).cast("long") for c in wide]
    rows, text = df.agg(F.count("*"), F.sum(reduce(lambda x, y: x + y, long)) if long else F.lit(0)).first()
    return rows * (ROW_BYTES + 8 * (len(df.columns) + len(keys))) + (text or 0)


class _Pair:
    """Two operands with the second's columns renamed where they would clash, and the condition that joins them."""

    def __init__(self, a: DataFrame, b: DataFrame, on: On, how: str, null_safe: bool = False) -> None:
        if how not in HOWS:
            raise ValueError(f"how is one of {', '.join(HOWS)}, not {how!r}")
        self.pairs, self.how = key_pairs(on), how
        self.on = [(x, f"__{y}") for x, y in self.pairs]
        clash = {c for c in a.columns if c not in [x for x, _ in self.pairs]} & {c for c in b.columns if c not in [y for _, y in self.pairs]}
        if clash and how not in ("left_semi", "left_anti"):
            raise ValueError(f"both operands have columns named {', '.join(sorted(clash))}")
        self.a_columns = a.columns
        self.b_rest = [c for c in b.columns if c not in {y for _, y in self.pairs}]
        self.a, self.b = a, b.select(*[F.col(c).alias(f"__{c}") for c in b.columns])
        self.null_safe = null_safe

    def condition(self, extra: Sequence[tuple[str, str]] = ()) -> Column:
        kinds = [self.a.schema[x].dataType for x, _ in self.on]
        terms = []
        for (x, y), kind in zip(self.on, kinds):
            left, right = encoded(x, kind), encoded(y, self.b.schema[y].dataType)
            terms.append(left.eqNullSafe(right) if self.null_safe else left == right)
        terms += [F.col(x) == F.col(y) for x, y in extra]
        return reduce(lambda p, q: p & q, terms)

    def shown(self, joined: DataFrame) -> DataFrame:
        """Columns of the result: the first operand's, each key once, then the second's other columns."""
        if self.how in ("left_semi", "left_anti"):
            return joined.select(*self.a_columns)
        keys = dict(self.on)
        outer = self.how in ("right", "full")
        first = [F.coalesce(F.col(c), F.col(keys[c])).alias(c) if outer and c in keys else F.col(c) for c in self.a_columns]
        return joined.select(*first, *[F.col(f"__{c}").alias(c) for c in self.b_rest])


def join(
    a: DataFrame,
    b: DataFrame,
    on: On,
    how: str = "inner",
    method: str = "auto",
    needed: Sequence[str] | None = None,
    parts: int | None = None,
    passes: int | None = None,
    fanout: int | None = None,
    bits: int = 1 << 22,
    seeds: Sequence[int] = (0,),
    rounds: int = 1,
    stages: int = 0,
    family: str = "xx64",
    null_safe: bool = False,
) -> DataFrame:
    """Rows of a and b with equal keys. Every method gives the same rows; null keys match nothing unless null_safe.

    A nested loop holds a in memory, in parts; semi, anti and left joins hold b. Parts that don't fit together are held in turn. Partitioned inner joins hold whichever operand is smaller.
    phf thins both operands before the split, in `rounds` with fresh functions, or with `stages` at each stage of a split of the given fan-out.
    auto takes the method with the least model time.
    """
    if method not in METHODS:
        raise ValueError(f"method is one of {', '.join(METHODS)}, not {method!r}")
    held = b if how in ("left_anti", "left_semi", "left") else a
    if method == "auto":
        method = _cheapest(held, a if held is b else b) if how not in ("full", "right") else "ph"
    k = (parts or default_parts(a, b)) if method in ("ph", "phf") else 0  # before filters blur the estimates
    hold_b = how in ("left_anti", "left_semi", "left") or how == "inner" and method in ("ph", "phf") and estimated_bytes(b) < estimated_bytes(a)
    if method in ("phf", "smf"):
        if null_safe:
            raise ValueError("filters drop null keys; a null-safe join takes ph or sm")
        if not _THINS[how]:
            raise ValueError("a full join keeps every row, so no filter is legal")
        if stages:
            if _THINS[how] != "ab" or method != "phf":
                raise ValueError("a staged cascade thins both operands, of an inner or semi join by phf")
            fanout = fanout or 8
            a, b = bitfilter.split_filtered(a, b, on, fanout, stages, bits, family, exchange=True)[-1]
            k, fanout = fanout**stages, None
        else:
            a, b = bitfilter.filter_exchange(a, b, on, max(rounds, 1), bits, family, min(seeds), len(seeds), _THINS[how], "b" if how == "inner" and hold_b else "a")
        method = "ph" if method == "phf" else "sm"
    pair = _Pair(a, b, on, how, null_safe)
    if method == "nl" and passes is None and (turns := _turns(pair)) > 1:
        return _in_turn(pair, turns, needed)
    if method == "nl":
        out = _nested_loop(pair, passes)
    elif method == "sm":
        out = pair.a.hint("merge").join(pair.b.hint("merge"), pair.condition(), how)
    else:
        out = _partitioned(pair, k, fanout, family, hold_b)
    out = pair.shown(out)
    return out.select(*needed) if needed is not None else out


def default_parts(a: DataFrame, b: DataFrame, target: int = 256 << 20) -> int:
    """Buckets so that the smaller operand's bucket fits the target; at least the session's shuffle partitions."""
    least = int(a.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return min(MAX_BUCKETS, max(least, pieces(min(estimated_bytes(a), estimated_bytes(b)), target, 0.8)))


def _cheapest(held: DataFrame, other: DataFrame) -> str:
    """nl or ph by the cost model, with a workspace of one broadcast."""
    from ..model.params import Workspace
    from ..plans.planner import OperandStats, choose_method

    sizes = [OperandStats(float(estimated_bytes(x))) for x in (held, other)]
    return choose_method(*sizes, Workspace(1 << 20, BROADCAST_BYTES >> 20), held=True).method


def _nested_loop(pair: _Pair, passes: int | None) -> DataFrame:
    """One broadcast of a part of the held operand for each pass over the other."""
    hold_b = pair.how in ("left_anti", "left_semi", "left")
    held = pair.b if hold_b else pair.a
    count = passes or pieces(estimated_bytes(held), BROADCAST_BYTES)
    if count > MAX_PASSES:
        raise ValueError(f"a nested loop would need {count} passes, more than {MAX_PASSES}; partition instead")
    if pair.how in ("full", "right") or pair.how == "left" and count > 1:
        if count > 1:
            raise ValueError(f"a {pair.how} join by nested loop must take one pass")
        return pair.a.join(pair.b.hint("broadcast") if pair.how == "full" else pair.b, pair.condition(), pair.how)
    if count == 1:
        if hold_b:
            return pair.a.join(F.broadcast(pair.b), pair.condition(), pair.how)
        return pair.b.join(F.broadcast(pair.a), pair.condition(), pair.how)
    # chunks by a hash of the whole row: a retry makes the same chunks, and a frequent key spreads over all
    chunked = routed(held, [held.columns[0]], count, 977, 0)
    chunks = [chunked.where(F.col("__chunk") == p).drop("__chunk") for p in range(count)]
    if pair.how == "left_anti":  # an answer must miss in every pass
        return reduce(lambda rows, c: rows.join(F.broadcast(c), pair.condition(), "left_anti"), chunks, pair.a)
    if pair.how == "left_semi":  # a row that matched in one pass must not match again in a later one
        out, rest = [], pair.a
        for c in chunks:
            out.append(rest.join(F.broadcast(c), pair.condition(), "left_semi"))
            rest = rest.join(F.broadcast(c), pair.condition(), "left_anti")
        return reduce(DataFrame.unionByName, out)
    return reduce(DataFrame.unionByName, [pair.b.join(F.broadcast(c), pair.condition(), "inner") for c in chunks])


def _turns(pair: _Pair) -> int:
    """How many hash tables of bounded size the held operand of an inner, semi or anti join makes. Small operands are not counted."""
    held, side = (pair.a, 0) if pair.how == "inner" else (pair.b, 1)
    if pair.how not in ("inner", "left_semi", "left_anti") or estimated_bytes(held) <= COUNTED_BYTES:
        return 1
    return pieces(table_bytes(held, [names[side] for names in pair.on]), TABLE_BYTES)


def _in_turn(pair: _Pair, turns: int, needed: Sequence[str] | None) -> DataFrame:
    """A nested loop whose passes are jobs of their own that add to one written table, so the driver makes no hash table.

    Each pass reads the whole other operand. The held one is dealt by a hash of the key, so that a pass looks only for keys that its part can have. The tasks
    of a pass hold its part between them: rows of either operand go to the task that holds their key. Where frequent keys would overload a task,
    each task holds the whole part and a slice of the other operand passes by; and if one key alone makes a part too large, parts of an inner join
    are dealt by turns and each pass looks for every key. Semi and anti joins hold distinct keys.
    """
    known = F.lit(True) if pair.null_safe else reduce(lambda x, y: x & y, [F.col(names[pair.how != "inner"]).isNotNull() for names in pair.on])
    slices = max(1, min(MAX_SLICES, pair.a.sparkSession.sparkContext.defaultParallelism))
    source, other = (pair.a, pair.b) if pair.how == "inner" else (pair.b, pair.a)
    side, source, other = int(pair.how != "inner"), source.where(known), _read_again(other)
    shared = pieces(turns, max(slices / SHARES, 1))  # passes, if tasks share a part
    cell, there = (_chunk_of(pair, shared * slices, x) for x in (side, 1 - side))
    share = (side or _even(source, cell, shared * slices, 2)) and _even(other, there, shared * slices, 4)
    if share:
        turns = shared
        whose, at, to = source.withColumn("__chunk", cell % turns).withColumn("__copy", F.floor(cell / turns).cast("int")), there % turns, F.floor(there / turns).cast("int")
    else:
        at, to = _chunk_of(pair, turns, 1 - side), (F.monotonically_increasing_id() % slices).cast("int")
        whose = source.withColumn("__chunk", _chunk_of(pair, turns, side))
    files = max(1, min(slices, MAX_BUCKETS // turns))  # of a part, so that several tasks copy it
    terms = pair.condition()
    if side:
        whose, terms = _distinct_keys(pair, whose, "__chunk", *["__copy"] * share)
    elif not share and not _even(source, _chunk_of(pair, turns, side), turns, 1.5, 0):
        at, whose = None, source.repartition(turns * files).withColumn("__chunk", F.spark_partition_id() % turns)
    if at is not None:
        spread = F.col("__copy") if share else F.xxhash64(F.lit(977), *encoded_keys(whose, [c for c in whose.columns if c != "__chunk"]))
        whose = whose.repartitionById(turns * files, F.col("__chunk") * files + F.pmod(spread, F.lit(files)).cast("int"))
    held, out = written(whose, "__chunk"), []
    for p in range(turns):
        part = held.where(F.col("__chunk") == p).drop("__chunk")
        part = part if share else part.withColumn("__copy", F.explode(F.sequence(F.lit(0), F.lit(slices - 1))))
        part = part.repartitionById(slices, "__copy").withColumn("__hit", F.lit(1)).hint("shuffle_hash")
        rows = (other if at is None else other.where(at == p)).withColumn("__slice", to).repartitionById(slices, "__slice")
        found = rows.join(part, (F.col("__slice") == F.col("__copy")) & terms, "left" if pair.how == "left_anti" else "inner")
        found = pair.shown(found.where(F.col("__hit").isNull()) if pair.how == "left_anti" else found)
        out.append(found.select(*needed) if needed is not None else found)
    return appended(out)


def _even(df: DataFrame, cell: Column, cells: int, times: float, few: int = FEW_ROWS) -> bool:
    """Whether no cell has more than some times the mean number of rows, or it has few of them. Takes a job."""
    largest, rows = df.groupBy(cell.alias("__cell")).count().agg(F.max("count"), F.sum("count")).first()
    return (largest or 0) <= max(times * (rows or 0) / cells, few)


def _chunk_of(pair: _Pair, turns: int, side: int) -> Column:
    """The part that holds a key; keys of types that differ are hashed as the type in which they are compared."""
    keys = []
    for names in pair.on:
        kinds = [rows.schema[name].dataType for rows, name in zip((pair.a, pair.b), names)]
        key = encoded(names[side], kinds[side])
        keys.append(key if kinds[0] == kinds[1] else key.cast(pair.a.select(names[0]).union(pair.b.select(names[1])).schema[0].dataType))
    return bucket_of(keys, turns, 977)


def _read_again(df: DataFrame) -> DataFrame:
    """Rows for several passes: written once, unless they come straight from files."""
    node = df._jdf.queryExecution().optimizedPlan()
    while node.nodeName() in ("Project", "Filter"):
        node = node.children().head()
    return df if node.children().isEmpty() else written(df)


def _distinct_keys(pair: _Pair, b: DataFrame, *more: str) -> tuple[DataFrame, Column]:
    """Distinct keys of the second operand, beside more columns, and the condition that matches them with the first's."""
    kinds = [pair.b.schema[y].dataType for _, y in pair.on]
    keys = b.select(*more, *[encoded(y, kind).alias(f"__key{i}") for i, ((_, y), kind) in enumerate(zip(pair.on, kinds))]).dropDuplicates()
    terms = []
    for i, (x, _) in enumerate(pair.on):
        left, right = encoded(x, pair.a.schema[x].dataType), F.col(f"__key{i}")
        terms.append(left.eqNullSafe(right) if pair.null_safe else left == right)
    return keys, reduce(lambda p, q: p & q, terms)


def _partitioned(pair: _Pair, k: int, fanout: int | None, family: str, hold_b: bool) -> DataFrame:
    """Both operands split by the same function; each pair of buckets is joined through a hash table of one."""
    a_names, b_names = [x for x, _ in pair.on], [y for _, y in pair.on]
    if fanout:
        _, a = split_staged(pair.a, a_names, k, fanout, family=family)
        _, b = split_staged(pair.b, b_names, k, fanout, family=family)
        digits = [c for c in a.columns if c.startswith("digit_")] + ["depth"]
        a, b = a.drop(*digits).withColumnRenamed("bucket", "__ba"), b.drop(*digits).withColumnRenamed("bucket", "__bb")
    else:
        a = pair.a.withColumn("__ba", bucket_of(encoded_keys(pair.a, a_names), k, 0, family)).repartitionById(k, "__ba")
        b = pair.b.withColumn("__bb", bucket_of(encoded_keys(pair.b, b_names), k, 0, family)).repartitionById(k, "__bb")
    if pair.how in ("left_semi", "left_anti"):
        return _members(pair, a, b)
    a, b = (a, b.hint("shuffle_hash")) if hold_b else (a.hint("shuffle_hash"), b)
    return a.join(b, pair.condition([("__ba", "__bb")]), pair.how)


def _members(pair: _Pair, a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of a with or without a key in b's bucket.

    Catalyst would move a semi or anti join below the split, so the join is with b's distinct keys: inner, or outer with a mark that is missing.
    """
    keys, same = _distinct_keys(pair, b, "__bb")
    condition = (F.col("__ba") == F.col("__bb")) & same
    if pair.how == "left_semi":
        return a.join(keys.hint("shuffle_hash"), condition, "inner")
    return a.join(keys.withColumn("__hit", F.lit(1)).hint("shuffle_hash"), condition, "left").where(F.col("__hit").isNull())


def nested_loop_join(a: DataFrame, b: DataFrame, on: On, passes: int | None = None) -> DataFrame:
    return join(a, b, on, method="nl", passes=passes)


def sort_merge_join(a: DataFrame, b: DataFrame, on: On, filters: int = 0, bits: int = 1 << 22) -> DataFrame:
    """Result sorted on the key within partitions. With filters, b is thinned before its sort, then a by b's filter."""
    return join(a, b, on, method="smf" if filters else "sm", rounds=filters, bits=bits)


def partition_hash_join(a: DataFrame, b: DataFrame, on: On, k: int | None = None, fanout: int | None = None) -> DataFrame:
    return join(a, b, on, method="ph", parts=k, fanout=fanout)


def filtered_partition_join(a: DataFrame, b: DataFrame, on: On, k: int | None = None, bits: int = 1 << 22, seeds: Sequence[int] = (0,), rounds: int = 1) -> DataFrame:
    return join(a, b, on, method="phf", parts=k, bits=bits, seeds=seeds, rounds=rounds)


def semi_join(a: DataFrame, b: DataFrame, on: On, method: str = "ph") -> DataFrame:
    return join(a, b, on, "left_semi", method)


def anti_join(a: DataFrame, b: DataFrame, on: On, method: str = "ph") -> DataFrame:
    return join(a, b, on, "left_anti", method)


def salted_join(a: DataFrame, b: DataFrame, on: On, salts: int = 16) -> DataFrame:
    """Inner join for keys that fill more than a bucket: rows of b spread over salts, rows of a are repeated for each."""
    left = a.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    right = b.withColumn("__salt", F.pmod(F.xxhash64(F.lit(31), *encoded_keys(b, b.columns)), F.lit(salts)).cast("int"))
    return join(left, right, [*key_pairs(on), ("__salt", "__salt")], method="ph").drop("__salt")


def cogrouped_hash_join(a: DataFrame, b: DataFrame, on: str, k: int) -> DataFrame:
    """Inner join with the in-bucket hash lists written out in Python; for teaching and tests, buckets must fit in memory."""
    import pyarrow as pa

    pair = _Pair(a, b, on, "inner")
    names = [*a.columns, *pair.b_rest]
    kinds = {f.name: f for f in [*a.schema.fields, *b.schema.fields]}
    firsts, at_a, at_b, rest = set(a.columns), a.columns.index(on), b.columns.index(on), [b.columns.index(c) for c in pair.b_rest]

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        lists: dict = {}
        for row in zip(*(c.to_pylist() for c in left.columns[:-1])):
            if row[at_a] is not None:
                lists.setdefault(row[at_a], []).append(row)
        out = [(*x, *(row[i] for i in rest)) for row in zip(*(c.to_pylist() for c in right.columns[:-1])) for x in lists.get(row[at_b], [])]
        types = [left.schema.field(n).type if n in firsts else right.schema.field(n).type for n in names]
        return pa.table([pa.array([r[i] for r in out], t) for i, t in enumerate(types)], names)

    schema = ", ".join(f"`{n}` {kinds[n].dataType.simpleString()}" for n in names)
    left = a.withColumn("__b", bucket_of(encoded_keys(a, [on]), k)).groupBy("__b")
    return left.cogroup(b.withColumn("__b", bucket_of(encoded_keys(b, [on]), k)).groupBy("__b")).applyInArrow(run, schema)
