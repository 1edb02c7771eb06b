"""The tables and curves of the comparison as queries: grids, closed forms, and the SQL that replays them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import costs
from .params import CostParams, Workspace
from .tree import height_col

Query = Callable[[SparkSession, str], DataFrame]
VOLUMES = (0.1, 0.2, 0.4, 0.8, 1.6, 3.2, 6.4, 12.8)
BUFS = (2, 3, 4, 8, 16, 32, 64, 128, 256, 512)
PAGE = 4096
FANOUTS, CAPACITIES = (2, 3, 4, 6, 8, 10), (40, 80, 160, 320)


def grid(spark: SparkSession, rows: list[tuple], names: str) -> DataFrame:
    return spark.createDataFrame(rows, names)


def values(rows: list[tuple], names: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(f'{x!r}e0' if isinstance(x, float) else repr(x) for x in r) + ')' for r in rows)}) v({names})"


def _volume(ratio: float) -> list[tuple]:
    return [(v, v * 1e6 / (1 + ratio), v * 1e6 * ratio / (1 + ratio), float(PAGE), 16.0) for v in VOLUMES]


def _workspace() -> list[tuple]:
    return [(total, float(b), total * 5e5, total * 5e5, float(PAGE)) for total in (6.4, 0.8) for b in BUFS]


def _page(kb: int) -> list[tuple]:
    return [(float(b), 3.2e6, 3.2e6, kb * 1024 / b) for b in BUFS if kb * 1024 / b >= 250]


def _quotient(ratio: float) -> list[tuple]:
    return [(v, float(b), v * 1e6 / (1 + ratio), v * 1e6 * ratio / (1 + ratio), float(PAGE)) for v in (0.8, 1.6, 3.2, 6.4, 12.8) for b in BUFS]


#: name -> (rows, column names, kept columns, SQL that gives va, vb, page, bufs)
COSTED: dict[str, tuple[Callable[[], list[tuple]], str, list[str]]] = {
    "cost_vs_volume_even": (lambda: _volume(1), "mb, va, vb, page, bufs", ["mb"]),
    "cost_vs_volume_uneven": (lambda: _volume(9), "mb, va, vb, page, bufs", ["mb"]),
    "cost_vs_workspace": (_workspace, "mb, bufs, va, vb, page", ["mb", "bufs"]),
    "cost_vs_page_128": (lambda: _page(128), "bufs, va, vb, page", ["bufs", "page"]),
    "cost_vs_page_512": (lambda: _page(512), "bufs, va, vb, page", ["bufs", "page"]),
}
QUOTIENTS = {"quotient_grid_even": 1.0, "quotient_grid_uneven": 9.0}


def _costed(name: str) -> Query:
    rows, names, keep = COSTED[name]

    def run(spark: SparkSession, _: str) -> DataFrame:
        return costs.cost_frame(grid(spark, rows(), names.replace(", ", " double, ") + " double")).select(*keep, "method", "io_ms", "cpu_ms", "total_ms")

    return run


def _ratio(ratio: float) -> Query:
    """Sort-merge over partitioning, by volume and buffers."""

    def run(spark: SparkSession, _: str) -> DataFrame:
        found = costs.cost_frame(grid(spark, _quotient(ratio), "mb double, bufs double, va double, vb double, page double"))
        wide = found.groupBy("mb", "bufs").agg(F.max(F.when(F.col("method") == "sm", F.col("total_ms"))).alias("sm"), F.max(F.when(F.col("method") == "ph", F.col("total_ms"))).alias("ph"))
        return wide.select("mb", "bufs", F.round(F.col("sm") / F.col("ph"), 4).alias("quotient"))

    return run


def improvement_curve(spark: SparkSession, _: str) -> DataFrame:
    even = costs.cost_frame(grid(spark, _volume(1), "mb double, va double, vb double, page double, bufs double"))
    uneven = costs.cost_frame(grid(spark, _volume(9), "mb double, va double, vb double, page double, bufs double"))
    both = even.select("mb", "method", F.col("total_ms").alias("e")).join(uneven.select("mb", "method", F.col("total_ms").alias("u")), ["mb", "method"])
    return both.select("mb", "method", F.round(F.col("e") / F.col("u"), 4).alias("improvement"))


def method_choice_grid(spark: SparkSession, _: str) -> DataFrame:
    """The cheapest method for each volume, workspace and ratio."""
    rows = [(r, *x) for r in (1.0, 9.0) for x in _quotient(r)]
    found = costs.cost_frame(grid(spark, rows, "ratio double, mb double, bufs double, va double, vb double, page double"))
    return found.groupBy("ratio", "mb", "bufs").agg(F.min(F.struct("total_ms", "method")).alias("best")).select("ratio", "mb", "bufs", F.col("best.method").alias("method"))


def filter_gain_grid(spark: SparkSession, _: str) -> DataFrame:
    rows = [(v, r, b, round(costs.filter_gain(v * 1e6 / (1 + r), v * 1e6 * r / (1 + r), Workspace(PAGE, b)), 4)) for v in (3.2, 6.4, 64.0) for r in (1.0, 9.0) for b in (4, 8, 16, 32, 64)]
    return grid(spark, rows, "mb double, ratio double, bufs int, gain double")


def filtered_sort_grid(spark: SparkSession, _: str) -> DataFrame:
    rows = [(v, b, round(costs.cost_sm_join(v * 5e5, v * 5e5, Workspace(PAGE, b)).total_ms / costs.cost_smf(v * 5e5, v * 5e5, Workspace(PAGE, b)).total_ms, 4)) for v in (3.2, 6.4) for b in (4, 8, 16, 32)]
    return grid(spark, rows, "mb double, bufs int, gain double")


def sort_cpu_curve(spark: SparkSession, _: str) -> DataFrame:
    p = CostParams()
    b, w = F.col("bufs"), height_col(F.col("bufs"), F.floor((F.lit(6.4e6) - 1) / (F.col("bufs") * PAGE)) + 1)
    cpu = p.t_cmp * F.log2(b * PAGE / p.row_bytes) + p.t_move + w * (p.t_move + p.t_cmp * F.log2(b))
    return grid(spark, [(float(x),) for x in BUFS], "bufs double").select("bufs", F.round(cpu, 4).alias("ms_per_row"))


def height_grid(spark: SparkSession, _: str) -> DataFrame:
    f, k = spark.range(2, 13).select(F.col("id").alias("f")), spark.range(1, 301).select(F.col("id").alias("k"))
    return f.join(F.broadcast(k)).select("f", "k", F.round(height_col(F.col("f"), F.col("k")), 6).alias("height"))


def fanout_curve(spark: SparkSession, _: str) -> DataFrame:
    return spark.range(2, 65).select(F.col("id").alias("f"), F.round(F.col("id") / F.log(F.col("id")), 4).alias("cost"))


def split_patterns(spark: SparkSession, _: str) -> DataFrame:
    """Transports of seven leaves, in pages of a workspace, by fan-out."""
    f = F.col("id")
    return spark.range(2, 8).select(f.alias("fanout"), F.round(2 * f * height_col(f, F.lit(7)), 6).alias("transports"))


def serial_filter_table(spark: SparkSession, _: str) -> DataFrame:
    load, j = spark.range(1, 11).select((F.col("id") / 10).alias("load")), spark.range(1, 9).select(F.col("id").alias("filters"))
    return load.join(F.broadcast(j)).select("load", "filters", F.round(F.pow(1 - F.exp(-F.col("filters") * F.col("load")), F.col("filters")), 4).alias("effect"))


def filter_pass_table(spark: SparkSession, _: str) -> DataFrame:
    """Whole-table reads and writes by split stages and filter density, both operands thinned in turn."""
    load, stages = spark.range(2, 11).select((F.col("id") / 10).alias("density")), spark.range(1, 6).select(F.col("id").cast("int").alias("stages"))
    d = F.col("density")
    first = F.struct(F.lit(1.0).alias("a"), F.lit(1.0).alias("b"), F.lit(0.0).alias("total"))

    def stage(x: Column, n: Column) -> Column:
        a = F.when(n == 1, x["a"]).otherwise(x["a"] * (1 - F.exp(-d * x["b"])))
        b = x["b"] * (1 - F.exp(-d * a))
        return F.struct(a.alias("a"), b.alias("b"), (x["total"] + x["a"] + a + x["b"] + b).alias("total"))

    passes = F.aggregate(F.sequence(F.lit(1), F.col("stages")), first, stage)["total"]
    return stages.join(F.broadcast(load)).select("stages", "density", F.round(passes, 3).alias("table_passes"))


def quotient_by_stage(spark: SparkSession, _: str) -> DataFrame:
    w = F.col("id")
    return spark.range(7).select(w.alias("w"), F.round((2 * w + 3) / (2 * w + 1), 4).alias("q"))


def bucket_multiple_table(spark: SparkSession, _: str) -> DataFrame:
    """Size of a bucket in workspaces with the fewest transports, equal operands: the real optimum and the better whole neighbour."""
    f = F.col("fanout")
    x = F.greatest(F.lit(1.0), 4 / F.log(f))
    share = lambda k: -4 * F.log(k) / F.log(f) + k
    low, high = F.greatest(F.lit(1), F.floor(x)), F.ceil(x)
    whole = F.when(share(low) <= share(high), low).otherwise(high)
    return spark.createDataFrame([(k,) for k in FANOUTS], "fanout int").select("fanout", F.round(x, 4).alias("multiple"), whole.cast("int").alias("whole"))


def overflow_poisson_table(spark: SparkSession, _: str) -> DataFrame:
    """Percentage of buckets above capacity if their sizes follow a Poisson law."""
    cases = spark.createDataFrame([(c,) for c in CAPACITIES], "capacity int").join(F.broadcast(spark.range(9).select(((F.col("id") * 5 + 70) / 100).alias("fill"))))
    mean = F.col("capacity") * F.col("fill")
    start = F.struct(F.exp(-mean).alias("term"), F.exp(-mean).alias("sum"))
    below = F.aggregate(F.sequence(F.lit(1), F.col("capacity")), start, lambda s, k: F.struct((s["term"] * mean / k).alias("term"), (s["sum"] + s["term"] * mean / k).alias("sum")))["sum"]
    return cases.select("capacity", "fill", F.round(F.greatest(F.lit(0.0), 100 * (1 - below)), 3).alias("pct"))


def _crossing() -> list[tuple]:
    ws = PAGE * 16.0
    return [(r, k / 20, k / 20 * ws, r * k / 20 * ws, float(PAGE), 16.0) for r in (1.0, 9.0) for k in range(1, 1281)]


def crossover_table(spark: SparkSession, _: str) -> DataFrame:
    """The largest smaller operand, in workspaces, at which a nested loop is not worse."""
    found = costs.cost_frame(grid(spark, _crossing(), "ratio double, workspaces double, va double, vb double, page double, bufs double"))
    wide = found.groupBy("ratio", "workspaces").pivot("method", ["nl", "sm", "ph"]).agg(F.max("total_ms"))
    rows = wide.select("ratio", "workspaces", F.explode(F.array(*[F.struct(F.lit(m).alias("second"), (F.col("nl") <= F.col(m)).alias("ok")) for m in ("ph", "sm")])).alias("c"))
    return rows.groupBy("ratio", F.col("c.second").alias("second")).agg(F.max(F.when(F.col("c.ok"), F.col("workspaces"))).alias("workspaces")).select(F.lit("nl").alias("first"), "second", "ratio", "workspaces")


def choose_method_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..plans.planner import choose_method, collect_stats
    from ..sources.tables import read_table

    names = [("customer", "orders"), ("orders", "lineitem"), ("labels", "documents"), ("supplier", "lineitem")]
    rows = []
    for a, b in names:
        plan = choose_method(collect_stats(read_table(spark, sf_dir, a)), collect_stats(read_table(spark, sf_dir, b)), Workspace(PAGE, 16))
        rows.append((f"{a}-{b}", plan.method, plan.buckets, float(plan.stages), plan.explain()))
    return grid(spark, rows, "workload string, method string, buckets int, stages double, plan string")


def queries() -> dict[str, Query]:
    found = {n: _costed(n) for n in COSTED} | {n: _ratio(r) for n, r in QUOTIENTS.items()}
    for f in (
        improvement_curve, method_choice_grid, filter_gain_grid, filtered_sort_grid, sort_cpu_curve, height_grid, fanout_curve, split_patterns, serial_filter_table,
        filter_pass_table, quotient_by_stage, bucket_multiple_table, overflow_poisson_table, crossover_table, choose_method_report,
    ):
        found[f.__name__] = f
    return found


def oracle_sql() -> dict[str, str]:
    out = {}
    for name, (rows, names, keep) in COSTED.items():
        out[name] = costs.cost_sql(values(rows(), names), ", ".join(keep))
    wide = "mb, bufs, va, vb, page"
    for name, ratio in QUOTIENTS.items():
        inner = costs.cost_sql(values(_quotient(ratio), wide), "mb, bufs")
        out[name] = f"SELECT mb, bufs, round(max(total_ms) FILTER (method = 'sm') / max(total_ms) FILTER (method = 'ph'), 4) AS quotient FROM ({inner}) GROUP BY 1, 2"
    e, u = (costs.cost_sql(values(_volume(r), "mb, va, vb, page, bufs"), "mb") for r in (1, 9))
    out["improvement_curve"] = f"SELECT mb, method, round(e.total_ms / u.total_ms, 4) AS improvement FROM ({e}) e JOIN ({u}) u USING (mb, method)"
    choice = costs.cost_sql(values([(r, *x) for r in (1.0, 9.0) for x in _quotient(r)], f"ratio, {wide}"), "ratio, mb, bufs")
    out["method_choice_grid"] = f"SELECT ratio, mb, bufs, method FROM ({choice}) QUALIFY row_number() OVER (PARTITION BY ratio, mb, bufs ORDER BY total_ms, method) = 1"
    tall = lambda f, k: f"CASE WHEN {k} <= 1 THEN 0.0 WHEN {k} <= {f} THEN 1.0 ELSE (SELECT min(l) - floor((pow({f}, min(l)) - {k}) / ({f} - 1)) / {k} FROM range(0, 40) r(l) WHERE pow({f}, l) >= {k}) END"
    out["height_grid"] = f"SELECT f, k, CAST(round({tall('f', 'k')}, 6) AS DOUBLE) AS height FROM range(2, 13) a(f), range(1, 301) b(k)"
    out["fanout_curve"] = "SELECT f, round(f / ln(f), 4) AS cost FROM range(2, 65) r(f)"
    out["split_patterns"] = f"SELECT fanout, CAST(round(2 * fanout * ({tall('fanout', '7')}), 6) AS DOUBLE) AS transports FROM range(2, 8) a(fanout)"
    out["serial_filter_table"] = "SELECT i / 10 AS load, filters, round(pow(1 - exp(-filters * i / 10), filters), 4) AS effect FROM range(1, 11) a(i), range(1, 9) b(filters)"
    out["quotient_by_stage"] = "SELECT w, round((2 * w + 3) / (2 * w + 1), 4) AS q FROM range(7) r(w)"
    p = CostParams()
    out["sort_cpu_curve"] = (
        f"WITH b AS (SELECT *, floor((6.4e6 - 1) / (bufs * {PAGE})) + 1 AS k FROM ({values([(float(x),) for x in BUFS], 'bufs')}))"
        f" SELECT CAST(bufs AS DOUBLE) AS bufs, round({p.t_cmp} * log2(bufs * {PAGE} / {p.row_bytes}) + {p.t_move} + ({tall('bufs', 'k')}) * ({p.t_move} + {p.t_cmp} * log2(bufs)), 4) AS ms_per_row FROM b"
    )
    out["filter_pass_table"] = """
WITH RECURSIVE s AS (
  SELECT 1 AS stages, i / 10 AS density, 1e0 AS a, 1 - exp(-i / 10) AS b, 2e0 + 1 + 1 - exp(-i / 10) AS total FROM range(2, 11) r(i)
  UNION ALL
  SELECT stages + 1, density, a * (1 - exp(-density * b)), b * (1 - exp(-density * a * (1 - exp(-density * b)))),
    total + a + b + a * (1 - exp(-density * b)) + b * (1 - exp(-density * a * (1 - exp(-density * b)))) FROM s WHERE stages < 5)
SELECT stages, density, round(total, 3) AS table_passes FROM s"""
    share = lambda k: f"(-4 * ln({k}) / ln(f) + {k})"
    out["bucket_multiple_table"] = f"SELECT f AS fanout, round(x, 4) AS multiple, CAST(CASE WHEN {share('greatest(1, floor(x))')} <= {share('ceil(x)')} THEN greatest(1, floor(x)) ELSE ceil(x) END AS INTEGER) AS whole FROM (SELECT f, greatest(1, 4 / ln(f)) AS x FROM ({values([(k,) for k in FANOUTS], 'f')}))"
    out["overflow_poisson_table"] = f"SELECT capacity, fill, round(greatest(0, 100 * (1 - sum(exp(k * ln(capacity * fill) - capacity * fill - lgamma(k + 1))))), 3) AS pct FROM ({values([(c,) for c in CAPACITIES], 'capacity')}) c, (SELECT (i * 5 + 70) / 100 AS fill FROM range(9) r(i)) f, range(0, 321) n(k) WHERE k <= capacity GROUP BY 1, 2"
    crossing = costs.cost_sql(values(_crossing(), "ratio, workspaces, va, vb, page, bufs"), "ratio, workspaces")
    out["crossover_table"] = f"SELECT 'nl' AS first, b.method AS second, ratio, max(workspaces) FILTER (a.total_ms <= b.total_ms) AS workspaces FROM ({crossing}) a JOIN ({crossing}) b USING (ratio, workspaces) WHERE a.method = 'nl' AND b.method IN ('ph', 'sm') GROUP BY 2, 3"
    return out
