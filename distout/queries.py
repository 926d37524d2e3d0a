"""Registered queries of the engine, each with its DuckDB text where SQL can express it."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import replace
from functools import reduce
from itertools import product

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import cost as cm
from .functions.geometry import SHRINK, ball_volume, cell_side, wide_layers
from .operators import measures, neighbours, relational, stats
from .operators.route import route, route_core, route_support
from .operators.single_pass import detect, detect_partitioned
from .operators.two_pass import candidates, two_pass
from .operators.windowed import random_partition_outliers, windowed_outliers
from .plans import partition
from .plans.algorithms import PlanConfig, assign_algorithms, make_plan, part_cost, plan_cost, plan_space_size
from .sources import points as pt
from .sql import NEIGHBOURS, RADII, params

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


# Oracle texts -----------------------------------------------------------------


def sql_counts(name: str, r: float, source: str | None = None) -> str:
    """CTEs ending in ``counted(key columns.., weight, n)``: neighbours of every point of a set (or of ``source``, SQL
    for some of its points)."""
    s = pt.SETS[name]
    source = source or s.sql()
    names = [f"c{i}" for i in range(s.d)]
    key = names if s.weighted else ["id"]
    gaps = " + ".join(f"(a.{c} - b.{c}) * (a.{c} - b.{c})" for c in names)
    group = ", ".join(f"a.{c}" for c in dict.fromkeys([*key, *([] if s.d > 8 else names), "weight"]))
    r = float(r)
    if s.d > 8:
        return f"WITH p AS ({source}), counted AS (SELECT {group}, sum(b.weight) - 1 AS n FROM p a JOIN p b ON {gaps} <= {r!r} * {r!r} GROUP BY {group})"
    dims = names[:3]
    cells = ", ".join(f"CAST(floor({c} / {r!r}) AS BIGINT) AS k{i}" for i, c in enumerate(dims))
    offsets = ", ".join("(" + ", ".join(map(str, o)) + ")" for o in product((-1, 0, 1), repeat=len(dims)))
    shifted = ", ".join(f"k{i} + o{i} AS g{i}" for i in range(len(dims)))
    meet = " AND ".join(f"a.g{i} = b.k{i}" for i in range(len(dims)))
    return (
        f"WITH p AS ({source}), k AS (SELECT *, {cells} FROM p), "
        f"a AS (SELECT k.*, {shifted} FROM k, (VALUES {offsets}) AS o({', '.join(f'o{i}' for i in range(len(dims)))})), "
        f"counted AS (SELECT {group}, sum(b.weight) - 1 AS n FROM a JOIN k b ON {meet} WHERE {gaps} <= {r!r} * {r!r} GROUP BY {group})"
    )


def sql_outliers(name: str) -> str:
    s = pt.SETS[name]
    shown = ", ".join([f"c{i}" for i in range(s.d)] + ["CAST(weight AS BIGINT) AS weight"]) if s.weighted else "id"
    return f"{sql_counts(name, RADII[name])} SELECT {shown} FROM counted WHERE n < {NEIGHBOURS}"


def _shown(outliers: DataFrame, name: str) -> DataFrame:
    s = pt.SETS[name]
    return outliers.select(*[f"c{i}" for i in range(s.d)], "weight") if s.weighted else outliers.select("id")


# Outliers of the flagship set, by every engine and strategy --------------------

EV = sql_outliers("ev")


def _ev(spark, sf_dir):
    return pt.load(spark, sf_dir, "ev")


def _engine(name, run):
    query(f"ev_outliers_{name}", EV)(lambda spark, sf_dir: run(_ev(spark, sf_dir), params("ev")).select("id"))


_engine("grid", lambda x, p: neighbours.distance_outliers(x, p, "grid"))
_engine("brute", lambda x, p: neighbours.distance_outliers(x, p, "brute"))
_engine("relational_cells", relational.cell_relational)
_engine("random_partition", random_partition_outliers)
for _name, _cfg in {
    "scan": PlanConfig("equi_width", "scan"),
    "cell": PlanConfig("equi_width", "cell"),
    "cell_part_fallback": PlanConfig("equi_width", "cell", fallback="part"),
    "scan_full": PlanConfig("equi_width", "scan_full"),
    "multi_tactic": PlanConfig(),
    "multi_tactic_sampled": PlanConfig(rate=0.1),
    "multi_tactic_corollary": PlanConfig(chooser="corollary", fallback="part"),
    "two_pass": PlanConfig("two_pass", "cell"),
    "two_pass_scan": PlanConfig("two_pass", "scan"),
    "equi_width": PlanConfig("equi_width"),
    "equi_count": PlanConfig("equi_count"),
    "equi_count_strips": PlanConfig("equi_count_strips"),
    "equi_cost": PlanConfig("equi_cost"),
    "equi_cost_scan": PlanConfig("equi_cost", "scan"),
    "equi_cost_cell": PlanConfig("equi_cost", "cell"),
    "multi_tactic_support_cost": PlanConfig(support_cost=True),
    "density_gap": PlanConfig("density_cluster", density_scale="absolute", chooser="corollary", support_cost=True, fallback="part"),
    "density_cluster": PlanConfig("density_cluster"),
    "density_cluster_absolute": PlanConfig("density_cluster", density_scale="absolute"),
    "density_cluster_log": PlanConfig("density_cluster", density_scale="log", order="z"),
}.items():
    _engine(_name, lambda x, p, cfg=_cfg: detect(x, p, cfg))
_engine("rounded_support", lambda x, p: detect(x, p, PlanConfig(), "rounded"))

for _name in pt.SETS:
    if _name != "ev":
        query(f"{_name}_outliers", sql_outliers(_name))(
            lambda spark, sf_dir, n=_name: _shown(detect(pt.load(spark, sf_dir, n), params(n)), n)
        )


# Counts, rankings ---------------------------------------------------------------


@query("ev_neighbour_counts", f"{sql_counts('ev', 10.0)} SELECT id, CAST(n AS BIGINT) AS n_neighbours FROM counted")
def _(spark, sf_dir):
    return neighbours.neighbour_counts(_ev(spark, sf_dir), params("ev"))


@query("ev_top_isolated", f"{sql_counts('ev', 10.0)} SELECT id, CAST(n AS BIGINT) AS n_neighbours FROM counted ORDER BY n, id LIMIT 50")
def _(spark, sf_dir):
    return neighbours.top_isolated(_ev(spark, sf_dir), params("ev"), 50)


@query("range_count_1d", f"{sql_counts('cu1', 30.0)} SELECT id, CAST(n AS BIGINT) AS n_neighbours FROM counted")
def _(spark, sf_dir):
    return neighbours.range_count_1d(pt.load(spark, sf_dir, "cu1"), params("cu1"))


@query("core_points", f"{sql_counts('ev', 10.0)} SELECT id, n + 1 >= 8 AS is_core FROM counted")
def _(spark, sf_dir):
    return neighbours.core_points(_ev(spark, sf_dir), 10.0, 8)


# Cells ------------------------------------------------------------------------

_SIDE = cell_side(10.0, 2) * SHRINK
_LAYERS = wide_layers(10.0, 2)
_CELLS = (
    f"WITH p AS ({pt.SETS['ev'].sql()}), c AS (SELECT CAST(floor(c0 / {_SIDE!r}) AS BIGINT) AS k0, CAST(floor(c1 / {_SIDE!r}) AS BIGINT) AS k1, "
    "count(*) AS n FROM p GROUP BY 1, 2)"
)


@query("cell_counts", f"{_CELLS} SELECT k0, k1, n FROM c")
def _(spark, sf_dir):
    return relational.cell_counts(_ev(spark, sf_dir), params("ev"))


@query(
    "cell_verdicts",
    f"{_CELLS}, v AS (SELECT a.k0, a.k1, a.n, sum(CASE WHEN greatest(abs(a.k0 - b.k0), abs(a.k1 - b.k1)) <= 1 THEN b.n ELSE 0 END) AS n_block, sum(b.n) AS n_wide "
    f"FROM c a JOIN c b ON b.k0 BETWEEN a.k0 - {_LAYERS} AND a.k0 + {_LAYERS} AND b.k1 BETWEEN a.k1 - {_LAYERS} AND a.k1 + {_LAYERS} GROUP BY a.k0, a.k1, a.n) "
    "SELECT k0, k1, n, CAST(n_block AS BIGINT) AS n_block, CAST(n_wide AS BIGINT) AS n_wide, "
    f"CASE WHEN n_block - 1 >= {NEIGHBOURS} THEN 'in' WHEN n_wide - 1 < {NEIGHBOURS} THEN 'out' ELSE 'open' END AS verdict FROM v",
)
def _(spark, sf_dir):
    return relational.cell_verdicts(_ev(spark, sf_dir), params("ev"))


# Routing over a 4 x 4 grid -------------------------------------------------------


def _plan16(points):
    box = stats.bounds(points)
    grid = stats.bucket_grid(box, (4, 4))
    return partition.equal_width(grid, None, (4, 4))


_PAD = 10.0 * (1 + 1e-9)
_GRID16 = (
    f"WITH p AS ({pt.SETS['ev'].sql()}), b AS (SELECT min(c0) AS l0, min(c1) AS l1, (max(c0) - min(c0)) / 4 AS w0, (max(c1) - min(c1)) / 4 AS w1 FROM p), "
    "r AS (SELECT p.*, CAST(least(greatest(floor((c0 - l0) / w0), 0), 3) AS BIGINT) AS b0, CAST(least(greatest(floor((c1 - l1) / w1), 0), 3) AS BIGINT) AS b1 FROM p, b), "
    "core AS (SELECT CAST(b0 * 4 + b1 AS INTEGER) AS part_id, id, c0, c1 FROM r), "
    "parts AS (SELECT CAST(i * 4 + j AS INTEGER) AS part_id, CASE WHEN i = 0 THEN '-infinity'::DOUBLE ELSE l0 + i * w0 END AS lo0, CASE WHEN i = 3 THEN 'infinity'::DOUBLE ELSE l0 + (i + 1) * w0 END AS hi0, "
    "CASE WHEN j = 0 THEN '-infinity'::DOUBLE ELSE l1 + j * w1 END AS lo1, CASE WHEN j = 3 THEN 'infinity'::DOUBLE ELSE l1 + (j + 1) * w1 END AS hi1 "
    "FROM b, (SELECT unnest([0, 1, 2, 3]) AS i), (SELECT unnest([0, 1, 2, 3]) AS j)), "
    f"box AS (SELECT parts.part_id, core.id, greatest(lo0 - c0, c0 - hi0, 0) AS g0, greatest(lo1 - c1, c1 - hi1, 0) AS g1 FROM core JOIN parts ON core.part_id <> parts.part_id "
    f"AND c0 >= lo0 - {_PAD!r} AND c0 <= hi0 + {_PAD!r} AND c1 >= lo1 - {_PAD!r} AND c1 <= hi1 + {_PAD!r})"
)


@query("route_core", f"{_GRID16} SELECT part_id, id FROM core")
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    return route_core(ev, _plan16(ev)).select("part_id", "id")


@query("route_support_box", f"{_GRID16} SELECT part_id, id FROM box")
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    return route_support(ev, _plan16(ev), 10.0).select("part_id", "id")


@query("route_support_rounded", f"{_GRID16} SELECT part_id, id FROM box WHERE g0 * g0 + g1 * g1 <= {_PAD * _PAD!r}")
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    return route_support(ev, _plan16(ev), 10.0, "rounded").select("part_id", "id")


@query(
    "exact_support",
    f"{_GRID16} SELECT DISTINCT b.part_id, a.id FROM core a JOIN core b ON a.part_id <> b.part_id AND (a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1) <= 100.0",
)
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    return neighbours.exact_support(route_core(ev, _plan16(ev)), ev, params("ev"))


@query(
    "replication_factor",
    f"{_GRID16}, n AS (SELECT (SELECT count(*) FROM core) AS n_core, (SELECT count(*) FROM box) AS n_support) SELECT n_core, n_support, (n_core + n_support) / n_core AS factor FROM n",
)
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    return measures.replication(route(ev, _plan16(ev), 10.0))


@query(
    "points_per_part",
    f"{_GRID16} SELECT part_id, (SELECT count(*) FROM core WHERE core.part_id = parts.part_id) AS n_core, (SELECT count(*) FROM box WHERE box.part_id = parts.part_id) AS n_support FROM parts "
    "WHERE part_id IN (SELECT part_id FROM core UNION SELECT part_id FROM box)",
)
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    return measures.points_per_part(route(ev, _plan16(ev), 10.0))


@query(
    "two_pass_candidates",
    f"{_GRID16}, n AS (SELECT a.part_id, a.id, a.c0, a.c1, count(*) - 1 AS local_n FROM core a JOIN core b ON a.part_id = b.part_id "
    "AND (a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1) <= 100.0 GROUP BY 1, 2, 3, 4) "
    f"SELECT n.id, n.part_id, local_n FROM n JOIN parts USING (part_id) WHERE local_n < {NEIGHBOURS} AND least(c0 - lo0, hi0 - c0, c1 - lo1, hi1 - c1) <= {_PAD!r}",
)
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    return candidates(ev, _plan16(ev), params("ev")).select("id", "part_id", "local_n")


# Buckets, costs ------------------------------------------------------------------

_BUCKETS = (
    f"WITH p AS ({pt.SETS['ev'].sql()}), b AS (SELECT min(c0) AS l0, min(c1) AS l1, (max(c0) - min(c0)) / 16 AS w0, (max(c1) - min(c1)) / 16 AS w1 FROM p), "
    "s AS (SELECT CAST(least(greatest(floor((c0 - l0) / w0), 0), 15) AS BIGINT) * 16 + CAST(least(greatest(floor((c1 - l1) / w1), 0), 15) AS BIGINT) AS bucket_id, "
    "count(*) AS n, any_value(w0 * w1) AS volume FROM p, b GROUP BY 1)"
)
_DENSE, _SPARSE = cm.density_bounds(params("ev"))
_BALL = ball_volume(10.0, 2)
_DECIDED = f"(n / volume >= {_DENSE!r} OR n / volume < {_SPARSE!r})"


def _bucket_volumes(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    grid = stats.bucket_grid(stats.bounds(ev), (16, 16))
    return stats.bucket_stats(ev, grid).withColumn("volume", F.lit(grid.bucket_volume))


@query("bucket_stats", f"{_BUCKETS} SELECT bucket_id, n FROM s")
def _(spark, sf_dir):
    return _bucket_volumes(spark, sf_dir).select("bucket_id", "n")


@query(
    "bucket_regimes",
    f"{_BUCKETS} SELECT bucket_id, n, CASE WHEN n / volume >= {_DENSE!r} THEN 'dense' WHEN n / volume < {_SPARSE!r} THEN 'sparse' ELSE 'middle' END AS regime FROM s",
)
def _(spark, sf_dir):
    rho = F.col("n") / F.col("volume")
    name = F.when(rho >= _DENSE, "dense").when(rho < _SPARSE, "sparse").otherwise("middle")
    return _bucket_volumes(spark, sf_dir).select("bucket_id", "n", name.alias("regime"))


@query("scan_cost", f"{_BUCKETS} SELECT bucket_id, CAST(floor(n * 4.0::DOUBLE * volume / {_BALL!r}) AS BIGINT) AS cost FROM s")
def _(spark, sf_dir):
    return _bucket_volumes(spark, sf_dir).select("bucket_id", F.floor(cm.scan_cost_expr(F.col("n"), F.col("volume"), params("ev"))).alias("cost"))


@query("cell_cost", f"{_BUCKETS} SELECT bucket_id, CAST(floor(CASE WHEN {_DECIDED} THEN n ELSE n + n * 4.0::DOUBLE * volume / {_BALL!r} END) AS BIGINT) AS cost FROM s")
def _(spark, sf_dir):
    return _bucket_volumes(spark, sf_dir).select("bucket_id", F.floor(cm.cell_cost_expr(F.col("n"), F.col("volume"), params("ev"))).alias("cost"))


@query("chooser", f"{_BUCKETS} SELECT bucket_id, CASE WHEN {_DECIDED} THEN 'cell' ELSE 'scan' END AS algo FROM s")
def _(spark, sf_dir):
    return _bucket_volumes(spark, sf_dir).select("bucket_id", cm.choose_expr(F.col("n"), F.col("volume"), params("ev")).alias("algo"))


@query(
    "plan_space",
    f"{_BUCKETS}, v AS (SELECT bucket_id // 16 AS strip, count(*) AS n_values FROM s GROUP BY strip) SELECT strip, n_values, m, "
    "CAST(CASE m WHEN 2 THEN 2 ** (n_values - 1) - 1 ELSE (3 ** n_values - 3 * 2 ** n_values + 3) / 6 END AS BIGINT) AS plans "
    "FROM v, (VALUES (2), (3)) AS t(m)",
)
def _(spark, sf_dir):
    """Ways to put the occupied buckets of every strip of the 16 x 16 grid into m parts."""
    strip = F.floor(F.col("bucket_id") / 16).alias("strip")
    held = _bucket_volumes(spark, sf_dir).groupBy(strip).agg(F.count(F.lit(1)).alias("n_values")).collect()  # 16 rows at most
    rows = [(r["strip"], r["n_values"], m, plan_space_size(r["n_values"], m)) for r in held for m in (2, 3)]
    return spark.createDataFrame(rows, "strip long, n_values long, m int, plans long")


# Data tools, samples ---------------------------------------------------------------


@query(
    "segments_density",
    f"WITH p AS ({pt.SETS['ev'].sql()}), s AS (SELECT *, ntile(4) OVER (ORDER BY c1, id) AS segment FROM p) "
    "SELECT segment, count(*) AS n, min(c1) AS lo, max(c1) AS hi FROM s GROUP BY segment",
)
def _(spark, sf_dir):
    cut = pt.equal_size_segments(_ev(spark, sf_dir), 4)
    return cut.groupBy(F.col("segment").cast("long").alias("segment")).agg(F.count(F.lit(1)).alias("n"), F.min("c1").alias("lo"), F.max("c1").alias("hi"))


@query(
    "nested_sizes",
    f"WITH p AS ({pt.SETS['ev'].sql()}) SELECT days, (SELECT count(*) FROM p WHERE c0 < days * 24) AS n FROM (SELECT unnest([1, 7, 15, 30]) AS days)",
)
def _(spark, sf_dir):
    row = _ev(spark, sf_dir).agg(*[F.count(F.when(F.col("c0") < d * 24, 1)).alias(str(d)) for d in (1, 7, 15, 30)])
    pairs = F.explode(F.array(*[F.struct(F.lit(d).alias("days"), F.col(str(d)).alias("n")) for d in (1, 7, 15, 30)]))
    return row.select(pairs.alias("x")).select("x.*")


@query("distort_count", "SELECT 4 * count(*) AS n, count(DISTINCT event_id) AS points FROM events")
def _(spark, sf_dir):
    big = pt.distort(_ev(spark, sf_dir), 3, 1.0)
    return big.agg(F.count(F.lit(1)).alias("n"), F.count_distinct(F.floor(F.col("id") / 4)).alias("points"))


@query("hash_sample")
def _(spark, sf_dir):
    return stats.sample_points(_ev(spark, sf_dir), 0.1)


# Plans against their points ---------------------------------------------------------

_PLANS = {
    s: PlanConfig(s, m=16, slots=8) for s in ("equi_width", "equi_count", "equi_count_strips", "equi_cost", "density_cluster", "multi_tactic")
} | {"density_gap": PlanConfig("density_cluster", m=16, slots=8, density_scale="absolute", chooser="corollary", support_cost=True, fallback="part")}


@query(
    "plan_cover",
    f"SELECT strategy, count(*) AS points, count(DISTINCT event_id) AS ids, count(*) AS inside, count(*) AS planned, true AS slots_within_bound "
    f"FROM events, (VALUES {', '.join(f"('{s}')" for s in _PLANS)}) AS t(strategy) GROUP BY strategy",
)
def _(spark, sf_dir):
    """Every point in one part, inside the box of that part; counts of the parts add up; no slot above mean + dearest part."""
    ev, p = _ev(spark, sf_dir), params("ev")
    out = []
    for name, cfg in _PLANS.items():
        plan = make_plan(ev, p, cfg)
        loads = [sum(x.cost for x in plan.parts if x.slot == s) for s in range(plan.slots)]
        fine = max(loads) <= (sum(loads) / len(loads) + max(x.cost for x in plan.parts)) * (1 + 1e-9)
        boxes = plan.to_df(spark).select("part_id", "lo", "hi")
        placed = route_core(ev, plan).join(F.broadcast(boxes), "part_id")
        inside = [(F.col(c) >= F.col("lo")[i] - 1e-9) & (F.col(c) <= F.col("hi")[i] + 1e-9) for i, c in enumerate(plan.grid.dims)]
        out.append(
            placed.agg(
                F.count(F.lit(1)).alias("points"), F.count_distinct("id").alias("ids"), F.count(F.when(inside[0] & inside[1], 1)).alias("inside")
            ).select(F.lit(name).alias("strategy"), "*", F.lit(round(sum(x.n for x in plan.parts))).cast("long").alias("planned"), F.lit(fine).alias("slots_within_bound"))
        )
    return reduce(DataFrame.unionByName, out)


_DRAWS = f"least(4.0::DOUBLE / ({_BALL!r} / v), greatest(n - 1, 0))"


@query(
    "grid_plan_costs",
    f"{_GRID16}, s AS (SELECT part_id, (SELECT count(*) FROM core WHERE core.part_id = parts.part_id) AS n, (SELECT w0 * w1 FROM b) AS v FROM parts), "
    f"c AS (SELECT part_id, n, n * {_DRAWS} AS scan, CASE WHEN n / v >= {_DENSE!r} OR n / v < {_SPARSE!r} THEN n ELSE n + n * {_DRAWS} END AS cell FROM s) "
    "SELECT part_id, n, CAST(floor(scan) AS BIGINT) AS scan, CAST(floor(cell) AS BIGINT) AS cell, CASE WHEN cell <= scan THEN 'cell' ELSE 'scan' END AS algo, "
    "CAST(floor(least(scan, cell)) AS BIGINT) AS cost, CAST(floor(max(least(scan, cell)) OVER ()) AS BIGINT) AS plan_cost FROM c",
)
def _(spark, sf_dir):
    ev, p = _ev(spark, sf_dir), params("ev")
    grid = stats.bucket_grid(stats.bounds(ev), (4, 4))
    plan = assign_algorithms(partition.equal_width(grid, stats.collect_counts(stats.bucket_stats(ev, grid), grid), (4, 4)), p)
    worst = math.floor(plan_cost(plan))
    rows = [(x.part_id, int(x.n), *(math.floor(part_cost(plan, x, a, p)) for a in ("scan", "cell")), x.algo, math.floor(x.cost), worst) for x in plan.parts]
    return spark.createDataFrame(rows, "part_id int, n long, scan long, cell long, algo string, cost long, plan_cost long")


@query("region_summaries", f"{_GRID16} SELECT part_id, count(*) AS n, min(c0) AS lo0, min(c1) AS lo1, max(c0) AS hi0, max(c1) AS hi1 FROM core GROUP BY part_id")
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir)
    found = stats.region_summaries(route_core(ev, _plan16(ev)))
    return found.select("part_id", "n", *[F.col(c)[i].alias(f"{c}{i}") for c in ("lo", "hi") for i in (0, 1)])


# Plans (rows only) -----------------------------------------------------------------


@query("density_cluster_plan")
def _(spark, sf_dir):
    return make_plan(_ev(spark, sf_dir), params("ev"), PlanConfig("density_cluster")).to_df(spark)


@query("allocation_plan")
def _(spark, sf_dir):
    return make_plan(_ev(spark, sf_dir), params("ev")).to_df(spark).select("part_id", "algo", "cost", "slot")


@query("balance_report")
def _(spark, sf_dir):
    ev, p = _ev(spark, sf_dir), params("ev")
    plan = make_plan(ev, p)
    found = detect_partitioned(route(ev, plan, p.r), plan, p)
    return measures.balance(measures.part_stats(found), plan).select("quantity", "max_over_mean")


@query("cost_model_error")
def _(spark, sf_dir):
    ev, p = _ev(spark, sf_dir), params("ev")
    plan = make_plan(ev, p, PlanConfig("equi_count", "scan"))
    return measures.model_error(measures.part_stats(detect_partitioned(route(ev, plan, p.r), plan, p)), plan)


@query("workload_density_sweep")
def _(spark, sf_dir):
    from .workloads import run_workload

    return run_workload(spark, sf_dir, "w2").filter("measure in ('comparisons', 'indexed', 'outliers')")


@query("workload_segments_multi")
def _(spark, sf_dir):
    from .workloads import run_workload

    return run_workload(spark, sf_dir, "w5").filter("measure in ('work', 'outliers', 'replication')")


# Experiments: outliers by data set, strategy and detector -----------------------------


def _sql_workload(sets: dict[str, tuple[str, float, str | None]], runs: list[tuple[str, str]]) -> str:
    each = [
        f"SELECT '{label}' AS dataset, CAST(coalesce(sum(weight), 0) AS BIGINT) AS outliers FROM ({sql_counts(name, r, source)} SELECT weight FROM counted WHERE n < {NEIGHBOURS})"
        for label, (name, r, source) in sets.items()
    ]
    pairs = ", ".join(f"('{s}', '{d}')" for s, d in runs)
    return f"SELECT dataset, strategy, detector, outliers FROM ({' UNION ALL '.join(each)}), (VALUES {pairs}) AS runs(strategy, detector)"


def _workload(name: str, sql: str) -> None:
    @query(f"workload_{name}_outliers", sql)
    def _(spark, sf_dir):
        from .workloads import run_workload

        rows = run_workload(spark, sf_dir, name, measured=False)
        return rows.select("dataset", "strategy", "detector", F.col("value").cast("long").alias("outliers"))


_EV_SQL, _OR_SQL = pt.SETS["ev"].sql(), pt.SETS["or"].sql()
_SEGMENTS = {
    f"ev_segment{i}": ("ev", 10.0, f"SELECT * EXCLUDE (segment) FROM (SELECT *, ntile(4) OVER (ORDER BY c1, id) AS segment FROM ({_EV_SQL})) WHERE segment = {i}")
    for i in range(1, 5)
}
_NESTED = {f"ev_{d}d": ("ev", 3.0, f"SELECT * FROM ({_EV_SQL}) WHERE c0 < {d * 24}") for d in (1, 7, 15, 30)}
_PAIR = {
    f"or_A{a:g}": ("or", 5.0, f"SELECT id, (c0 - 0.0::DOUBLE) / 2404.0::DOUBLE * {a**0.5!r}::DOUBLE AS c0, (c1 - 1.0::DOUBLE) / 499.0::DOUBLE * {a**0.5!r}::DOUBLE AS c1, weight FROM ({_OR_SQL}) WHERE id < 10000")
    for a in (5e4, 2e5)
}
_FOUR = ("two_pass", "equi_width", "equi_count", "equi_cost")
_MULTI = [("equi_cost", "scan"), ("equi_cost", "cell"), ("multi_tactic", "multi"), ("multi_tactic", "multi_ring"), ("density_gap", "multi")]

_workload("w1", _sql_workload(_PAIR, [("equi_width", "scan")]))
_workload("w3a", _sql_workload(_SEGMENTS, [(s, "scan") for s in _FOUR]))
_workload("w3b", _sql_workload(_SEGMENTS, [(s, "cell") for s in _FOUR]))
_workload("w5", _sql_workload(_SEGMENTS, _MULTI))
_workload("w6", _sql_workload(_NESTED, _MULTI))
_workload("w8", _sql_workload({"do": ("do", 2.0, None), "li": ("li", 0.5, None)}, _MULTI))
_workload("w9", _sql_workload({"ev": ("ev", 10.0, None)}, _MULTI))
_workload(
    "w10",
    f"{_sql_workload({'cu1': ('cu1', 30.0, None), 'li3': ('li3', 1.5, None)}, _MULTI)} UNION ALL {_sql_workload({'em': ('em', 1.2, None)}, [('equi_cost', 'scan')])}",
)


# Reports ---------------------------------------------------------------------------

_OUT = f"{EV.replace('SELECT id FROM counted', ', o AS (SELECT id FROM counted', 1)})"


@query(
    "outlier_rollup",
    f"{_OUT} SELECT event_type, CAST(floor((epoch_us(ts) / 3600000000.0 - 473352.0) / 168) AS BIGINT) AS week, count(*) AS n FROM events JOIN o ON event_id = id GROUP BY ROLLUP (event_type, week)",
)
def _(spark, sf_dir):
    return _reported(spark, sf_dir).rollup("event_type", "week").agg(F.count(F.lit(1)).alias("n"))


@query(
    "outlier_cube",
    f"{_OUT} SELECT event_type, CAST(floor((epoch_us(ts) / 3600000000.0 - 473352.0) / 168) AS BIGINT) AS week, count(*) AS n FROM events JOIN o ON event_id = id GROUP BY CUBE (event_type, week)",
)
def _(spark, sf_dir):
    return _reported(spark, sf_dir).cube("event_type", "week").agg(F.count(F.lit(1)).alias("n"))


def _sql_ev(r: float) -> str:
    return f"SELECT id FROM ({sql_counts('ev', r)} SELECT id FROM counted WHERE n < {NEIGHBOURS})"


def _ev_at(spark, sf_dir, r):
    return detect(_ev(spark, sf_dir), replace(params("ev"), r=r)).select("id")


@query("outliers_gone_at_wider_radius", f"{_sql_ev(10.0)} EXCEPT ALL {_sql_ev(15.0)}")
def _(spark, sf_dir):
    return _ev_at(spark, sf_dir, 10.0).exceptAll(_ev_at(spark, sf_dir, 15.0))


@query("outliers_at_both_radii", f"{_sql_ev(10.0)} INTERSECT {_sql_ev(15.0)}")
def _(spark, sf_dir):
    return _ev_at(spark, sf_dir, 10.0).intersect(_ev_at(spark, sf_dir, 15.0))


@query(
    "outlier_ranks",
    f"{sql_counts('ev', 10.0)} SELECT id, event_type, dense_rank() OVER w AS place, percent_rank() OVER w AS share FROM counted JOIN events ON event_id = id WHERE n < {NEIGHBOURS} "
    "WINDOW w AS (PARTITION BY event_type ORDER BY n)",
)
def _(spark, sf_dir):
    few = neighbours.few_neighbours(_ev(spark, sf_dir), params("ev"), NEIGHBOURS)
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").alias("id"), "event_type")
    by = Window.partitionBy("event_type").orderBy("n_neighbours")
    return few.join(events, "id").select("id", "event_type", F.dense_rank().over(by).cast("long").alias("place"), F.percent_rank().over(by).alias("share"))


@query(
    "outliers_by_property",
    f"{_OUT} SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) // 10 AS decade, count(*) AS n FROM events JOIN o ON event_id = id GROUP BY decade",
)
def _(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").alias("id"), F.from_json("props", "k long")["k"].alias("k"))
    found = events.join(detect(_ev(spark, sf_dir), params("ev")).select("id"), "id")
    return found.groupBy(F.floor(F.col("k") / 10).alias("decade")).agg(F.count(F.lit(1)).alias("n"))


def _reported(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").alias("id"), "event_type")
    return events.join(detect(_ev(spark, sf_dir), params("ev")), "id").withColumn("week", F.floor(F.col("c0") / 168))


@query(
    "outlier_quality",
    f"{sql_counts('do', 2.0)}, d AS (SELECT doc_id, n_chars / 100 AS c0, (length(text) - length(replace(text, ' ', ''))) / 100 AS c1 FROM documents), "
    f"f AS (SELECT d.doc_id, coalesce(n < {NEIGHBOURS}, false) AS is_outlier FROM d LEFT JOIN counted c ON d.c0 = c.c0 AND d.c1 = c.c1) "
    "SELECT quality, is_outlier, count(*) AS n FROM f JOIN labels USING (doc_id) GROUP BY quality, is_outlier",
)
def _(spark, sf_dir):
    s = pt.SETS["do"]
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", *[f.cast("double").alias(f"c{i}") for i, f in enumerate(s.features())])
    found = detect(s.load(spark, sf_dir), params("do")).select("c0", "c1", F.lit(True).alias("hit"))
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    marked = docs.join(found, ["c0", "c1"], "left").join(labels, "doc_id")
    return marked.groupBy("quality", F.coalesce("hit", F.lit(False)).alias("is_outlier")).agg(F.count(F.lit(1)).alias("n"))


# Streams -----------------------------------------------------------------------------

_WINDOWS = (
    f"WITH p AS (SELECT *, CAST(floor(c0 / 24) AS BIGINT) AS w FROM ({pt.SETS['ev'].sql()})), n AS (SELECT a.w, a.id, count(*) - 1 AS n FROM p a JOIN p b ON a.w = b.w "
    "AND (a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1) <= 100.0 GROUP BY 1, 2) "
    f"SELECT w, id FROM n WHERE n < {NEIGHBOURS}"
)


@query("windowed_outliers", _WINDOWS)
def _(spark, sf_dir):
    ev = _ev(spark, sf_dir).withColumn("w", F.floor(F.col("c0") / 24))
    return windowed_outliers(ev, params("ev"))


@query("stream_outliers", _WINDOWS)
def _(spark, sf_dir):
    from .sources.shared import fresh_path
    from .streaming.windows import event_stream, stream_outliers

    return stream_outliers(event_stream(spark, sf_dir), params("ev"), fresh_path(spark, "stream"))
