"""What findings of a review asked for: coincident and dense points, exact edges, sampled plans."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from distout.functions.geometry import within_arrays
from distout.operators import kernels, neighbours
from distout.params import OutlierParams
from tests.conftest import DATA, canonical


@pytest.fixture(scope="module")
def crowd(spark):
    """A place of 20,000 points and 400 strewn ones, some of them 20 times; ids, coordinates and exact neighbour counts at r=1."""
    rng = np.random.default_rng(3)
    strewn = np.round(rng.random((400, 2)) * 12, 1)
    xs = np.concatenate([np.full((20_000, 2), 3.0), strewn, np.repeat(strewn[:40], 19, axis=0)])
    places, where, size = np.unique(xs, axis=0, return_inverse=True, return_counts=True)
    n = (within_arrays(places[:, None], places[None], OutlierParams(1.0, 4)) @ size - 1)[where.reshape(-1)]
    df = spark.createDataFrame([(i, float(a), float(b), 1) for i, (a, b) in enumerate(xs)], "id long, c0 double, c1 double, weight long").cache()
    return df, xs, n


@pytest.mark.parametrize("metric", ["l2", "l1", "linf"])
@pytest.mark.parametrize("d", [1, 2, 3])
def test_ball_weights_are_exact(metric, d):
    rng = np.random.default_rng(d)
    p = OutlierParams(10.0, 4, metric)
    for xs in (rng.random((900, d)) * 50, np.round(rng.random((900, d)) * 30), 1e6 + rng.integers(0, 9, (900, d)) * 5.0):
        xs = rng.permutation(np.unique(xs, axis=0))
        ws, n_core = rng.integers(1, 9, len(xs)), len(xs) // 2
        want = within_arrays(xs[:n_core, None], xs[None], p) @ ws
        assert (kernels.ball_weights(xs, ws, n_core, p) == want).all()
        some = kernels.ball_weights_below(xs, ws, n_core, p, 40)
        assert (np.where(want < 40, some == want, (some >= 40) & (some <= want))).all()


def test_counts_of_a_crowd(crowd):
    df, _, n = crowd
    got = neighbours.neighbour_counts(df, OutlierParams(1.0, 4)).toPandas().sort_values("id")
    assert (got.n_neighbours.to_numpy() == n).all()


def test_places_in_many_dimensions(spark):
    rows = np.random.default_rng(0).integers(0, 3, (60, 5)).astype(float)
    p = OutlierParams(1.5, 4)
    want = within_arrays(rows[:, None], rows[None], p).sum(axis=1) - 1
    got = neighbours.neighbour_counts(canonical(spark, rows.tolist(), 5), p).toPandas().sort_values("id")
    assert (got.n_neighbours.to_numpy() == want).all()


def test_a_full_scan_compares_places(monkeypatch):
    met = []
    test = kernels.within_slices
    monkeypatch.setattr(kernels, "within_slices", lambda *a: met.append(test(*a)) or met[-1])
    places = np.random.default_rng(1).random((30, 2)) * 10
    xs = np.repeat(places, 50, axis=0)
    got = kernels.scan_kernel(xs, np.ones(len(xs), np.int64), 900, OutlierParams(2.0, 4), early_stop=False)
    assert (got.count == within_arrays(xs[:900, None], xs[None], OutlierParams(2.0, 4)).sum(axis=1) - 1).all()
    assert sum(x.size for x in met) == 18 * 30


@pytest.mark.parametrize("d, r, wide, weights", [(2, 5.0, 60, 1), (2, 5.0, 60, 3), (3, 5.0, 14, 2), (2, 1.0, 1e6, 1), (1, 3.0, 900, 1)])
def test_full_scans_of_many_places_are_exact(d, r, wide, weights):
    """Places at 3-4-5 and a hair off it: single precision alone can't tell which lie within r."""
    rng = np.random.default_rng(d)
    xs = np.round(rng.random((4000, d)) * wide) + 1e6
    xs[::7] = np.nextafter(xs[::7], np.inf)
    ws, p = rng.integers(1, weights + 1, len(xs)), OutlierParams(r, 4)
    want = np.concatenate([within_arrays(xs[a : a + 500, None], xs[None], p) @ ws for a in range(0, 3000, 500)]) - 1
    count, _ = kernels.full_scan(np.arange(3000), xs, ws, p)
    assert (count == want).all()
    assert (kernels.all_pairs(xs[:3000], xs, ws, p) - 1 == want).all()


def test_full_scans_of_large_parts_meet_what_is_near():
    rng = np.random.default_rng(2)
    xs, p = rng.random((12_000, 2)) * 100, OutlierParams(2.0, 4)
    ws = np.ones(len(xs), np.int64)
    count, comparisons = kernels.full_scan(np.arange(8000), xs, ws, p)
    assert (count + 1 == kernels.ball_weights(xs, ws, 8000, p)).all()
    assert comparisons < 8000 * 11_999 / 5


def test_full_scans_get_small_parts(spark):
    """Parts by the points to compare and no thinner than three radii; parts or tasks that are asked for stay as asked."""
    from distout.operators.single_pass import detect
    from distout.plans.algorithms import FULL_SIDE, PlanConfig, make_plan

    rng = np.random.default_rng(5)
    rows = np.concatenate([rng.random((90_000, 2)) * (60, 20), rng.random((300, 2)) * (60, 400)])
    df, p = canonical(spark, rows.tolist()).cache(), OutlierParams(2.0, 4)
    plan = make_plan(df, p, PlanConfig("equi_width", "scan_full"))
    assert len(plan) > 16 and plan.slots == len(plan) and min(plan.grid.width) >= FULL_SIDE * p.r
    assert len(make_plan(df, p, PlanConfig("equi_width", "scan_full", m=16))) == 16
    assert make_plan(df, p, PlanConfig("equi_width", "scan_full", slots=5)).slots == 5
    assert len(make_plan(df, p, PlanConfig("equi_width", "scan"))) == 16
    ids = {x.id for x in detect(df, p, PlanConfig("equi_width", "scan_full")).collect()}
    assert ids and ids == set(np.flatnonzero(kernels.ball_weights(rows, np.ones(len(rows), np.int64), len(rows), p) - 1 < p.k).tolist())


def test_random_groups_of_a_crowd(crowd):
    from distout.operators.windowed import random_partition_outliers

    df, _, n = crowd
    got = random_partition_outliers(df, OutlierParams(1.0, 9), 3)
    assert {r.id for r in got.collect()} == set(np.flatnonzero(n < 9).tolist())
    mine = np.zeros((3, 2))
    assert (kernels.nested_loops(mine, np.zeros((9000, 2)), np.ones(9000, int), OutlierParams(1.0, 4), 5) == kernels.DRAW).all()  # stopped


@pytest.mark.parametrize("engine", ["grid", "brute"])
@pytest.mark.parametrize("count_self", [False, True])
def test_outliers_beside_a_crowd(crowd, engine, count_self):
    df, _, n = crowd
    got = neighbours.distance_outliers(df, OutlierParams(1.0, 9, count_self=count_self), engine)
    assert {r.id for r in got.collect()} == set(np.flatnonzero(n + count_self < 9).tolist())
    assert "o_weight" not in got._jdf.queryExecution().toString()  # no join of pairs


def test_core_points_of_a_crowd(crowd):
    df, _, n = crowd
    got = neighbours.core_points(df, 1.0, 8).toPandas().sort_values("id")
    assert (got.is_core.to_numpy() == (n + 1 >= 8)).all()


def test_few_neighbours_of_a_crowd(crowd):
    df, _, n = crowd
    got = {tuple(r) for r in neighbours.few_neighbours(df, OutlierParams(1.0, 4), 6).collect()}
    assert got == {(i, n[i]) for i in np.flatnonzero(n < 6)}


@pytest.mark.parametrize("most", [1, 50, 30_000])
def test_most_isolated_beside_a_crowd(crowd, most):
    df, _, n = crowd
    got = [tuple(r) for r in neighbours.top_isolated(df, OutlierParams(1.0, 4), most).collect()]
    assert got == sorted(((i, x) for i, x in enumerate(n.tolist())), key=lambda r: (r[1], r[0]))[:most]
    assert "o_weight" not in neighbours.top_isolated(df, OutlierParams(1.0, 4), most)._jdf.queryExecution().toString()


def test_windows_of_a_crowd(crowd):
    from distout.operators.windowed import windowed_outliers

    df, xs, _ = crowd
    got = {tuple(r) for r in windowed_outliers(df.withColumn("w", F.col("id") % 2), OutlierParams(1.0, 4)).collect()}
    want = set()
    for w in (0, 1):
        mine = xs[w::2]
        places, where, size = np.unique(mine, axis=0, return_inverse=True, return_counts=True)
        n = (within_arrays(places[:, None], places[None], OutlierParams(1.0, 4)) @ size - 1)[where.reshape(-1)]
        want |= {(w, 2 * int(i) + w) for i in np.flatnonzero(n < 4)}
    assert got == want


def test_parts_of_a_sampled_plan_add_up(ev):
    from distout.plans.algorithms import PlanConfig, make_plan

    for cfg in (PlanConfig(rate=0.03, m=16, slots=8), PlanConfig("equi_cost", rate=1e-6, m=16, slots=8)):
        assert round(sum(x.n for x in make_plan(ev, OutlierParams(10.0, 4), cfg).parts)) == 10_000


def test_range_counts_where_gaps_equal_the_radius(spark):
    values = np.round(np.random.default_rng(5).integers(-30_000, 60_000, 3000) / 100, 2)
    values = np.concatenate([values, values[:500] + 30, values[:50], [-0.0, 0.0, 30.0, -30.0]])
    p = OutlierParams(30.0, 4)
    got = neighbours.range_count_1d(canonical(spark, values[:, None].tolist(), 1), p, tile=70.0).toPandas().sort_values("id")
    want = within_arrays(values[:, None, None], values[None, :, None], p).sum(axis=1) - 1
    assert (got.n_neighbours.to_numpy() == want).all()


def test_plan_space_is_of_the_table(spark):
    from distout.queries import QUERIES

    rows = QUERIES["plan_space"](spark, f"{DATA}/sf0.001").collect()
    held = QUERIES["bucket_stats"](spark, f"{DATA}/sf0.001").count()
    assert sum(r.n_values for r in rows if r.m == 2) == held
    assert all(r.plans == 2 ** (r.n_values - 1) - 1 for r in rows if r.m == 2)


@pytest.mark.parametrize("unit", [True, False])
def test_a_scan_draws_little_more_than_it_visits(monkeypatch, unit):
    met = []
    test = kernels.within_slices
    monkeypatch.setattr(kernels, "within_slices", lambda *a: met.append(test(*a)) or met[-1])
    rng = np.random.default_rng(2)
    xs = rng.random((3000, 1)) * 100
    ws = np.ones(3000, np.int64) if unit else rng.integers(1, 3, 3000)
    got = kernels.scan_kernel(xs, ws, 2000, OutlierParams(10.0, 4))
    assert not got.outlier.any() and got.counters.comparisons <= sum(x.size for x in met) < 3 * got.counters.comparisons


def test_wide_blocks_are_summed_where_inner_ones_leave_open(monkeypatch):
    asked = []
    block = kernels.CellIndex.block
    monkeypatch.setattr(kernels.CellIndex, "block", lambda index, layers, cells: asked.append((layers, len(cells))) or block(index, layers, cells))
    xs = np.concatenate([np.random.default_rng(4).random((2000, 3)) * 2, [[50.0, 50.0, 50.0]]])
    got = kernels.cell_kernel(xs, np.ones(len(xs), np.int64), len(xs), OutlierParams(1.5, 4))
    assert np.flatnonzero(got.outlier).tolist() == [2000] and got.counters.pruned_out == 1
    assert asked[0][0] == 1 and asked[1] == (4, 1)


@pytest.mark.parametrize("support", ["none", "box", "rounded"])
def test_routes_are_generated_code(ev, support):
    from distout.operators.route import around, route
    from distout.plans.algorithms import PlanConfig, make_plan

    plan = make_plan(ev, OutlierParams(10.0, 4), PlanConfig("equi_count", m=16, slots=8))
    routed = route(ev, plan, 10.0, support)
    assert not any(x in routed._jdf.queryExecution().executedPlan().toString() for x in ("Generate", "lambda"))
    got = {}
    for r in routed.collect():
        got.setdefault(r.id, []).append((r.part_id, r.slot, r.role))
    want = {}
    for r in ev.collect():
        at = (r.c0, r.c1)
        bucket = [min(max(math.floor((x - low) / w), 0), n - 1) for x, low, w, n in zip(at, plan.grid.lo, plan.grid.width, plan.grid.shape)]
        for x in plan.parts:
            if all(a <= b < c for a, b, c in zip(x.blo, bucket, x.bhi)):
                want.setdefault(r.id, []).append((x.part_id, x.slot, 0))
            elif support != "none":
                gaps = [max(lo - v, v - hi, 0.0) for v, lo, hi in zip(at, plan.lo(x), plan.hi(x))]
                if max(gaps) <= 10 * (1 + 1e-9) and (support == "box" or sum(g * g for g in gaps) <= (10 * (1 + 1e-9)) ** 2):
                    want.setdefault(r.id, []).append((x.part_id, x.slot, 1))
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}
    some = [0, 3]
    near = {(r.id, r.own) for r in around(ev, plan, 10.0, some, support).collect()}
    assert near == {(k, any(x[0] in some and not x[2] for x in v)) for k, v in want.items() if any(x[0] in some for x in v)}


def test_outliers_of_a_workload_are_counted_without_stages(spark, monkeypatch):
    import duckdb

    from distout import workloads
    from distout.queries import ORACLE_SQL, QUERIES

    def measured(*_):
        raise AssertionError("a stage was measured")

    read = []
    plan = workloads.make_plan
    monkeypatch.setattr(workloads, "make_plan", lambda points, p, cfg: read.append((id(points), cfg.strategy)) or plan(points, p, cfg))
    monkeypatch.setattr(workloads.measures, "drain", measured)
    got = sorted(tuple(r) for r in QUERIES["workload_w10_outliers"](spark, f"{DATA}/sf0.001").collect())
    db = duckdb.connect()
    for t in ("customer", "lineitem", "embeddings"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/sf0.001/{t}.parquet'")
    assert got == sorted(db.execute(ORACLE_SQL["workload_w10_outliers"]).fetchall())
    assert len(read) == 11 and len({x for x, _ in read}) == 3  # every run has its own plan; its set is read once


def test_measured_workloads_keep_their_rows(spark):
    from distout.workloads import run_workload

    rows = run_workload(spark, f"{DATA}/sf0.001", "w9").collect()
    assert {(r.strategy, r.detector) for r in rows if r.measure == "relative_work"} == {("equi_cost", "scan"), ("equi_cost", "cell")}
    want = {(r.strategy, r.detector, r.value) for r in rows if r.measure == "outliers"}
    assert len(want) == 5 and want == {(r.strategy, r.detector, r.value) for r in run_workload(spark, f"{DATA}/sf0.001", "w9", measured=False).collect()}
