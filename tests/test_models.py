"""Geometry, cost models, planners, allocation: worked values and invariants, without Spark."""

import itertools
import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from distout.functions import cost as cm
from distout.functions import geometry as geo
from distout.operators.stats import Bounds, BucketGrid, bucket_grid
from distout.params import OutlierParams
from distout.plans import partition
from distout.plans.algorithms import PlanConfig, assign_algorithms, exhaustive_plan, plan_cost, plan_search_cost, plan_space_size
from distout.plans.allocate import allocate, makespan
from distout.plans.cluster import DensityScale, RegionSummary, RegionTree, can_merge, coarsen, density_cluster, forms_rectangle
from distout.plans.model import Part, PartitionPlan

P = OutlierParams(5.0, 4)


def test_thresholds_and_costs():
    dense, sparse = cm.density_bounds(P)
    assert dense == pytest.approx(8 * 4 / (9 * 25)) == pytest.approx(0.142222, abs=1e-5)
    assert sparse == pytest.approx(8 * 4 / (49 * 25)) == pytest.approx(0.0261224, abs=1e-6)
    assert cm.scan_cost(10_000, 100_000, P) == pytest.approx(5.09296e7, rel=1e-5)
    assert cm.scan_cost(10_000, 400_000, P) == pytest.approx(4 * cm.scan_cost(10_000, 100_000, P))
    assert [cm.choose(10_000, a, P) for a in (70_312, 70_313, 382_812, 382_813)] == ["cell", "scan", "scan", "cell"]
    assert cm.cell_cost(10_000, 50_000, P) == 10_000
    assert cm.cell_cost(10_000, 100_000, P) == 10_000 + cm.scan_cost(10_000, 100_000, P)
    wide = cm.density_bounds(OutlierParams(10.0, 4))
    assert wide == pytest.approx((0.0355556, 0.00653061), rel=1e-5)
    assert cm.hit_probability(100.0, P) == pytest.approx(math.pi * 25 / 100)
    assert cm.expected_draws(100.0, P) == pytest.approx(4 / (math.pi * 25 / 100))


def test_geometry_by_metric():
    assert geo.ball_volume(2, 2) == pytest.approx(4 * math.pi)
    assert geo.ball_volume(2, 2, "l1") == 8 and geo.ball_volume(2, 2, "linf") == 16
    assert geo.ball_volume(1, 3) == pytest.approx(4 / 3 * math.pi)
    assert geo.wide_layers(1.0, 2) == 3
    for metric, d in itertools.product(("l2", "l1", "linf"), (1, 2, 3)):
        side = geo.cell_side(1.0, d, metric) * geo.SHRINK
        far = np.full((1, d), 2 * side)
        assert geo.within_arrays(np.zeros((1, d)), far, OutlierParams(1.0, 1, metric)).all()
        assert geo.wide_layers(1.0, d, metric) * side > 1.0


def test_calibration_recovers_constants():
    runs = [(c, i, 2e-9 * c + 5e-7 * i) for c, i in ((1e6, 1e4), (5e6, 2e4), (1e5, 9e4))]
    assert cm.calibrate(runs) == pytest.approx((2e-9, 5e-7), rel=1e-6)


def test_parameters_are_checked():
    for bad in (dict(r=0, k=1), dict(r=1, k=-1), dict(r=1, k=1, metric="cosine")):
        with pytest.raises(ValueError):
            OutlierParams(**bad)
    assert OutlierParams(1, 4, count_self=True).others == 3


def test_plan_space():
    assert [plan_space_size(4, 2), plan_space_size(5, 2), plan_space_size(6, 3)] == [7, 15, 90]
    assert plan_search_cost(4, 2, 10) == 140


def test_summary_addition_and_rectangles():
    a, b = RegionSummary(10, (0, 0), (2, 1)), RegionSummary(6, (0, 1), (2, 2))
    assert (a + b) == RegionSummary(16, (0, 0), (2, 2)) and (a + b).density == 4.0
    assert a.density == 5.0 and b.density == 3.0
    assert forms_rectangle(a, b) and not forms_rectangle(a, RegionSummary(1, (2, 1), (3, 2)))
    scale = DensityScale("absolute", 2.5)
    assert can_merge(a, b, scale, 17) and not can_merge(a, b, scale, 16)
    assert not can_merge(a, b, DensityScale("absolute", 2.0), 17)


def _grid(shape, side=10.0):
    return bucket_grid(Bounds((0.0,) * len(shape), tuple(side * s for s in shape), 0), shape)


def _check(plan, counts):
    owner = plan.owner()  # raises on overlap or a gap
    assert sum(x.n for x in plan.parts) == pytest.approx(counts.sum())
    for x in plan.parts:
        box = tuple(slice(a, b) for a, b in zip(x.blo, x.bhi))
        assert (owner[box] == x.part_id).all() and counts[box].sum() == pytest.approx(x.n)


@settings(max_examples=25, deadline=None)
@given(st.integers(2, 9), st.integers(2, 9), st.integers(1, 12), st.integers(0, 10_000))
def test_planners_tile_the_domain(a, b, m, seed):
    counts = np.random.default_rng(seed).poisson(np.random.default_rng(seed + 1).exponential(5, (a, b))).astype(float)
    grid = _grid((a, b))
    plans = [
        partition.equal_width(grid, counts, (min(a, 3), min(b, 2))),
        partition.equal_count(grid, counts, m),
        partition.equal_cost(grid, counts, m, P, "scan"),
        partition.equal_cost(grid, counts, m, P, "multi"),
        partition.strips(grid, counts, m),
    ] + [density_cluster(grid, counts, P, scale=s, t_max=60, order=o) for s in ("absolute", "log", "regime") for o in ("row", "z")]
    for plan in plans:
        _check(plan, counts)
    _check(coarsen(plans[-1], P, 60), counts)


def test_tree_keeps_all_regions_searchable():
    rng = np.random.default_rng(3)
    counts = rng.poisson(rng.exponential(4, (24, 24))).astype(float)
    tree = RegionTree(DensityScale("absolute", 0.01), 50)
    for b in np.ndindex(24, 24):
        tree.absorb(RegionSummary(float(counts[b]), b, tuple(x + 1 for x in b), 100.0))
        if b[1] == 23:
            found, _ = tree.search((0, 0), (24, 24))
            assert found == sorted(tree.regions)
    assert sum(x.n for x in tree.regions.values()) == counts.sum()


def test_uniform_counts_collapse_to_one_region():
    plan = density_cluster(_grid((8, 8)), np.full((8, 8), 3.0), P)
    assert len(plan) == 1


def test_equal_count_balances_counts():
    counts = np.random.default_rng(1).poisson(20, (32, 32)).astype(float)
    sizes = [x.n for x in partition.equal_count(_grid((32, 32)), counts, 16).parts]
    assert max(sizes) / min(sizes) < 1.6


def test_exhaustive_plan_bounds_heuristics():
    counts = np.array([[40.0, 1, 0], [9, 30, 2], [0, 3, 25]])
    grid = _grid((3, 3))
    best = plan_cost(exhaustive_plan(grid, counts, 3, P))
    for plan in (partition.equal_count(grid, counts, 3), partition.equal_cost(grid, counts, 3, P, "multi")):
        assert plan_cost(assign_algorithms(plan, P)) >= best - 1e-9
    with pytest.raises(ValueError):
        exhaustive_plan(_grid((5, 4)), np.ones((5, 4)), 2, P)


@settings(max_examples=30, deadline=None)
@given(st.lists(st.floats(0.1, 100), min_size=1, max_size=9), st.integers(1, 4))
def test_allocation_bounds(costs, k):
    exact = makespan(costs, allocate(costs, k, "exact"))
    assert makespan(costs, allocate(costs, k, "lpt")) <= (4 / 3 - 1 / (3 * k)) * exact + 1e-9
    for how in ("differencing", "hash", "round_robin", "lpt"):
        slots = allocate(costs, k, how)
        assert len(slots) == len(costs) and all(0 <= s < k for s in slots)
        assert makespan(costs, slots) >= exact - 1e-9


def test_choosers():
    grid = _grid((4, 4), 100.0)
    counts = np.full((4, 4), 400.0)
    plan = partition.equal_width(grid, counts, (2, 2))
    assert {x.algo for x in assign_algorithms(plan, P, "corollary").parts} == {cm.choose(1600, 40_000, P)}
    assert {x.algo for x in assign_algorithms(plan, P, "scan").parts} == {"scan"}
    fixed = assign_algorithms(plan, P, "min_cost")
    for x in fixed.parts:
        assert x.cost == min(cm.model(a, x.n, plan.volume(x), P, capped=True) for a in ("scan", "cell"))


def test_plan_json_and_coverage_errors():
    grid = _grid((4, 4))
    plan = partition.equal_width(grid, np.ones((4, 4)), (2, 2))
    assert PartitionPlan.from_json(plan.to_json()).parts == plan.parts
    with pytest.raises(ValueError):
        plan.with_parts(plan.parts[:3]).owner()
    with pytest.raises(ValueError):
        plan.with_parts([*plan.parts, Part(9, (0, 0), (1, 1))]).owner()
    assert PlanConfig().strategy == "multi_tactic"


def test_large_grids_start_from_tiles():
    rng = np.random.default_rng(4)
    counts = np.zeros((300, 300))
    counts[40:200, 60:220] = rng.poisson(40, (160, 160))
    counts[210:260, 10:50] = rng.poisson(4, (50, 40))
    grid = _grid((300, 300))
    plan = density_cluster(grid, counts, P, t_max=400_000)
    _check(plan, counts)
    assert len(plan) < 3000


def test_costs_with_support():
    p = OutlierParams(5.0, 4)
    for algo in ("scan", "cell"):
        for fallback in ("part", "ring"):
            for volume in (2e3, 4e4, 9e5):
                alone = cm.model(algo, 500.0, volume, p, 2, fallback, capped=True)
                assert cm.model_with_support(algo, 500.0, 0.0, volume, p, 2, fallback) == pytest.approx(alone)
                assert cm.model_with_support(algo, 500.0, 80.0, volume, p, 2, fallback) >= 0
    assert cm.model_with_support("scan", 0.0, 0.0, 10.0, p) == 0.0


def test_support_from_counts():
    from distout.plans.algorithms import with_support
    from distout.plans.partition import box_sum_between

    grid = BucketGrid(("c0", "c1"), (0.0, 0.0), (2.0, 2.0), (4, 3))
    counts = np.arange(12.0).reshape(4, 3)
    prefix = partition.prefix_sums(counts)
    assert box_sum_between(prefix, (1, 0), (3, 2)) == partition.box_sum(prefix, (1, 0), (3, 2))
    assert box_sum_between(prefix, (0.5, 0), (1, 1)) == 0.0
    assert box_sum_between(prefix, (3, 1.5), (4, 3)) == pytest.approx(10 / 2 + 11)
    plan = partition.equal_width(grid, counts, (2, 1))
    left, right = with_support(plan, counts, OutlierParams(1.0, 2)).parts
    assert left.support == pytest.approx(counts[2].sum() / 2) and right.support == pytest.approx(counts[1].sum() / 2)
