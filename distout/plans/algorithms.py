"""Algorithm plans, plan costs, the plan space, and the multi-tactic planner."""

from __future__ import annotations

import math
import time
from collections.abc import Sequence
from dataclasses import dataclass, replace
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame

from ..functions import cost as cm
from ..operators import stats
from ..params import OutlierParams
from . import partition
from .allocate import allocate, makespan
from .cluster import coarsen, density_cluster
from .model import Part, PartitionPlan

CANDIDATES = ("scan", "cell")
#: Points a part may hold (memory of a task), unless the configuration says otherwise.
T_MAX = 20_000_000
#: Points of a part whose detector compares all of them, its least side in radii, and the most such parts (they are looked up).
FULL_POINTS, FULL_SIDE, FULL_PARTS = 4_000, 3.0, 16_384


def part_cost(plan: PartitionPlan, part: Part, algo: str, p: OutlierParams, fallback: str = "part", capped: bool = True) -> float:
    """Modelled cost of a part; where the plan knows its support (:func:`with_support`), of judging it among that too."""
    if part.support:
        lo, hi = plan.grown(part, p.r)
        grown = math.prod((b - a) * w for a, b, w in zip(lo, hi, plan.grid.width))
        return cm.model_with_support(algo, part.n, part.support, grown, p, plan.grid.d, fallback)
    return cm.model(algo, part.n, plan.volume(part), p, plan.grid.d, fallback, capped)


def assign_algorithms(
    plan: PartitionPlan, p: OutlierParams, chooser: str = "min_cost", candidates: Sequence[str] = CANDIDATES, fallback: str = "part", capped: bool = True
) -> PartitionPlan:
    """Detector and modelled cost of every part. ``chooser``: 'min_cost' (least modelled cost), 'corollary' (by
    density regime), or the name of one detector for all."""
    parts = []
    for x in plan.parts:
        costs = {a: part_cost(plan, x, a, p, fallback, capped) for a in candidates}
        if chooser == "min_cost":
            algo = min(costs, key=lambda a: (costs[a], a))
        elif chooser == "corollary":
            algo = cm.choose(x.n, plan.volume(x), p, plan.grid.d)
        else:
            algo = chooser
        parts.append(replace(x, algo=algo, cost=costs[algo] if algo in costs else part_cost(plan, x, algo, p, fallback, capped)))
    return plan.with_parts(parts)


def with_support(plan: PartitionPlan, counts: np.ndarray, p: OutlierParams) -> PartitionPlan:
    """Points that every part will be sent as support, from the bucket counts that the plan was made of."""
    prefix = partition.prefix_sums(counts)
    return plan.with_parts([replace(x, support=max(0.0, partition.box_sum_between(prefix, *plan.grown(x, p.r)) - x.n)) for x in plan.parts])


def shard_heavy(plan: PartitionPlan, t_max: float) -> PartitionPlan:
    """Shares for the parts that hold more than ``t_max`` points although their buckets can't be cut further."""
    return plan.with_parts([replace(x, shards=max(1, math.ceil(x.n / t_max))) for x in plan.parts])


def assign_slots(plan: PartitionPlan, slots: int, how: str = "lpt") -> PartitionPlan:
    placed = allocate([x.cost for x in plan.parts], slots, how)
    return plan.with_parts([replace(x, slot=s) for x, s in zip(plan.parts, placed)], slots=slots)


def plan_cost(plan: PartitionPlan) -> float:
    """Cost of the most expensive part."""
    return max((x.cost for x in plan.parts), default=0.0)


def plan_makespan(plan: PartitionPlan) -> float:
    """Cost of the most loaded slot."""
    return makespan([x.cost for x in plan.parts], [x.slot for x in plan.parts])


def plan_space_size(values: int, m: int) -> int:
    """Ways to put ``values`` distinct values into ``m`` non-empty sets (Stirling number of the second kind)."""
    row = [1] + [0] * m
    for _ in range(values):
        row = [0] + [k * row[k] + row[k - 1] for k in range(1, m + 1)]
    return row[m]


def plan_search_cost(values: int, m: int, estimate: float) -> float:
    """Work of trying every plan when estimating one part costs ``estimate``."""
    return plan_space_size(values, m) * m * estimate


def exhaustive_plan(grid: stats.BucketGrid, counts: np.ndarray, m: int, p: OutlierParams) -> PartitionPlan:
    """Best guillotine tiling into ``m`` boxes by the cost of the dearest one, each under its cheapest detector.
    Exponential: for grids of up to 16 buckets, to score heuristics."""
    if grid.size > 16:
        raise ValueError("at most 16 buckets")
    prefix = partition.prefix_sums(counts)

    def box_cost(lo, hi):
        n = partition.box_sum(prefix, lo, hi)
        v = math.prod((b - a) * w for a, b, w in zip(lo, hi, grid.width))
        return min(cm.model(a, n, v, p, grid.d, capped=True) for a in CANDIDATES)

    @lru_cache(maxsize=None)
    def best(lo, hi, parts):
        if parts == 1:
            return box_cost(lo, hi), ((lo, hi),)
        found = (math.inf, ())
        for i in range(grid.d):
            for cut in range(lo[i] + 1, hi[i]):
                left, right = (lo, (*hi[:i], cut, *hi[i + 1 :])), ((*lo[:i], cut, *lo[i + 1 :]), hi)
                for k in range(1, parts):
                    a, b = best(*left, k), best(*right, parts - k)
                    if max(a[0], b[0]) < found[0]:
                        found = (max(a[0], b[0]), a[1] + b[1])
        return found

    _, boxes = best((0,) * grid.d, grid.shape, m)
    parts = tuple(Part(k, lo, hi, partition.box_sum(prefix, lo, hi)) for k, (lo, hi) in enumerate(sorted(boxes)))
    return assign_algorithms(PartitionPlan(grid, parts, name="exhaustive"), p)


@dataclass(frozen=True)
class PlanConfig:
    strategy: str = "multi_tactic"
    detector: str = "multi"  # 'scan', 'cell' or 'multi'
    m: int | None = None  # parts asked for; default two a slot, no part above t_max, and small ones for 'scan_full' on equal widths
    slots: int | None = None  # reduce tasks; default the cluster's parallelism, more where tasks would exceed slot_points
    slot_points: float = 5_000_000
    buckets: int | tuple[int, ...] | None = None  # per dimension; default by dimension
    rate: float | None = None  # sample rate; default 1 under a million points, else 0.005
    seed: int = 1
    sample_how: str = "hash"
    t_diff: float | None = None
    t_max: float = T_MAX
    order: str = "row"
    density_scale: str = "regime"
    chooser: str = "min_cost"
    allocation: str = "lpt"
    fallback: str = "ring"
    target_m: int | None = None  # parts to come down to after clustering; default twice m or slots
    support_cost: bool = False  # cost parts with the support they will be sent
    dims: tuple[str, ...] | None = None  # dimensions to cut; default: the first two at most


def full_shape(box: stats.Bounds, r: float, m: int) -> tuple[int, ...]:
    """Equal-width parts of a detector that compares all points of a part: of ``FULL_POINTS`` points on average, where that asks for more than
    ``m`` parts and the box has room for them. Thinner parts would send every point to many parts as support; the kernel cuts them
    further where they stand."""
    want = min(FULL_PARTS, math.ceil(box.n / FULL_POINTS))
    room = [max(1, int(min(want, (h - low) / (FULL_SIDE * r)))) for low, h in zip(box.lo, box.hi)]
    shape = [1] * box.d
    for left, i in enumerate(sorted(range(box.d), key=lambda i: room[i])):
        shape[i] = min(room[i], int((want / math.prod(shape)) ** (1 / (box.d - left)) + 1e-9))
    return tuple(shape) if math.prod(shape) > m else partition.grid_shape(m, box.d)


DEFAULT_BUCKETS = {1: 1024, 2: 64, 3: 16}


def sized(cfg: PlanConfig, n: float, parallelism: int) -> PlanConfig:
    """``cfg`` with the slots and parts that ``n`` points and the cluster ask for, where it names none."""
    slots = cfg.slots or max(8, parallelism, math.ceil(n / cfg.slot_points))
    return replace(cfg, slots=slots, m=cfg.m or max(2 * slots, math.ceil(n / cfg.t_max)))


def _counts(points: DataFrame, sample: DataFrame, grid: stats.BucketGrid, n: int) -> np.ndarray:
    """Bucket counts from the sample, in proportion, so that they add up to the ``n`` points that there are. A sample of
    nothing is no ground for a plan: all points are counted then."""
    counts = stats.collect_counts(stats.bucket_stats(sample, grid), grid)
    if not counts.any() and n:
        counts = stats.collect_counts(stats.bucket_stats(points, grid), grid)
    met = counts.sum()
    return counts if met in (0, n) else counts * (n / met)


def make_plan(points: DataFrame, p: OutlierParams, cfg: PlanConfig = PlanConfig()) -> PartitionPlan:
    """Partition, algorithm and allocation plan by one of the strategies 'equi_width', 'equi_count', 'equi_cost',
    'equi_count_strips', 'density_cluster' / 'multi_tactic' and 'two_pass' (equal widths; routed without support)."""
    began = time.perf_counter()
    names = stats.coordinates(points.columns)
    dims = cfg.dims or tuple(names[: min(2, len(names))] if len(names) != 3 else names)
    box = stats.bounds(points, dims)
    d = len(dims)
    asked = cfg
    cfg = sized(cfg, box.n, points.sparkSession.sparkContext.defaultParallelism)
    if cfg.strategy in ("equi_width", "two_pass"):
        # the only preprocessing is the bounding box
        full = cfg.strategy == "equi_width" and cfg.detector == "scan_full" and asked.m is None
        shape = full_shape(box, p.r, cfg.m) if full else partition.grid_shape(cfg.m, d)
        if full and asked.slots is None:
            # parts are alike in width, not in points: a task for each evens that out
            cfg = replace(cfg, slots=max(cfg.slots, math.prod(shape)))
        grid = stats.bucket_grid(box, shape, dims)
        plan = partition.equal_width(grid, None, shape)
        each = box.n / max(1, len(plan))
        plan = plan.with_parts([replace(x, n=each) for x in plan.parts], name=cfg.strategy)
    else:
        # buckets no thinner than r, or support would be copied over many parts
        most = max(DEFAULT_BUCKETS[d], min(math.ceil((8 * cfg.m) ** (1 / d)), int(stats.MAX_BUCKETS ** (1 / d))))
        fit = tuple(max(1, min(most, int((h - low) / p.r))) for low, h in zip(box.lo, box.hi))
        grid = stats.bucket_grid(box, cfg.buckets or fit, dims)
        rate = cfg.rate if cfg.rate is not None else 1.0 if box.n < 1_000_000 else 0.005
        sample = stats.sample_points(points, rate, cfg.seed, cfg.sample_how)
        counts = _counts(points, sample, grid, box.n)
        while counts.max() > cfg.t_max and grid.size * 2**d <= stats.MAX_BUCKETS and min(grid.width) > 2 * p.r:
            grid = stats.bucket_grid(box, [2 * s for s in grid.shape], dims)  # a bucket alone is too heavy
            counts = _counts(points, sample, grid, box.n)
        if cfg.strategy == "equi_count":
            plan = partition.equal_count(grid, counts, cfg.m)
        elif cfg.strategy == "equi_count_strips":
            plan = partition.strips(grid, counts, cfg.m)
        elif cfg.strategy == "equi_cost":
            plan = partition.equal_cost(grid, counts, cfg.m, p, cfg.detector)
        elif cfg.strategy in ("multi_tactic", "density_cluster"):
            t_max = min(cfg.t_max, max(2.0, box.n / max(1, cfg.m) * 2))
            plan = density_cluster(grid, counts, p, cfg.t_diff, t_max, cfg.order, cfg.density_scale)
            if cfg.strategy == "multi_tactic":
                plan = coarsen(plan, p, t_max, cfg.target_m or 2 * max(cfg.m, cfg.slots), cfg.fallback)
        else:
            raise ValueError(f"unknown strategy {cfg.strategy}")
        if cfg.support_cost:
            plan = with_support(plan, counts, p)
    multi = cfg.detector == "multi"
    # cell blocks are hopeless in many dimensions: scan only
    chooser = ("scan" if len(names) > 4 else cfg.chooser) if multi else cfg.detector
    plan = assign_algorithms(plan, p, chooser, fallback=cfg.fallback)
    plan = assign_slots(shard_heavy(plan, cfg.t_max), cfg.slots, cfg.allocation)
    return replace(plan, name=cfg.strategy, seconds=time.perf_counter() - began)
