"""Partitioners on a bucket grid: equal widths, equal counts, equal modelled cost."""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable, Sequence

import numpy as np

from ..functions import cost as cm
from ..operators.stats import BucketGrid
from ..params import OutlierParams
from .model import Part, PartitionPlan


def prefix_sums(counts: np.ndarray) -> np.ndarray:
    out = np.zeros([s + 1 for s in counts.shape])
    out[tuple(slice(1, None) for _ in counts.shape)] = counts
    for axis in range(counts.ndim):
        out = out.cumsum(axis=axis)
    return out


def box_sum(prefix: np.ndarray, lo: Sequence[int], hi: Sequence[int]) -> float:
    total = 0.0
    for corner in np.ndindex(*(2,) * len(lo)):
        at = tuple(h if c else low for c, low, h in zip(corner, lo, hi))
        total += (-1) ** (len(lo) - sum(corner)) * prefix[at]
    return float(total)


def box_sum_between(prefix: np.ndarray, lo: Sequence[float], hi: Sequence[float]) -> float:
    """:func:`box_sum` of a box whose corners may lie inside buckets; points are taken as even within a bucket."""
    total = 0.0
    for corner in np.ndindex(*(2,) * len(lo)):
        at = [h if c else low for c, low, h in zip(corner, lo, hi)]
        base = [min(int(x), s - 2) if s > 1 else 0 for x, s in zip(at, prefix.shape)]
        value = 0.0
        for step in np.ndindex(*(2,) * len(lo)):
            share = math.prod((x - b) if s else 1 - (x - b) for x, b, s in zip(at, base, step))
            if share:
                value += share * prefix[tuple(b + s for b, s in zip(base, step))]
        total += (-1) ** (len(lo) - sum(corner)) * value
    return float(total)


def split_evenly(total: int, parts: int) -> list[int]:
    return [total * i // parts for i in range(parts + 1)]


def grid_shape(m: int, d: int) -> tuple[int, ...]:
    """Cells per dimension whose product is at least ``m`` and close to it."""
    side = max(1, round(m ** (1 / d)))
    shape = [side] * d
    while math.prod(shape) < m:
        shape[shape.index(min(shape))] += 1
    return tuple(shape)


def equal_width(grid: BucketGrid, counts: np.ndarray | None, shape: Sequence[int]) -> PartitionPlan:
    """``shape`` segments per dimension of equal numbers of buckets."""
    shape = tuple(min(a, b) for a, b in zip(shape, grid.shape))
    cuts = [split_evenly(s, k) for s, k in zip(grid.shape, shape)]
    prefix = prefix_sums(counts) if counts is not None else None
    parts = []
    for index in np.ndindex(*shape):
        lo = tuple(c[i] for c, i in zip(cuts, index))
        hi = tuple(c[i + 1] for c, i in zip(cuts, index))
        parts.append(Part(len(parts), lo, hi, box_sum(prefix, lo, hi) if prefix is not None else 0.0))
    return PartitionPlan(grid, tuple(parts), name="equi_width")


def bisect(grid: BucketGrid, counts: np.ndarray, m: int, weight: Callable[[float, float], float], name: str) -> PartitionPlan:
    """Cut the heaviest box again and again, at the bucket line (of any dimension) that leaves the lightest
    heavier child; ``weight(n, volume)`` need not be additive."""
    prefix = prefix_sums(counts)
    widths = grid.width

    def weigh(lo, hi):
        return weight(box_sum(prefix, lo, hi), math.prod((h - low) * w for low, h, w in zip(lo, hi, widths)))

    whole = ((0,) * grid.d, grid.shape)
    heap = [(-weigh(*whole), 0, *whole)]
    done: list[tuple] = []
    serial = 0
    while heap and len(heap) + len(done) < m:
        _, _, lo, hi = heapq.heappop(heap)
        best = None
        for i in sorted(range(grid.d), key=lambda i: (-(hi[i] - lo[i]) * widths[i], i)):
            for cut in range(lo[i] + 1, hi[i]):
                left = (lo, (*hi[:i], cut, *hi[i + 1 :]))
                right = ((*lo[:i], cut, *lo[i + 1 :]), hi)
                worst = max(weigh(*left), weigh(*right))
                if best is None or worst < best[0]:
                    best = (worst, left, right)
        if best is None:
            done.append((lo, hi))
            continue
        for child in best[1:]:
            serial += 1
            heapq.heappush(heap, (-weigh(*child), serial, *child))
    boxes = sorted(done + [(lo, hi) for _, _, lo, hi in heap])
    return PartitionPlan(grid, tuple(Part(k, lo, hi, box_sum(prefix, lo, hi)) for k, (lo, hi) in enumerate(boxes)), name=name)


def equal_count(grid: BucketGrid, counts: np.ndarray, m: int) -> PartitionPlan:
    return bisect(grid, counts, m, lambda n, v: n, "equi_count")


def equal_cost(grid: BucketGrid, counts: np.ndarray, m: int, p: OutlierParams, algo: str = "scan") -> PartitionPlan:
    """Equal modelled cost of one detector ('scan', 'cell') or of the cheaper one ('multi')."""

    def weight(n, v):
        if algo == "multi":
            return min(cm.model(a, n, v, p, grid.d, capped=True) for a in ("scan", "cell"))
        return cm.model(algo, n, v, p, grid.d, capped=True)

    return bisect(grid, counts, m, weight, "equi_cost")


def strips(grid: BucketGrid, counts: np.ndarray, m: int, dim: int = 0) -> PartitionPlan:
    """One-dimensional variant of equal counts: strips along one dimension at count quantiles."""
    along = counts.sum(axis=tuple(i for i in range(counts.ndim) if i != dim)).cumsum()
    targets = along[-1] * np.arange(1, m) / m
    cuts = sorted({0, grid.shape[dim], *(min(grid.shape[dim] - 1, int(np.searchsorted(along, t)) + 1) for t in targets)})
    prefix = prefix_sums(counts)
    parts = []
    for a, b in zip(cuts, cuts[1:]):
        lo = tuple(a if i == dim else 0 for i in range(grid.d))
        hi = tuple(b if i == dim else s for i, s in enumerate(grid.shape))
        parts.append(Part(len(parts), lo, hi, box_sum(prefix, lo, hi)))
    return PartitionPlan(grid, tuple(parts), name="equi_count_strips")
