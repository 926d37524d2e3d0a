"""Density clustering of buckets into rectangular regions, over a tree of region summaries."""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import count, product

import numpy as np

from ..functions import cost as cm
from ..operators.stats import BucketGrid
from ..params import OutlierParams
from . import partition
from .model import Part, PartitionPlan

FAN_OUT = 16


@dataclass(frozen=True)
class RegionSummary:
    """Points in a box of buckets; adding two joins counts and corners."""

    n: float
    lo: tuple[int, ...]
    hi: tuple[int, ...]  # exclusive
    unit: float = 1.0  # volume of a bucket

    @property
    def volume(self) -> float:
        v = self.unit
        for a, b in zip(self.lo, self.hi):
            v *= b - a
        return v

    @property
    def density(self) -> float:
        return self.n / self.volume

    def __add__(self, other: RegionSummary) -> RegionSummary:
        return RegionSummary(self.n + other.n, tuple(map(min, self.lo, other.lo)), tuple(map(max, self.hi, other.hi)), self.unit)


def forms_rectangle(a: RegionSummary, b: RegionSummary) -> bool:
    """Same extent in all dimensions but one, and touching in that one."""
    apart = [i for i in range(len(a.lo)) if (a.lo[i], a.hi[i]) != (b.lo[i], b.hi[i])]
    return len(apart) == 1 and (a.hi[apart[0]] == b.lo[apart[0]] or b.hi[apart[0]] == a.lo[apart[0]])


def touches(a: RegionSummary | _Node, lo, hi) -> bool:
    for x, y, c, d in zip(a.lo, a.hi, lo, hi):
        if x > d or c > y:
            return False
    return True


@dataclass
class DensityScale:
    """How two densities are compared: absolute gap, log ratio, or same cost regime."""

    kind: str
    limit: float
    p: OutlierParams | None = None

    def gap(self, a: RegionSummary, b: RegionSummary) -> float:
        if self.kind == "absolute":
            return abs(a.density - b.density)
        if self.kind == "log":
            floor = 0.5 / max(a.volume, b.volume)
            return abs(float(np.log(max(a.density, floor) / max(b.density, floor))))
        d = len(a.lo)
        both = a + b
        same = {cm.regime(x.n, x.volume, self.p, d) for x in (a, b, both)}
        return 0.0 if len(same) == 1 else float("inf")


def can_merge(a: RegionSummary, b: RegionSummary, scale: DensityScale, t_max: float) -> bool:
    return a.n + b.n < t_max and forms_rectangle(a, b) and scale.gap(a, b) < scale.limit


@dataclass
class _Node:
    lo: tuple[int, ...] | None = None
    hi: tuple[int, ...] | None = None
    parent: _Node | None = None
    children: list = field(default_factory=list)  # nodes, or leaf ids at the lowest level
    lowest: bool = True


class RegionTree:
    """Bounding rectangles over region summaries; leaves are found by touching rectangles."""

    def __init__(self, scale: DensityScale, t_max: float):
        self.scale, self.t_max = scale, t_max
        self.root = _Node()
        self.regions: dict[int, RegionSummary] = {}
        self.home: dict[int, _Node] = {}
        self.serial = count()
        self.merges = 0

    def search(self, lo, hi) -> tuple[list[int], _Node | None]:
        """Regions that overlap or touch a box (by id); if there are none, the lowest node that needs least enlargement."""
        found, stack = [], [self.root]
        while stack:
            node = stack.pop()
            for c in node.children:
                if node.lowest:
                    if touches(self.regions[c], lo, hi):
                        found.append(c)
                elif touches(c, lo, hi):
                    stack.append(c)
        if found:
            return sorted(found), None
        node = self.root
        while not node.lowest:
            node = min(node.children, key=lambda c: (self._growth(c, lo, hi), self._volume(c.lo, c.hi)))
        return [], node

    def absorb(self, region: RegionSummary) -> int:
        """Merge a region with the neighbour of closest density for as long as one fits, then store it."""
        while True:
            near, parent = self.search(region.lo, region.hi)
            fits = [i for i in near if can_merge(self.regions[i], region, self.scale, self.t_max)]
            if not fits:
                break
            best = min(fits, key=lambda i: (self.scale.gap(self.regions[i], region), abs(self.regions[i].density - region.density), i))
            region = region + self.regions[best]
            self._remove(best)
            self.merges += 1
        if near:
            closest = min(near, key=lambda i: (abs(self.regions[i].density - region.density), i))
            parent = self.home[closest]
        return self._insert(region, parent)

    def _insert(self, region: RegionSummary, node: _Node) -> int:
        i = next(self.serial)
        self.regions[i] = region
        node.children.append(i)
        self.home[i] = node
        self._widen(node, region.lo, region.hi)
        while node is not None and len(node.children) > FAN_OUT:
            node = self._split(node)
        return i

    def _remove(self, i: int) -> None:
        node = self.home.pop(i)
        node.children.remove(i)
        del self.regions[i]
        while node.parent is not None and not node.children:
            node.parent.children.remove(node)
            node = node.parent
        if node is self.root and not node.children:
            self.root = _Node()
            return
        while node is not None:  # ancestors shrink to what they hold
            boxes = [self._box(node, c) for c in node.children]
            node.lo = tuple(min(b[0][k] for b in boxes) for k in range(len(boxes[0][0])))
            node.hi = tuple(max(b[1][k] for b in boxes) for k in range(len(boxes[0][0])))
            node = node.parent

    def _box(self, node: _Node, c):
        return (self.regions[c].lo, self.regions[c].hi) if node.lowest else (c.lo, c.hi)

    def _widen(self, node: _Node | None, lo, hi) -> None:
        while node is not None:
            node.lo = tuple(lo) if node.lo is None else tuple(map(min, node.lo, lo))
            node.hi = tuple(hi) if node.hi is None else tuple(map(max, node.hi, hi))
            node = node.parent

    @staticmethod
    def _volume(lo, hi) -> float:
        v = 1.0
        for a, b in zip(lo, hi):
            v *= b - a
        return v

    def _growth(self, node: _Node, lo, hi) -> float:
        return self._volume(tuple(map(min, node.lo, lo)), tuple(map(max, node.hi, hi))) - self._volume(node.lo, node.hi)

    def _split(self, node: _Node) -> _Node | None:
        """Quadratic split: the two children that would waste most space apart, the rest by least growth."""
        items = [(c, *self._box(node, c)) for c in node.children]

        def waste(a, b):
            return self._volume(tuple(map(min, a[1], b[1])), tuple(map(max, a[2], b[2]))) - self._volume(a[1], a[2]) - self._volume(b[1], b[2])

        pairs = [(waste(a, b), i, j) for i, a in enumerate(items) for j, b in enumerate(items) if i < j]
        _, i, j = max(pairs, key=lambda x: (x[0], -x[1], -x[2]))
        groups = [[items[i]], [items[j]]]
        least = len(items) // 3
        for k, item in enumerate(items):
            if k in (i, j):
                continue
            left = len(items) - sum(map(len, groups))
            short = [g for g in groups if len(g) + left <= least]
            if short:
                short[0].append(item)
                continue

            def growth(g, item=item):
                lo = tuple(min(x[1][t] for x in g) for t in range(len(item[1])))
                hi = tuple(max(x[2][t] for x in g) for t in range(len(item[1])))
                return self._volume(tuple(map(min, lo, item[1])), tuple(map(max, hi, item[2]))) - self._volume(lo, hi)

            min(groups, key=lambda g: (growth(g), len(g))).append(item)
        parent = node.parent
        if parent is None:
            parent = self.root = _Node(lowest=False)
            node.parent = parent
            parent.children.append(node)
            self._widen(parent, node.lo, node.hi)
        sibling = _Node(parent=parent, lowest=node.lowest)
        parent.children.append(sibling)
        for target, group in ((node, groups[0]), (sibling, groups[1])):
            target.children = [g[0] for g in group]
            target.lo = tuple(min(g[1][t] for g in group) for t in range(len(group[0][1])))
            target.hi = tuple(max(g[2][t] for g in group) for t in range(len(group[0][1])))
            for c in target.children:
                if target.lowest:
                    self.home[c] = target
                else:
                    c.parent = target
        return parent


def z_order(index: tuple[int, ...], bits: int = 20) -> int:
    out = 0
    for b in range(bits):
        for i, x in enumerate(index):
            out |= (x >> b & 1) << (b * len(index) + i)
    return out


#: Grids of more buckets start from uniform tiles instead of single buckets.
TILE_ABOVE = 65_536


def uniform_tiles(counts: np.ndarray, codes: np.ndarray, t_max: float) -> list[tuple[tuple[int, ...], tuple[int, ...]]]:
    """Boxes of buckets with one code and fewer than ``t_max`` points: halve every side until that holds."""
    sums = partition.prefix_sums(counts)
    each = [partition.prefix_sums((codes == c).astype(float)) for c in np.unique(codes)]
    out, todo = [], [((0,) * counts.ndim, counts.shape)]
    while todo:
        lo, hi = todo.pop()
        area = 1
        for a, b in zip(lo, hi):
            area *= b - a
        if area == 1 or (partition.box_sum(sums, lo, hi) < t_max and any(partition.box_sum(x, lo, hi) == area for x in each)):
            out.append((lo, hi))
            continue
        halves = [[(a, (a + b + 1) // 2), ((a + b + 1) // 2, b)] if b - a > 1 else [(a, b)] for a, b in zip(lo, hi)]
        todo += [(tuple(x[0] for x in pick), tuple(x[1] for x in pick)) for pick in product(*halves)]
    return sorted(out)


def density_cluster(
    grid: BucketGrid,
    counts: np.ndarray,
    p: OutlierParams,
    t_diff: float | None = None,
    t_max: float = float("inf"),
    order: str = "row",
    scale: str = "regime",
) -> PartitionPlan:
    """One plan part per region. ``scale``: 'absolute' compares densities by ``t_diff`` (default: half the distance
    between the two cost thresholds), 'log' by ratio, 'regime' by cost regime of both and of their union."""
    if t_diff is None:
        dense, sparse = cm.density_bounds(p, grid.d)
        t_diff = {"absolute": (dense - sparse) / 2, "log": 1.0, "regime": 1.0}[scale]
    tree = RegionTree(DensityScale(scale, t_diff, p), t_max)
    if grid.size > TILE_ABOVE:
        names = {"sparse": 0, "middle": 1, "dense": 2}
        of_count = {n: names[cm.regime(n, grid.bucket_volume, p, grid.d)] for n in np.unique(counts).tolist()}
        codes = np.array([of_count[n] for n in counts.reshape(-1).tolist()]).reshape(counts.shape)
        boxes = uniform_tiles(counts, codes, t_max)
    else:
        boxes = [(b, tuple(x + 1 for x in b)) for b in np.ndindex(*grid.shape)]
    if order == "z":
        boxes.sort(key=lambda box: z_order(box[0]))
    sums = partition.prefix_sums(counts)
    for lo, hi in boxes:
        tree.absorb(RegionSummary(partition.box_sum(sums, lo, hi), lo, hi, grid.bucket_volume))
    regions = sorted(tree.regions.values(), key=lambda x: x.lo)
    parts = tuple(Part(i, x.lo, x.hi, x.n) for i, x in enumerate(regions))
    return PartitionPlan(grid, parts, name="density_cluster", notes={"merges": tree.merges})


def coarsen(plan: PartitionPlan, p: OutlierParams, t_max: float, target: int | None = None, fallback: str = "part") -> PartitionPlan:
    """Join neighbouring parts that form a rectangle, best saving of modelled cost first, while no cost is added
    (``target``: go on, at least cost, down to that many parts). Pairs are found by hashing faces, so a round is
    linear in the parts."""
    d, unit = plan.grid.d, plan.grid.bucket_volume
    boxes = {i: RegionSummary(x.n, x.blo, x.bhi, unit) for i, x in enumerate(plan.parts)}

    def cost(x: RegionSummary) -> float:
        return min(cm.model(a, x.n, x.volume, p, d, fallback, True) for a in ("scan", "cell")) if x.n else 0.0

    costs = {i: cost(x) for i, x in boxes.items()}
    serial = len(boxes)
    while True:
        pairs = []
        for dim in range(d):
            rest = lambda x: tuple((x.lo[k], x.hi[k]) for k in range(d) if k != dim)  # noqa: B023, E731
            below = {(rest(x), x.lo[dim]): i for i, x in boxes.items()}
            for i, x in boxes.items():
                j = below.get((rest(x), x.hi[dim]))
                if j is not None and x.n + boxes[j].n < t_max:
                    both = cost(x + boxes[j])
                    pairs.append((both - costs[i] - costs[j], i, j, both))
        short = target is not None and len(boxes) > target
        pairs = sorted(x for x in pairs if x[0] <= 1e-9) or (sorted(pairs)[: 1 + min(len(pairs) // 8, (len(boxes) - (target or 0)) // 2)] if short else [])
        if not pairs:
            break
        used: set[int] = set()
        for _, i, j, both in pairs:
            if i in used or j in used:
                continue
            used |= {i, j}
            boxes[serial], costs[serial] = boxes[i] + boxes[j], both
            del boxes[i], boxes[j]
            serial += 1
    regions = sorted(boxes.values(), key=lambda x: x.lo)
    return plan.with_parts([Part(k, x.lo, x.hi, x.n) for k, x in enumerate(regions)])
