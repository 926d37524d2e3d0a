"""Local detectors on numpy arrays: judge the core points of one part against core and support.

A kernel returns (local neighbour counts, verdicts, counters). A verdict is True for an outlier. Counts
are exact for outliers and a lower bound for inliers. Weights are points per place; a place's other
points are neighbours at distance zero.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from itertools import product

import numpy as np
from numpy.lib.stride_tricks import sliding_window_view

from ..functions import cost as cm
from ..functions.geometry import SHRINK, ball_volume, cell_side, wide_layers, within_arrays, within_slices
from ..params import OutlierParams

#: Candidates drawn at once, at first and at most.
FIRST, DRAW = 32, 256
#: Places of a slice of nested loops, and the most that they meet at once.
SLICE, MOST = 64, 2048
#: Places of a block of :func:`all_pairs`, down and across: a byte counts those down, a core's cache holds the block.
DOWN, ACROSS = 255, 1536
#: Pairs of a piece of a full scan that is not cut further, and the side in radii from which on none is.
PIECE, PIECE_SIDE = 1 << 22, 0.5
#: Pairs compared at once by the ring fallback.
PAIRS = 1 << 20
MAX_CELL_DIMS = 4


@dataclass
class Counters:
    comparisons: int = 0
    indexed: int = 0
    pruned_in: int = 0
    pruned_out: int = 0
    undecided: int = 0


@dataclass
class Verdicts:
    outlier: np.ndarray
    count: np.ndarray
    counters: Counters = field(default_factory=Counters)


def scan_rows(rows: np.ndarray, xs: np.ndarray, ws: np.ndarray, p: OutlierParams, seed: int, early_stop: bool = True) -> tuple[np.ndarray, int]:
    """Counts of others for the points at ``rows``: each visits all points in random order from a
    start of its own and stops at its k-th neighbour. The comparisons are those of one-at-a-time
    visits: up to and with the k-th hit, or all others. Without early stop all points are compared (:func:`full_scan`)."""
    if not early_stop:
        return full_scan(rows, xs, ws, p)
    m = len(xs)
    rng = np.random.default_rng(seed)
    order = rng.permutation(m)
    place = np.empty(m, np.int64)
    place[order] = np.arange(m)
    start = rng.integers(0, max(m, 1), m)
    # a window of visits is a slice of the order, which goes on from its beginning
    ahead = np.concatenate([order, order[:DRAW]])
    xs = np.ascontiguousarray(xs.T)
    ys, yw = xs[:, ahead], ws[ahead]
    single = bool((ws == 1).all())
    pairs = max(1 << 13, (1 << 16) // len(xs))
    count = (ws[rows] - 1).astype(np.int64)
    comparisons = 0
    need = p.others
    local = np.flatnonzero(count < need)
    t, width = 0, FIRST
    while t < m and len(local):
        width = min(width, m - t)
        windows, weights = sliding_window_view(ys, width, axis=1), sliding_window_view(yw, width)
        step = max(1, pairs // width)
        room = np.empty((2, step, width))
        still = []
        for at in range(0, len(local), step):
            part = local[at : at + step]
            me = rows[part]
            begin = (start[me] + t) % m
            hit = within_slices(xs[:, me], windows[:, begin], p, room)
            own = (place[me] - begin) % m  # where a row would visit itself
            meets = np.flatnonzero(own < width)
            hit[meets, own[meets]] = False
            met = np.count_nonzero(hit, axis=1) if single else (hit * weights[begin]).sum(axis=1)
            stops = count[part] + met >= need
            done, on = np.flatnonzero(stops), np.flatnonzero(~stops)
            total = count[part[done]][:, None] + np.cumsum(hit[done] if single else hit[done] * weights[begin[done]], axis=1)
            last = (total >= need).argmax(axis=1)
            comparisons += int((last + 1 - (own[done] <= last)).sum()) + len(on) * width - int((own[on] < width).sum())
            count[part[done]] = total[np.arange(len(done)), last]
            count[part[on]] += met[on]
            still.append(part[on])
        local = np.concatenate(still)
        t, width = t + width, min(2 * width, DRAW)
    return count, comparisons


def nested_loops(mine: np.ndarray, other: np.ndarray, ws: np.ndarray, p: OutlierParams, need: float = np.inf) -> np.ndarray:
    """Weight of the places of ``other`` within r of each of ``mine``, slice by slice of ``other``; a place that has ``need``
    goes into no further slice, so its weight is a lower bound then. Slices fit a core's cache."""
    met = np.zeros(len(mine), np.int64)
    left, right = (np.ascontiguousarray(x.T) for x in (mine, other))
    weight = ws.astype(float)
    room = np.empty((2, SLICE, MOST))
    still = np.arange(len(mine))
    t, width = 0, DRAW
    while t < len(other) and len(still):
        for a in range(0, len(still), SLICE):
            me = still[a : a + SLICE]
            hit = within_slices(left[:, me], right[:, t : t + width], p, room)
            met[me] += (hit @ weight[t : t + width]).astype(np.int64)
        still = still[met[still] < need]
        t, width = t + width, min(2 * width, MOST)
    return met


def all_pairs(mine: np.ndarray, other: np.ndarray, ws: np.ndarray, p: OutlierParams) -> np.ndarray:
    """Weight of the places of ``other`` within r of each of ``mine``, which are among them: all pairs are compared, block by block.

    A block's squared distances, less r^2, are a product of two thin matrices in single precision. Its rounding is bounded by
    ``hair``; pairs that lie nearer to r than that are compared again in double precision, so every pair has the verdict of
    :func:`within_arrays`. Other metrics, less than a block, and places too far apart for single precision go to nested loops."""
    square = float(p.r) * float(p.r)
    d = mine.shape[1]
    hair = np.inf
    if p.metric == "l2" and len(mine) * len(other) >= DOWN * ACROSS:
        if ws.min() != ws.max():
            order = np.argsort(ws, kind="stable")  # most blocks hold places of one weight then
            other, ws = other[order], ws[order]
        left, right = np.ascontiguousarray(mine.T), np.ascontiguousarray(other.T)
        middle = (right.min(axis=1) / 2 + right.max(axis=1) / 2)[:, None]
        left, right = left - middle, right - middle
        lefts, rights = (left * left).sum(axis=0), (right * right).sum(axis=0)
        far = max(square, rights.max())
        # d + 2 products of rounded factors, which add up to 4 x far at most
        hair = 4 * (d + 5) * 2.0**-24 * far if 1e-30 < far < 1e30 else np.inf
    if not hair < square / 16:
        return nested_loops(mine, other, ws, p)
    across = np.vstack([left, np.ones(len(mine)), lefts - square]).astype(np.float32)
    down = np.ascontiguousarray(np.vstack([-2 * right, rights, np.ones(len(other))]).astype(np.float32).T)
    weight, hair = ws.astype(np.int64), np.float32(hair)
    room, marks = np.empty(DOWN * ACROSS, np.float32), np.empty((2, DOWN * ACROSS), bool)
    met = np.zeros(len(mine), np.int64)
    width = -(-len(mine) // -(-len(mine) // ACROSS))  # no narrow block at the end
    for a in range(0, len(mine), width):
        some = np.ascontiguousarray(across[:, a : a + width])
        n = some.shape[1]
        for t in range(0, len(other), DOWN):
            m = min(DOWN, len(other) - t)
            gap, hit, sure = (x[: m * n].reshape(m, n) for x in (room, *marks))  # without holes, which would slow all steps down
            np.matmul(down[t : t + m], some, out=gap)
            np.less_equal(gap, hair, out=hit)
            np.less(gap, -hair, out=sure)
            count = np.add.reduce(hit.view(np.uint8), axis=0, dtype=np.uint8)
            close = np.flatnonzero(count != np.add.reduce(sure.view(np.uint8), axis=0, dtype=np.uint8))
            if len(close):
                i, j = np.nonzero(hit[:, close] != sure[:, close])
                hit[i, close[j]] = within_arrays(mine[a + close[j]], other[t + i], p)
                count[close] = np.count_nonzero(hit[:, close], axis=0)
            if weight[t] == weight[t + m - 1]:
                met[a : a + n] += count * weight[t]
            else:
                met[a : a + n] += (weight[t : t + m].astype(float) @ hit).astype(np.int64)
    return met


def pieces(xs: np.ndarray, mine: np.ndarray, p: OutlierParams) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Cut the rows ``mine`` into boxes, as a plan cuts the domain: every box with all rows of ``xs`` that no side of it keeps
    farther than r. Boxes of many pairs are halved until they are thin."""
    reach = float(p.r) * (1 + 1e-9)
    todo = [(mine, np.arange(len(xs)))]
    while todo:
        mine, near = todo.pop()
        at = xs[mine]
        spans = at.max(axis=0) - at.min(axis=0) if len(mine) else np.zeros(xs.shape[1])
        i = int(spans.argmax())
        upper = at[:, i] > at[:, i].min(initial=np.inf) + spans[i] / 2
        if len(mine) * len(near) <= PIECE or spans[i] <= PIECE_SIDE * p.r or not upper.any() or upper.all():
            yield mine, near
            continue
        ys = xs[near, i]
        for half in (~upper, upper):
            # rounded differences keep the order of the exact ones, so none is lost that a comparison would find
            low, high = at[half, i].min(), at[half, i].max()
            todo.append((mine[half], near[(low - ys <= reach) & (ys - high <= reach)]))


def full_scan(rows: np.ndarray, xs: np.ndarray, ws: np.ndarray, p: OutlierParams) -> tuple[np.ndarray, int]:
    """Counts of others for the points at ``rows``, without stopping: every place of a piece (:func:`pieces`; all places are one
    unless they are many) is compared with every place that the piece has near; points of one place share its count. The
    comparisons are those of one-at-a-time visits to all other points of or near the piece."""
    order = np.lexsort(xs.T)
    new = np.concatenate([np.ones(min(1, len(xs)), bool), (xs[order[1:]] != xs[order[:-1]]).any(axis=1)])
    places = xs[order[new]]
    place_of = np.empty(len(xs), np.int64)
    place_of[order] = np.cumsum(new) - 1
    weight = np.bincount(place_of, ws, len(places)).astype(np.int64)
    held, asked = np.bincount(place_of, minlength=len(places)), np.bincount(place_of[rows], minlength=len(places))
    met, comparisons = np.zeros(len(places), np.int64), 0
    for mine, near in pieces(places, np.flatnonzero(asked), p):
        met[mine] = all_pairs(places[mine], places[near], weight[near], p)
        comparisons += int(asked[mine].sum()) * (int(held[near].sum()) - 1)
    return met[place_of[rows]] - 1, comparisons


def scan_kernel(xs: np.ndarray, ws: np.ndarray, n_core: int, p: OutlierParams, seed: int = 0, early_stop: bool = True, **_) -> Verdicts:
    """Nested loops with early stop. The first ``n_core`` rows are judged."""
    count, comparisons = scan_rows(np.arange(n_core), xs, ws, p, seed, early_stop)
    return Verdicts(count < p.others, count, Counters(comparisons=comparisons))


class CellIndex:
    """Points hashed to cells so small that adjacent cells hold only neighbours."""

    def __init__(self, xs: np.ndarray, ws: np.ndarray, p: OutlierParams):
        d = xs.shape[1]
        if d > MAX_CELL_DIMS:
            raise ValueError(f"cells are hopeless beyond {MAX_CELL_DIMS} dimensions: use scan")
        self.layers = wide_layers(p.r, d, p.metric)
        side = cell_side(p.r, d, p.metric) * SHRINK
        cell = np.floor((xs - xs.min(axis=0)) / side).astype(np.int64) + self.layers
        spans = cell.max(axis=0) + self.layers + 1
        if float(np.prod(spans.astype(float))) >= 2.0**62:
            raise ValueError("the part spans too many cells: use more parts or scan")
        self.strides = np.concatenate([np.cumprod(spans[:0:-1])[::-1], [1]]).astype(np.int64)
        key = cell @ self.strides
        self.order = np.argsort(key, kind="stable")
        key = key[self.order]
        new = np.concatenate([np.ones(min(1, len(key)), bool), key[1:] != key[:-1]])
        self.keys = key[new]
        self.cell_of = np.empty(len(key), np.int64)
        self.cell_of[self.order] = np.cumsum(new) - 1
        self.first = np.concatenate([np.flatnonzero(new), [len(key)]])
        self.weight = np.bincount(self.cell_of, ws, len(self.keys)).astype(np.int64)
        self.d = d

    def offsets(self, layers: int) -> list[int]:
        return (np.array(list(product(range(-layers, layers + 1), repeat=self.d))) @ self.strides).tolist()

    def neighbour(self, cells: np.ndarray, offset: int) -> np.ndarray:
        """Index of the cell at an offset from each of ``cells``; -1 where it is empty."""
        key = self.keys[cells] + offset
        at = np.searchsorted(self.keys, key)
        at[at == len(self.keys)] = 0
        return np.where(self.keys[at] == key, at, -1)

    def block(self, layers: int, cells: np.ndarray) -> np.ndarray:
        """Weight of the block of ``layers`` around each cell."""
        total = np.zeros(len(cells), np.int64)
        for o in self.offsets(layers) if len(cells) else ():
            j = self.neighbour(cells, o)
            total += np.where(j >= 0, self.weight[j], 0)
        return total


def cell_kernel(xs: np.ndarray, ws: np.ndarray, n_core: int, p: OutlierParams, seed: int = 0, fallback: str = "ring", exact: bool = False, **_) -> Verdicts:
    """Cells first: a block with enough weight makes inliers, a wide block with too little makes outliers.
    Others are examined against the whole part ('part', by scanning) or their wide block ('ring').
    ``exact``: outliers found by cells get their exact count, too."""
    if not n_core:
        return Verdicts(np.zeros(0, bool), np.zeros(0, np.int64))
    index = CellIndex(xs, ws, p)
    counters = Counters(indexed=len(xs))
    cell_of = index.cell_of[:n_core]
    cells, where = np.unique(cell_of, return_inverse=True)
    near = index.block(1, cells) - 1
    few = np.flatnonzero(near < p.others)  # the wide block says nothing about the others
    wide = np.full(len(cells), p.others)
    wide[few] = index.block(index.layers, cells[few]) - 1
    inlier = (near >= p.others)[where]
    outlier = (wide < p.others)[where] & ~inlier
    rest = np.flatnonzero(~inlier & ~outlier)
    counters.pruned_in, counters.pruned_out, counters.undecided = int(inlier.sum()), int(outlier.sum()), len(rest)
    count = np.where(inlier, near[where], 0)
    if fallback == "part":
        got, comparisons = scan_rows(rest, xs, ws, p, seed)
        counters.comparisons += comparisons
        count[rest] = got
    else:
        count[rest] = ring_counts(index, rest, xs, ws, p, counters)
    if exact:
        pruned = np.flatnonzero(outlier)
        count[pruned] = ring_counts(index, pruned, xs, ws, p, counters)
    outlier[rest] = count[rest] < p.others
    return Verdicts(outlier, count, counters)


def ring_counts(index: CellIndex, rows: np.ndarray, xs: np.ndarray, ws: np.ndarray, p: OutlierParams, counters: Counters) -> np.ndarray:
    """Exact counts of others of the points at ``rows``, from their wide blocks."""
    count = np.full(len(rows), -1, np.int64)  # the point meets itself once
    offsets = index.offsets(index.layers) if len(rows) else ()
    step = max(1, PAIRS // max(1, int(index.weight.max()) if len(index.weight) else 1))
    for at in range(0, len(rows), step):
        part = np.arange(at, min(at + step, len(rows)))
        mine = index.cell_of[rows[part]]
        for o in offsets:
            j = index.neighbour(mine, o)
            have = np.flatnonzero(j >= 0)
            if not len(have):
                continue
            sizes = index.first[j[have] + 1] - index.first[j[have]]
            total = int(sizes.sum())
            who = np.repeat(have, sizes)
            inside = np.arange(total) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            other = index.order[np.repeat(index.first[j[have]], sizes) + inside]
            hit = within_arrays(xs[rows[part[who]]], xs[other], p)
            counters.comparisons += total
            count[part] += np.bincount(who, hit * ws[other], len(part)).astype(np.int64)
    return count


def _rows_a_radius(n: int, spans: np.ndarray, p: OutlierParams) -> int:
    """Rows cut per radius: looking a row up costs some times as much as comparing a point of its ends."""
    d = len(spans)
    inside = n * min(1.0, ball_volume(p.r, d, p.metric) / float(np.prod(np.maximum(spans, p.r))))
    return int(np.clip(round((inside / 6) ** 0.5), 1, 128) if d == 2 else np.clip(round((inside / 50) ** (1 / 3)), 1, 12))


def ball_weights(xs: np.ndarray, ws: np.ndarray, n_core: int, p: OutlierParams) -> np.ndarray:
    """Exact weight of the closed ball around each of the first ``n_core`` places, themselves included.

    Space is cut into rows along the last coordinate, thinner where points are dense. What a ball surely holds of a row is
    one run of the sorted row, summed by two look-ups; only the two ends of the run, where the ball's edge crosses the row, are compared.
    Look-ups keep a margin of 1e-9 r, far above their rounding, and the comparison decides inside it."""
    d = xs.shape[1]
    if not n_core:
        return np.zeros(0, np.int64)
    r = float(p.r)
    inner, outer = r * (1 - 1e-9), r * (1 + 1e-9)
    at = xs - xs.min(axis=0)
    k = _rows_a_radius(len(xs), at.max(axis=0), p)
    side = r / k
    cell = np.floor(at[:, :-1] / side).astype(np.int64)
    wide = cell.max(axis=0, initial=0) + 2 * (k + 1) + 1
    strides = np.cumprod(np.concatenate([[1], wide[:-1]]))[: d - 1].astype(np.int64)
    rows, row_of = np.unique(cell @ strides if d > 1 else np.zeros(len(xs), np.int64), return_inverse=True)
    step = at[:, -1].max() + 4 * r  # rows lie so far apart that no ball reaches from one into the next
    key = row_of * step + at[:, -1]
    order = np.argsort(key, kind="stable")
    keys = key[order]
    sums = np.concatenate([[0], np.cumsum(ws[order])]).astype(np.int64)
    mine = order[order < n_core]
    total = np.zeros(n_core, np.int64)

    def rest(gap, radius):
        """How far the ball reaches along the row at a gap across it; negative: not at all."""
        if p.metric == "l2":
            left = radius * radius - gap
            return np.where(left >= 0, np.sqrt(np.maximum(left, 0)), -1.0)
        return radius - gap if p.metric == "l1" else np.where(gap <= radius, radius, -1.0)

    for offset in product(range(-k - 1, k + 2), repeat=d - 1):
        target = rows + int(np.dot(offset, strides))
        j = np.searchsorted(rows, target)
        j[j == len(rows)] = 0
        near = np.where(rows[j] == target, j, -1)[row_of[mine]]
        least, most = np.zeros(len(mine)), np.zeros(len(mine))
        for i, o in enumerate(offset):
            low = (cell[mine, i] + o) * side - at[mine, i]
            a, b = np.maximum(np.maximum(low, -low - side), 0), np.maximum(np.abs(low), np.abs(low + side))
            if p.metric == "l2":
                least, most = least + a * a, most + b * b
            else:
                least, most = (least + a, most + b) if p.metric == "l1" else (np.maximum(least, a), np.maximum(most, b))
        reach, sure = rest(least, outer), rest(most, inner)
        have = np.flatnonzero((near >= 0) & (reach >= 0))
        if not len(have):
            continue
        me, reach, sure = mine[have], reach[have] + 1e-9 * r, sure[have]
        middle = near[have] * step + at[me, -1]
        first, last = np.searchsorted(keys, middle - reach, "left"), np.searchsorted(keys, middle + reach, "right")
        some = sure >= 0
        begin, end = last.copy(), last.copy()
        begin[some] = np.searchsorted(keys, middle[some] - sure[some], "left")
        end[some] = np.searchsorted(keys, middle[some] + sure[some], "right")
        total[me] += sums[end] - sums[begin]
        who, start, size = np.concatenate([me, me]), np.concatenate([first, end]), np.concatenate([begin - first, last - end])
        who, start, size = who[size > 0], start[size > 0], size[size > 0]
        ends = np.cumsum(size)
        a = 0
        while a < len(who):
            b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + PAIRS, "right")))
            n = size[a:b]
            left = np.repeat(who[a:b], n)
            right = order[np.repeat(start[a:b] - (np.cumsum(n) - n), n) + np.arange(len(left))]
            hit = within_arrays(xs[left], xs[right], p)
            total += np.bincount(left[hit], ws[right[hit]], n_core).astype(np.int64)
            a = b
    return total


def ball_weights_below(xs: np.ndarray, ws: np.ndarray, n_core: int, p: OutlierParams, need: int) -> np.ndarray:
    """:func:`ball_weights`, exact where below ``need`` and a lower bound from there on: what the cells around a place hold is in its
    ball, so only places around which they hold too little are counted."""
    if not n_core or xs.shape[1] > MAX_CELL_DIMS:
        return ball_weights(xs, ws, n_core, p)
    index = CellIndex(xs, ws, p)
    cells, where = np.unique(index.cell_of[:n_core], return_inverse=True)
    found = index.block(1, cells)[where]
    few = np.flatnonzero(found < need)
    if len(few):
        rest = np.setdiff1d(np.arange(len(xs)), few, assume_unique=True)
        order = np.concatenate([few, rest])
        found[few] = ball_weights(xs[order], ws[order], len(few), p)
    return found


Kernel = Callable[..., Verdicts]
DETECTORS: dict[str, tuple[Kernel, Callable]] = {
    "scan": (scan_kernel, cm.scan_cost),
    "cell": (cell_kernel, cm.cell_cost),
    "scan_full": (lambda *a, **k: scan_kernel(*a, **k | {"early_stop": False}), lambda n, v, p, d=2, **_: float(n) * n),
}


def register_detector(name: str, kernel: Kernel, cost: Callable) -> None:
    """Plug in any local detector: ``kernel(xs, ws, n_core, params, seed=, fallback=) -> Verdicts``. The module that
    registers it must be importable on the executors, or pass the kernel to the job itself."""
    DETECTORS[name] = (kernel, cost)
