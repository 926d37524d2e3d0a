"""Volumes, cell sizes and distance expressions for l2, l1 and l-infinity."""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..params import OutlierParams

#: Cells are made a hair smaller than the bound asks, so rounding can't put two points of a block too far apart.
SHRINK = 1 - 1e-9


def ball_volume(r: float, d: int, metric: str = "l2") -> float:
    if metric == "l2":
        return math.pi ** (d / 2) * r**d / math.gamma(d / 2 + 1)
    if metric == "l1":
        return (2 * r) ** d / math.factorial(d)
    return (2 * r) ** d


def cell_side(r: float, d: int, metric: str = "l2") -> float:
    """Side of a cell two of which in a row span at most ``r``: adjacent cells hold only neighbours."""
    spread = {"l2": math.sqrt(d), "l1": d, "linf": 1}[metric]
    return r / (2 * spread)


def wide_layers(r: float, d: int, metric: str = "l2") -> int:
    """Fewest rings of cells around a cell beyond which every point is farther than ``r``."""
    return math.floor(r / (cell_side(r, d, metric) * SHRINK)) + 1


def coordinates(columns: Sequence[str]) -> list[str]:
    """The coordinate columns (c0, c1, ...) among ``columns``, in order."""
    return sorted((c for c in columns if c[0] == "c" and c[1:].isdigit()), key=lambda c: int(c[1:]))


def within(left: Sequence[Column], right: Sequence[Column], p: OutlierParams) -> Column:
    """Distance test without roots; terms are added in coordinate order."""
    gaps = [a - b for a, b in zip(left, right)]
    if p.metric == "l2":
        return reduce(lambda x, y: x + y, [g * g for g in gaps]) <= F.lit(float(p.r) * float(p.r))
    if p.metric == "l1":
        return reduce(lambda x, y: x + y, [F.abs(g) for g in gaps]) <= F.lit(float(p.r))
    return reduce(lambda x, y: x & y, [F.abs(g) <= F.lit(float(p.r)) for g in gaps])


def within_arrays(a: np.ndarray, b: np.ndarray, p: OutlierParams) -> np.ndarray:
    """The same test on numpy arrays that broadcast to (..., d)."""
    gaps = a - b
    if p.metric == "l2":
        total = gaps[..., 0] * gaps[..., 0]
        for i in range(1, gaps.shape[-1]):
            total = total + gaps[..., i] * gaps[..., i]
        return total <= float(p.r) * float(p.r)
    gaps = np.abs(gaps)
    if p.metric == "l1":
        total = gaps[..., 0]
        for i in range(1, gaps.shape[-1]):
            total = total + gaps[..., i]
        return total <= p.r
    return gaps.max(axis=-1) <= p.r


def within_slices(a: np.ndarray, b: np.ndarray, p: OutlierParams, room: np.ndarray) -> np.ndarray:
    """The same test of all pairs of two slices of coordinates, (d, m) and (d, n), or of each of (d, m) with its row of (d, m, n), in the
    ``room`` of two arrays of (m, n): fresh arrays for every slice cost more than the test."""
    total, gap = room[0, : a.shape[1], : b.shape[-1]], room[1, : a.shape[1], : b.shape[-1]]
    for i in range(len(a)):
        at = gap if i else total
        np.subtract(a[i][:, None], b[i], out=at)
        (np.multiply(at, at, out=at) if p.metric == "l2" else np.abs(at, out=at))
        if i:
            (np.maximum if p.metric == "linf" else np.add)(total, gap, out=total)
    return total <= (float(p.r) * float(p.r) if p.metric == "l2" else p.r)
