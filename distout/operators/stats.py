"""Domain bounds, bucket grids, samples and bucket statistics."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import coordinates

#: Most buckets whose counts are brought to the driver.
MAX_BUCKETS = 1_000_000


@dataclass(frozen=True)
class Bounds:
    lo: tuple[float, ...]
    hi: tuple[float, ...]
    n: int

    @property
    def d(self) -> int:
        return len(self.lo)


def bounds(points: DataFrame, dims: Sequence[str] | None = None) -> Bounds:
    """Bounding box and number of points (weights included): one aggregate."""
    names = list(dims or coordinates(points.columns))
    row = points.agg(*[F.min(c) for c in names], *[F.max(c) for c in names], F.sum("weight")).first()
    d = len(names)
    if row[0] is None:
        return Bounds((0.0,) * d, (0.0,) * d, 0)
    return Bounds(tuple(row[:d]), tuple(row[d : 2 * d]), int(row[2 * d]))


@dataclass(frozen=True)
class BucketGrid:
    """A regular grid; bucket ids are row-major. Outer buckets reach to infinity, so every point has one."""

    dims: tuple[str, ...]
    lo: tuple[float, ...]
    width: tuple[float, ...]
    shape: tuple[int, ...]

    @property
    def d(self) -> int:
        return len(self.shape)

    @property
    def size(self) -> int:
        return math.prod(self.shape)

    @property
    def bucket_volume(self) -> float:
        return math.prod(self.width)

    def coordinate(self, i: int) -> Column:
        b = F.floor((F.col(self.dims[i]) - F.lit(self.lo[i])) / F.lit(self.width[i]))
        return F.least(F.greatest(b, F.lit(0)), F.lit(self.shape[i] - 1)).cast("long")

    def bucket_id(self) -> Column:
        out = self.coordinate(0)
        for i in range(1, self.d):
            out = out * self.shape[i] + self.coordinate(i)
        return out

    def edge(self, i: int, b: int) -> float:
        """Lower face of bucket coordinate ``b``; the outermost ones are infinite."""
        if b <= 0:
            return -math.inf
        return math.inf if b >= self.shape[i] else self.lo[i] + b * self.width[i]


def bucket_grid(box: Bounds, shape: Sequence[int] | int, dims: Sequence[str] | None = None) -> BucketGrid:
    d = box.d
    shape = (shape,) * d if isinstance(shape, int) else tuple(shape)
    if math.prod(shape) > MAX_BUCKETS:
        raise ValueError(f"at most {MAX_BUCKETS} buckets")
    width = tuple((h - low) / s if h > low else 1.0 for low, h, s in zip(box.lo, box.hi, shape))
    return BucketGrid(tuple(dims or [f"c{i}" for i in range(d)]), box.lo, width, shape)


def sample_points(points: DataFrame, rate: float, seed: int = 1, how: str = "hash") -> DataFrame:
    """A sample of about ``rate``. 'hash' depends on ids alone, not on the layout; 'bernoulli' is Spark's; 'files'
    reads a share of the files (sound only where blocks hold random points)."""
    if rate >= 1:
        return points
    if how == "hash":
        return points.filter(F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(1_000_000)) < int(rate * 1_000_000))
    if how == "bernoulli":
        return points.sample(rate, seed)
    if how == "files":
        files = sorted(points.inputFiles())
        rng = np.random.default_rng(seed)
        keep = {files[i] for i in rng.permutation(len(files))[: max(1, math.ceil(rate * len(files)))]}
        return points.filter(F.input_file_name().isin(*keep))
    raise ValueError("how is 'hash', 'bernoulli' or 'files'")


def bucket_stats(points: DataFrame, grid: BucketGrid) -> DataFrame:
    """``bucket_id, n`` of the buckets that hold points; counts are combined map-side."""
    return points.groupBy(grid.bucket_id().alias("bucket_id")).agg(F.sum("weight").alias("n"))


def region_summaries(routed_core: DataFrame) -> DataFrame:
    """``part_id, n, lo, hi``: points and corners of every part's core, by built-in aggregates."""
    names = coordinates(routed_core.columns)
    return routed_core.groupBy("part_id").agg(
        F.sum("weight").alias("n"), F.array(*[F.min(c) for c in names]).alias("lo"), F.array(*[F.max(c) for c in names]).alias("hi")
    )


def collect_counts(stats: DataFrame, grid: BucketGrid, rate: float = 1.0) -> np.ndarray:
    """Dense count grid on the driver (at most MAX_BUCKETS values), scaled from the sample; empty buckets are zero."""
    out = np.zeros(grid.size)
    for b, n in stats.select("bucket_id", "n").toLocalIterator():
        out[b] = n
    return (out / rate).reshape(grid.shape)
