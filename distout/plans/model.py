"""Partition plans: boxes of buckets with their detector, cost and slot."""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from ..operators.stats import BucketGrid

#: Rows of the bucket lookup that may be broadcast.
MAX_LOOKUP = 2_000_000


@dataclass(frozen=True)
class Part:
    """A box of buckets ``blo <= b < bhi``. With ``shards`` > 1 its core points are judged in so many shares, each
    against all its points."""

    part_id: int
    blo: tuple[int, ...]
    bhi: tuple[int, ...]
    n: float = 0.0
    algo: str = "scan"
    cost: float = 0.0
    slot: int = 0
    shards: int = 1
    #: points of the band of support around the box, by the plan's counts
    support: float = 0.0


@dataclass(frozen=True)
class PartitionPlan:
    grid: BucketGrid
    parts: tuple[Part, ...]
    slots: int = 1
    name: str = ""
    #: seconds of the preprocessing that led to the plan
    seconds: float = 0.0
    notes: dict = field(default_factory=dict)

    def __len__(self) -> int:
        return len(self.parts)

    def volume(self, p: Part) -> float:
        """Domain the part covers (finite bucket widths)."""
        return math.prod((h - low) * w for low, h, w in zip(p.blo, p.bhi, self.grid.width))

    def grown(self, p: Part, r: float) -> tuple[list[float], list[float]]:
        """Corners, in buckets, of the part's box grown by ``r`` inside the domain."""
        reach = [r / w if w > 0 else 0.0 for w in self.grid.width]
        return [max(0.0, a - x) for a, x in zip(p.blo, reach)], [min(float(s), b + x) for b, x, s in zip(p.bhi, reach, self.grid.shape)]

    def lo(self, p: Part) -> list[float]:
        return [self.grid.edge(i, b) for i, b in enumerate(p.blo)]

    def hi(self, p: Part) -> list[float]:
        return [self.grid.edge(i, b) for i, b in enumerate(p.bhi)]

    def density(self, p: Part) -> float:
        v = self.volume(p)
        return p.n / v if v > 0 else math.inf

    def with_parts(self, parts, **more) -> PartitionPlan:
        return replace(self, parts=tuple(parts), **more)

    def owner(self) -> np.ndarray:
        """Part id of every bucket; the parts must cover the grid without overlap."""
        out = np.full(self.grid.shape, -1, np.int64)
        for p in self.parts:
            box = tuple(slice(a, b) for a, b in zip(p.blo, p.bhi))
            if (out[box] >= 0).any():
                raise ValueError(f"part {p.part_id} overlaps another")
            out[box] = p.part_id
        if (out < 0).any():
            raise ValueError("the parts do not cover the domain")
        return out

    def lookup(self, r: float) -> tuple[np.ndarray, list[list[int]]]:
        """Per bucket its part, and the other parts some point of the bucket may support at distance ``r``."""
        owner = self.owner()
        near: list[list[int]] = [[] for _ in range(self.grid.size)]
        strides = np.cumprod((1, *self.grid.shape[:0:-1]))[::-1]
        pad = r * (1 + 1e-9) + 1e-12
        for p in self.parts:
            ranges = []
            for i, (a, b) in enumerate(zip(p.blo, p.bhi)):
                reach = pad / self.grid.width[i] + 1e-6
                ranges.append(np.arange(max(0, math.floor(a - reach)), min(self.grid.shape[i], math.ceil(b + reach))))
            ids = sum(np.ix_(*[x * int(s) for x, s in zip(ranges, strides)])[i] for i in range(self.grid.d)).reshape(-1)
            flat = owner.reshape(-1)[ids]
            for b in ids[flat != p.part_id].tolist():
                near[b].append(p.part_id)
        if sum(map(len, near)) + self.grid.size > MAX_LOOKUP:
            raise ValueError("the bucket lookup is too large to broadcast: use wider buckets or fewer parts")
        return owner.reshape(-1), near

    # exchange ---------------------------------------------------------------
    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(p.part_id, self.lo(p), self.hi(p), float(p.n), float(self.density(p)), p.algo, float(p.cost), p.slot, list(p.blo), list(p.bhi)) for p in self.parts]
        schema = (
            "part_id int, lo array<double>, hi array<double>, n double, density double, algo string, cost double, slot int, "
            "blo array<int>, bhi array<int>"
        )
        return spark.createDataFrame(rows, schema)

    def to_json(self) -> str:
        grid = {"dims": self.grid.dims, "lo": self.grid.lo, "width": self.grid.width, "shape": self.grid.shape}
        parts = [[p.part_id, p.blo, p.bhi, p.n, p.algo, p.cost, p.slot, p.shards, p.support] for p in self.parts]
        return json.dumps({"grid": grid, "parts": parts, "slots": self.slots, "name": self.name})

    @staticmethod
    def from_json(text: str) -> PartitionPlan:
        x = json.loads(text)
        grid = BucketGrid(*(tuple(x["grid"][k]) for k in ("dims", "lo", "width", "shape")))
        parts = tuple(Part(i, tuple(a), tuple(b), *rest) for i, a, b, *rest in x["parts"])
        return PartitionPlan(grid, parts, x["slots"], x["name"])


def save_plan(plan: PartitionPlan, spark: SparkSession, path: str) -> None:
    """One-row text table with the plan as JSON."""
    spark.createDataFrame([(plan.to_json(),)], "value string").coalesce(1).write.text(path)


def load_plan(spark: SparkSession, path: str) -> PartitionPlan:
    return PartitionPlan.from_json(spark.read.text(path, wholetext=True).first()[0].strip())
