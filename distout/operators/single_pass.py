"""The single-pass job: route core and support in one shuffle, judge every part alone."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructField, StructType

from ..functions.geometry import coordinates
from ..params import OutlierParams
from ..plans.algorithms import PlanConfig, make_plan
from ..plans.model import PartitionPlan
from ..sources.points import collapse
from ..sources.shared import written
from .kernels import DETECTORS, MAX_CELL_DIMS
from .relational import cell_relational
from .route import around, route

COUNTERS = ("n_core", "n_support", "comparisons", "indexed", "pruned_in", "pruned_out", "undecided")


def _schema(names: list[str]) -> StructType:
    return StructType(
        [StructField("kind", StringType()), StructField("part_id", IntegerType()), StructField("slot", IntegerType()), StructField("id", LongType())]
        + [StructField(c, DoubleType()) for c in names]
        + [StructField("weight", LongType()), StructField("local_n", LongType()), StructField("algo", StringType())]
        + [StructField(c, LongType()) for c in COUNTERS]
        + [StructField("seconds", DoubleType())]
    )


def _by_part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Cut a stream sorted by part into one table per part; at most one part is held."""
    held: list[pa.RecordBatch] = []
    current = None
    for batch in batches:
        part = batch.column("part_id").to_numpy()
        edges = np.flatnonzero(np.diff(part)) + 1
        for a, b in zip([0, *edges.tolist()], [*edges.tolist(), len(part)]):
            if a == b:
                continue
            if current is not None and part[a] != current:
                yield pa.Table.from_batches(held)
                held = []
            current = part[a]
            held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)


def detect_partitioned(
    routed: DataFrame, plan: PartitionPlan, p: OutlierParams, fallback: str = "ring", seed: int = 1, want: str = "outliers", exact: bool = False, detectors=None
) -> DataFrame:
    """Judge routed rows part by part. Rows of kind 'outlier' are the local outliers ('all': every core point)
    with a local count that is exact for outliers if ``exact`` and a lower bound otherwise; rows of kind 'stat'
    are the counters of a part.

    The exchange passes rows straight to the plan's slots; a local sort brings a part together; the kernel reads
    Arrow batches and holds one part. Seeds follow from the part, so a retried task gives the same rows.
    """
    names = coordinates(routed.columns)
    algo = {x.part_id: x.algo for x in plan.parts}
    n_parts = len(plan)  # shares of heavy parts count on from there
    kernels = {a: (detectors or DETECTORS)[a][0] for a in set(algo.values())}
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = _schema(names)
    arrow = to_arrow_schema(schema)
    stat_at = {c: i for i, c in enumerate(COUNTERS)}

    def run(batches):
        import time

        for table in _by_part(batches):
            began = time.perf_counter()
            part = table.column("part_id")[0].as_py()
            slot = table.column("slot")[0].as_py()
            role = table.column("role").to_numpy()
            xs = np.stack([table.column(c).to_numpy() for c in names], axis=1)
            ws = table.column("weight").to_numpy()
            n_core = int((role == 0).sum())
            got = kernels[algo[part % n_parts]](xs, ws, n_core, p, seed=(seed * 1_000_003 + part) & 0x7FFFFFFF, fallback=fallback, exact=exact)
            show = np.arange(n_core) if want == "all" else np.flatnonzero(got.outlier)
            c = got.counters
            stats = [int(ws[:n_core].sum()), int(ws[n_core:].sum()), c.comparisons, c.indexed, c.pruned_in, c.pruned_out, c.undecided]
            n = len(show)
            columns = {
                "kind": ["stat"] + ["outlier" if o else "inlier" for o in got.outlier[show]],
                "part_id": [part] * (n + 1),
                "slot": [slot] * (n + 1),
                "id": [None, *table.column("id").to_numpy()[show].tolist()],
                "weight": [None, *ws[show].tolist()],
                "local_n": [None, *got.count[show].tolist()],
                "algo": [algo[part % n_parts]] * (n + 1),
                "seconds": [time.perf_counter() - began] + [None] * n,
            }
            columns |= {x: [None, *xs[show, i].tolist()] for i, x in enumerate(names)}
            columns |= {x: [stats[i]] + [None] * n for x, i in stat_at.items()}
            yield pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) for f in arrow], schema=arrow)

    dealt = routed.repartitionById(plan.slots, F.col("slot")).sortWithinPartitions("part_id", "role", "id")
    return dealt.mapInArrow(run, schema)


def single_pass(
    points: DataFrame, plan: PartitionPlan, p: OutlierParams, support: str = "box", fallback: str = "ring", seed: int = 1
) -> DataFrame:
    """``id, c.., weight`` of the outliers: exact for any covering plan, one shuffle of the points.

    Parts with more points than a task may hold (``shards`` over 1, their buckets can't be cut further) are kept from
    the kernels: see :func:`heavy_parts`."""
    names = coordinates(points.columns)
    heavy = [x.part_id for x in plan.parts if x.shards > 1]
    if not heavy or len(names) > MAX_CELL_DIMS or support == "none":
        found = detect_partitioned(route(points, plan, p.r, support), plan, p, fallback, seed)
        return found.filter("kind = 'outlier'").select("id", *names, "weight")
    whole = plan.with_parts([replace(x, shards=1) for x in plan.parts])
    light = route(points, whole, p.r, support).filter(~F.col("part_id").isin(heavy))
    found = detect_partitioned(light, whole, p, fallback, seed).filter("kind = 'outlier'").select("id", *names, "weight")
    return found.unionByName(heavy_parts(points, whole, p, heavy, support))


def heavy_parts(points: DataFrame, plan: PartitionPlan, p: OutlierParams, parts: list[int], support: str = "box") -> DataFrame:
    """Outliers of parts that no task should hold, without bringing such a part together: the points of one place
    become one weighted row before any exchange, cells are counted, and only points of cells that the counts leave open
    are compared (:func:`cell_relational`, which is joins and sums, so it spills and splits)."""
    names = coordinates(points.columns)
    near = around(points, plan, p.r, parts, support)
    found = cell_relational(collapse(near.select(*names, "weight")), p).select(*names)
    return near.filter("own").join(found, names, "left_semi").select("id", *names, "weight")


def detect(points: DataFrame, p: OutlierParams, cfg: PlanConfig = PlanConfig(), support: str = "box") -> DataFrame:
    """Plan and run: any strategy and detector of :class:`PlanConfig`."""
    plan = make_plan(points, p, cfg)
    if cfg.strategy == "two_pass":
        from .two_pass import first_pass, two_pass

        # three branches of the second job read the local outliers
        found = written(first_pass(points, plan, p, cfg.fallback).filter("kind = 'outlier'"), "first-pass")
        return two_pass(points, plan, p, cfg.fallback, found)
    return single_pass(points, plan, p, support, cfg.fallback, cfg.seed)


def detecting(p: OutlierParams, **cfg):
    """For ``points.transform(detecting(p, strategy=...))``."""
    return lambda points: detect(points, p, PlanConfig(**cfg))


def detect_grouped(routed: DataFrame, plan: PartitionPlan, p: OutlierParams, fallback: str = "ring", seed: int = 1) -> DataFrame:
    """The simple variant: one pandas group per part, no slots. ``id, c.., weight`` of the outliers."""
    names = coordinates(routed.columns)
    algo = {x.part_id: x.algo for x in plan.parts}
    n_parts = len(plan)
    kernels = {a: DETECTORS[a][0] for a in set(algo.values())}

    def run(part):
        part = part.sort_values(["role", "id"])
        number = int(part.part_id.iloc[0])
        n_core = int((part.role == 0).sum())
        xs, ws = part[names].to_numpy(), part.weight.to_numpy()
        got = kernels[algo[number % n_parts]](xs, ws, n_core, p, seed=(seed * 1_000_003 + number) & 0x7FFFFFFF, fallback=fallback)
        return part.iloc[:n_core][got.outlier][["id", *names, "weight"]]

    return routed.groupBy("part_id").applyInPandas(run, routed.select("id", *names, "weight").schema)
