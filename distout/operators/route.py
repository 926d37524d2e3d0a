"""Routing: every point to its part as core, and to the parts it supports."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import coordinates
from ..plans.model import PartitionPlan

CORE, SUPPORT = 0, 1


def _inside(plan: PartitionPlan, r: float, support: str, lo, hi) -> Column:
    """Whether a box grown by r holds a point ('box'), or lies within r of it ('rounded'); ``lo`` and ``hi`` give its faces."""
    pad = r * (1 + 1e-9)
    dims = list(enumerate(plan.grid.dims))
    grown = reduce(lambda a, b: a & b, [(F.col(x) >= lo(i) - pad) & (F.col(x) <= hi(i) + pad) for i, x in dims])
    if support == "box":
        return grown
    gaps = [F.greatest(lo(i) - F.col(x), F.col(x) - hi(i), F.lit(0.0)) for i, x in dims]
    return {"rounded": grown & (reduce(lambda a, b: a + b, [g * g for g in gaps]) <= F.lit(pad * pad))}[support]


def _keyed(points: DataFrame, plan: PartitionPlan) -> DataFrame:
    return points.select("id", *coordinates(points.columns), "weight", plan.grid.bucket_id().alias("bucket_id"))


def route(points: DataFrame, plan: PartitionPlan, r: float, support: str = "box") -> DataFrame:
    """``part_id, slot, role, id, c.., weight``: one core row per point, and a support row for every other part
    whose box grown by r holds it ('box'), or that lies within r of it ('rounded'), or none ('none').

    One narrow pass of generated code: bucket arithmetic, and a broadcast join of the bucket with its own part and the parts
    it may support (the lookup's rows are checked against a fixed bound), of which those are kept that hold the point.
    Membership is decided by bucket, never by comparing floats with faces.
    """
    names = coordinates(points.columns)
    owner, near = plan.lookup(r if support != "none" else 0.0)
    at = {x.part_id: (x.part_id, x.slot, *plan.lo(x), *plan.hi(x)) for x in plan.parts}
    rows = [(b, CORE, *at[o]) for b, o in enumerate(owner.tolist())]
    if support != "none":
        rows += [(b, SUPPORT, *at[j]) for b, others in enumerate(near) for j in others]
    faces = ", ".join(f"_{side}{i} double" for side in ("lo", "hi") for i in range(plan.grid.d))
    table = points.sparkSession.createDataFrame(rows, f"bucket_id long, role byte, part_id int, slot int, {faces}")
    out = _keyed(points, plan).join(F.broadcast(table), "bucket_id")
    if support != "none":
        inside = _inside(plan, r, support, lambda i: F.col(f"_lo{i}"), lambda i: F.col(f"_hi{i}"))
        out = out.filter((F.col("role") == CORE) | inside)
    out = out.select("part_id", "slot", "role", "id", *names, "weight")
    shards = {x.part_id: x.shards for x in plan.parts if x.shards > 1}
    return _shared_out(out, plan, shards) if shards else out


def around(points: DataFrame, plan: PartitionPlan, r: float, parts: list[int], support: str = "box") -> DataFrame:
    """``id, c.., weight, own`` of the points that some of ``parts`` hold (``own``) or have as support, each once."""
    names = coordinates(points.columns)
    owner, near = plan.lookup(r if support != "none" else 0.0)
    boxes = {x.part_id: (plan.lo(x), plan.hi(x)) for x in plan.parts if x.part_id in set(parts)}
    rows = [(b, o in boxes, [boxes[j] for j in near[b] if j in boxes]) for b, o in enumerate(owner.tolist())]
    table = points.sparkSession.createDataFrame(rows, "bucket_id long, own boolean, cands array<struct<lo:array<double>,hi:array<double>>>")
    met = F.col("own")
    if support != "none":
        met = met | F.exists("cands", lambda c: _inside(plan, r, support, lambda i: c["lo"][i], lambda i: c["hi"][i]))
    return _keyed(points, plan).join(F.broadcast(table), "bucket_id").filter(met).select("id", *names, "weight", "own")


def _shared_out(routed: DataFrame, plan: PartitionPlan, shards: dict[int, int]) -> DataFrame:
    """Rows of heavy parts once per share: core in the share of their id, support in the others. A share's part id
    is the part's plus a multiple of the number of parts; shares go to successive slots."""
    known = F.create_map(*[F.lit(x) for pair in shards.items() for x in pair])
    n = F.coalesce(F.element_at(known, F.col("part_id")), F.lit(1))
    each = routed.withColumn("_n", n).withColumn("_j", F.explode(F.sequence(F.lit(0), n - 1)))
    mine = F.col("_j") == F.pmod(F.xxhash64("id"), F.col("_n"))
    role = F.when(mine, F.col("role")).otherwise(F.lit(SUPPORT).cast("byte"))
    return each.select(
        (F.col("part_id") + F.col("_j") * len(plan)).cast("int").alias("part_id"),
        F.pmod(F.col("slot") + F.col("_j"), F.lit(plan.slots)).cast("int").alias("slot"),
        role.alias("role"),
        *[c for c in routed.columns if c not in ("part_id", "slot", "role")],
    )


def route_core(points: DataFrame, plan: PartitionPlan) -> DataFrame:
    return route(points, plan, 1.0, "none")


def route_support(points: DataFrame, plan: PartitionPlan, r: float, support: str = "box") -> DataFrame:
    return route(points, plan, r, support).filter(F.col("role") == SUPPORT)
