"""The two-pass baseline: parts judge their own points alone, then edge candidates are checked again."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import coordinates, within
from ..params import OutlierParams
from ..plans.model import PartitionPlan
from .neighbours import MAX_GRID_DIMS, cell_keys, spread_keys
from .route import CORE, route_core
from .single_pass import detect_partitioned


def own_part(plan: PartitionPlan):
    """The plan's part of a row; shares of heavy parts count on from the number of parts."""
    return F.pmod(F.col("part_id"), F.lit(len(plan))).cast("int")


def first_pass(points: DataFrame, plan: PartitionPlan, p: OutlierParams, fallback: str = "ring") -> DataFrame:
    """Local outliers with their exact local count, and whether an internal face is within r. Stat rows stay in."""
    found = detect_partitioned(route_core(points, plan), plan, p, fallback, exact=True)
    faces = plan.to_df(points.sparkSession).select(F.col("part_id").alias("_own"), "lo", "hi")
    gap = [F.least(F.col(c) - F.col("lo")[i], F.col("hi")[i] - F.col(c)) <= F.lit(p.r * (1 + 1e-9)) for i, c in enumerate(plan.grid.dims)]
    met = found.join(F.broadcast(faces), own_part(plan) == F.col("_own"))
    return met.withColumn("is_edge", reduce(lambda a, b: a | b, gap)).drop("_own", "lo", "hi")


def candidates(points: DataFrame, plan: PartitionPlan, p: OutlierParams, fallback: str = "ring") -> DataFrame:
    """``id, c.., weight, part_id, local_n`` of the local outliers that other parts might still refute."""
    names = coordinates(points.columns)
    found = first_pass(points, plan, p, fallback).filter("kind = 'outlier'")
    return found.filter("is_edge").select("id", *names, "weight", own_part(plan).alias("part_id"), "local_n")


def two_pass(points: DataFrame, plan: PartitionPlan, p: OutlierParams, fallback: str = "ring", found: DataFrame | None = None) -> DataFrame:
    """``id, c.., weight`` of the outliers. The second job joins edge candidates with the points of other parts
    on grid cells (a hash join; AQE broadcasts a small candidate side) and adds the counts.

    The result of the first pass is used twice: pass ``found`` (:func:`first_pass`, cached or written) to
    run it once."""
    names = coordinates(points.columns)
    if found is None:
        found = first_pass(points, plan, p, fallback)
    local = found.filter("kind = 'outlier'").select("id", *names, "weight", own_part(plan).alias("part_id"), "local_n", "is_edge")
    sure = local.filter("not is_edge").select("id", *names, "weight")
    edge = local.filter("is_edge")
    dims = names[:MAX_GRID_DIMS]
    keys = [f"k{i}" for i in range(len(dims))]
    core = route_core(points, plan).filter(F.col("role") == CORE)  # a shared-out part holds each point once per share
    owner = core.select(own_part(plan).alias("o_part"), *[F.col(c).alias(f"o_{c}") for c in names], F.col("weight").alias("o_weight"))
    others = owner.select("*", *[F.floor(F.col(f"o_{c}") / F.lit(float(p.r))).alias(k) for c, k in zip(dims, keys)])
    asked = spread_keys(edge.select("*", *cell_keys(dims, float(p.r))), keys)
    near = within([F.col(c) for c in names], [F.col(f"o_{c}") for c in names], p)
    met = asked.join(others, keys).filter((F.col("part_id") != F.col("o_part")) & near)
    foreign = met.groupBy("id").agg(F.sum("o_weight").alias("foreign_n"))
    refuted = edge.join(foreign, "id").filter(F.col("local_n") + F.col("foreign_n") >= p.others).select("id")
    return sure.unionByName(edge.select("id", *names, "weight").join(refuted, "id", "left_anti"))
