"""Outliers within event-time windows, random partitioning, and small relational helpers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import coordinates
from ..params import OutlierParams
from .neighbours import block_loops, place_weights


def windowed_outliers(points: DataFrame, p: OutlierParams, window_col: str = "w") -> DataFrame:
    """``w, id`` of the points with fewer than k neighbours in their own window."""
    names = coordinates(points.columns)
    points = points.select(F.col(window_col).alias("w"), "id", *names, "weight")
    few = place_weights(points, p, ["w"], p.others + 1).select("w", *names)
    return points.join(few, ["w", *names], "left_semi").select("w", "id")


def random_partition_outliers(points: DataFrame, p: OutlierParams, groups: int = 4, seed: int = 1) -> DataFrame:
    """The straw man: neighbours are spread over random groups, so every pair of groups must meet.

    Places travel 2 x groups times, and each of the groups^2 blocks is nested loops (:func:`block_loops`)."""
    names = coordinates(points.columns)
    few = block_loops(points, p, F.xxhash64(*names, F.lit(seed)), groups)
    return points.join(few, names, "left_semi")


def asof_nearest(events: DataFrame, reference: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """``events`` with the latest ``value`` of ``reference`` at or before each row, by key: one union and a window."""
    left = events.select("*", F.lit(None).cast(reference.schema[value].dataType).alias(value), F.lit(1).alias("_side"))
    right = reference.select(key, at, value, F.lit(0).alias("_side"))
    frame = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = left.unionByName(right, allowMissingColumns=True)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(frame)).filter("_side = 1").drop("_side")
