"""The cell detector as a relational plan: cell histogram, block sums, a join for what cells don't decide.

Everything stays in generated code and spills; points of decided cells are never compared.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import SHRINK, cell_side, coordinates, wide_layers, within
from ..params import OutlierParams
from .kernels import MAX_CELL_DIMS
from .neighbours import cell_keys, spread_keys


def _side(p: OutlierParams, d: int) -> float:
    if d > MAX_CELL_DIMS:
        raise ValueError(f"cells are hopeless beyond {MAX_CELL_DIMS} dimensions")
    return cell_side(p.r, d, p.metric) * SHRINK


def with_cells(points: DataFrame, p: OutlierParams) -> DataFrame:
    names = coordinates(points.columns)
    return points.select("*", *cell_keys(names, _side(p, len(names))))


def cell_counts(points: DataFrame, p: OutlierParams) -> DataFrame:
    """``k0.., n`` of the cells that hold points."""
    d = len(coordinates(points.columns))
    return with_cells(points, p).groupBy(*[f"k{i}" for i in range(d)]).agg(F.sum("weight").alias("n"))


def cell_verdicts(points: DataFrame, p: OutlierParams) -> DataFrame:
    """``k0.., n, n_block, n_wide, verdict`` ('in', 'out' or 'open') of every cell. Only cells are exchanged."""
    d = len(coordinates(points.columns))
    keys = [f"k{i}" for i in range(d)]
    counts = cell_counts(points, p)
    layers = wide_layers(p.r, d, p.metric)
    marked = counts.select(*keys, *[F.col(k).alias(f"h{i}") for i, k in enumerate(keys)], "n")
    ring = F.greatest(*[F.abs(F.col(f"k{i}") - F.col(f"h{i}")) for i in range(d)], F.lit(0))
    sums = (
        spread_keys(marked, keys, layers)
        .groupBy(*keys)
        .agg(F.sum(F.when(ring == 0, F.col("n"))).alias("n"), F.sum(F.when(ring <= 1, F.col("n"))).alias("n_block"), F.sum("n").alias("n_wide"))
        .filter("n is not null")
    )
    verdict = F.when(F.col("n_block") - 1 >= p.others, "in").when(F.col("n_wide") - 1 < p.others, "out").otherwise("open")
    return sums.withColumn("verdict", verdict)


def cell_relational(points: DataFrame, p: OutlierParams) -> DataFrame:
    """``id, c.., weight`` of the outliers."""
    names = coordinates(points.columns)
    d = len(names)
    keys = [f"k{i}" for i in range(d)]
    points = points.select("id", *names, "weight")
    judged = cell_verdicts(points, p).filter("verdict <> 'in'").select(*keys, "verdict")
    left = with_cells(points, p).join(judged, keys)
    out = left.filter("verdict = 'out'").select("id", *names, "weight")
    undecided = left.filter("verdict = 'open'").drop("verdict")
    asked = spread_keys(undecided, keys, wide_layers(p.r, d, p.metric))
    renamed = with_cells(points, p).select(*keys, *[F.col(c).alias(f"o_{c}") for c in names], F.col("weight").alias("o_weight"))
    near = within([F.col(c) for c in names], [F.col(f"o_{c}") for c in names], p)
    counts = asked.join(renamed, keys).filter(near).groupBy("id").agg((F.sum("o_weight") - 1).alias("n"))
    few = counts.filter(F.col("n") < p.others).select("id")
    return out.unionByName(undecided.select("id", *names, "weight").join(few, "id", "left_semi"))
