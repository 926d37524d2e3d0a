"""Neighbour counts and outliers by joins (no plan needed)."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ..functions.geometry import coordinates, within
from ..params import OutlierParams
from .kernels import ball_weights, ball_weights_below, nested_loops

#: Dimensions a grid join cuts; |x_i - y_i| never exceeds the distance, so any subset is sound.
MAX_GRID_DIMS = 3
#: Side of a tile of :func:`place_weights`, in radii.
TILE = 3.0


def cell_keys(names: list[str], side: float, prefix: str = "k") -> list[Column]:
    return [F.floor(F.col(c) / F.lit(side)).alias(f"{prefix}{i}") for i, c in enumerate(names)]


def spread_keys(df: DataFrame, keys: list[str], layers: int = 1) -> DataFrame:
    """Every row once per cell of the block of ``layers`` around its own."""
    for k in keys:
        around = F.sequence(F.col(k) - layers, F.col(k) + layers)
        df = df.select(*[c for c in df.columns if c != k], F.explode(around).alias(k))
    return df


def _pairs(left: DataFrame, right: DataFrame, p: OutlierParams, names: list[str], engine: str, by: Sequence[str] = ()) -> DataFrame:
    """Rows of ``left`` joined to those of ``right`` within r that share ``by``; right columns carry a prefix."""
    near = within([F.col(c) for c in names], [F.col(f"o_{c}") for c in names], p)
    renamed = right.select(*[F.col(c).alias(f"o_{c}") for c in names], F.col("weight").alias("o_weight"), *by)
    if engine == "brute":
        return left.join(renamed, near)
    dims = names[:MAX_GRID_DIMS]
    keys = [f"k{i}" for i in range(len(dims))]
    cells = [F.floor(F.col(f"o_{c}") / F.lit(float(p.r))).alias(k) for c, k in zip(dims, keys)]
    own = spread_keys(left.select("*", *cell_keys(dims, float(p.r))), keys)
    return own.join(renamed.select("*", *cells), [*by, *keys]).filter(near)


def place_weights(points: DataFrame, p: OutlierParams, by: Sequence[str] = (), below: int | None = None) -> DataFrame:
    """``by.., c.., n``: exact weight of the ball around every place, itself included, among the points that share ``by``.
    With ``below``: of the places whose ball holds less than that, which is all that is counted then.

    The points of a place become one weighted row before any exchange. A grid of tiles cuts up to three dimensions; a tile is
    sent its own places and those within r of it, and counts by :func:`kernels.ball_weights`, which compares only what lies by
    the edge of a ball. A task holds the places of one tile. In more dimensions places meet by the join of :func:`_pairs`."""
    names = coordinates(points.columns)
    places = points.groupBy(*by, *names).agg(F.sum("weight").cast("long").alias("weight"))
    if len(names) > MAX_GRID_DIMS:
        met = _pairs(places, places, p, names, "grid", by).groupBy(*by, *names).agg(F.sum("o_weight").alias("n"))
        return met if below is None else met.filter(F.col("n") < below)
    tile, reach = TILE * float(p.r), float(p.r) * (1 + 1e-9)
    at = [f"t{i}" for i in range(len(names))]
    own = [F.floor(F.col(c) / tile) for c in names]
    sent = places.withColumn("_own", F.array(*own))
    for c, t in zip(names, at):
        sent = sent.withColumn(t, F.explode(F.sequence(F.floor((F.col(c) - reach) / tile), F.floor((F.col(c) + reach) / tile))))
    sent = sent.withColumn("_core", F.col("_own") == F.array(*at)).drop("_own")
    schema = StructType([*[places.schema[c] for c in (*by, *names)], StructField("n", LongType())])

    def run(rows: pa.Table) -> pa.Table:
        rows = rows.combine_chunks()
        core = rows.column("_core").to_numpy()
        order = np.argsort(~core, kind="stable")
        xs = np.stack([rows.column(c).to_numpy()[order] for c in names], axis=1)
        ws, n_core = rows.column("weight").to_numpy()[order], int(core.sum())
        n = ball_weights(xs, ws, n_core, p) if below is None else ball_weights_below(xs, ws, n_core, p, below)
        counted = rows.filter(rows.column("_core")).select([*by, *names]).append_column("n", pa.array(n, pa.int64()))
        return counted if below is None else counted.filter(pa.array(n < below))

    return sent.groupBy(*by, *at).applyInArrow(run, schema)


def neighbour_counts(points: DataFrame, p: OutlierParams, engine: str = "grid") -> DataFrame:
    """``id, n_neighbours`` of every point, zeros included.

    'grid': places counted tile by tile (:func:`place_weights`), then joined to their points. 'brute': all pairs by a theta
    join, the oracle. A point is its own row's only non-neighbour: the ball's weight minus one (or minus none with
    ``count_self``).
    """
    names = coordinates(points.columns)
    own = 0 if p.count_self else 1
    if engine == "grid":
        return points.select("id", *names).join(place_weights(points, p), names).select("id", (F.col("n") - own).alias("n_neighbours"))
    points = points.select("id", *names, "weight")
    pairs = _pairs(points, points, p, names, engine)
    return pairs.groupBy("id").agg((F.sum("o_weight") - own).alias("n_neighbours"))


def distance_outliers(points: DataFrame, p: OutlierParams, engine: str = "grid") -> DataFrame:
    """Points with fewer than k neighbours, by counts of the places that a grid leaves open ('grid') or by nested loops over all places that stop at a
    place's k-th neighbour ('brute')."""
    names = coordinates(points.columns)
    if engine == "brute":
        few = block_loops(points, p, F.xxhash64(*names), 8)
    else:
        few = place_weights(points, p, below=p.others + 1).select(*names)
    return points.join(few, names, "left_semi")


def block_loops(points: DataFrame, p: OutlierParams, key: Column, groups: int) -> DataFrame:
    """``c..`` of the places whose points have fewer than k others. Places are dealt into groups by ``key``, and every group meets
    every group: ``groups``^2 blocks of nested loops. In a block a place stops when it has met k others there; a place of
    more than k points needs to meet nothing. Counts of places that never stopped add up to the exact count."""
    names = coordinates(points.columns)
    base = points.groupBy(*names).agg(F.sum("weight").cast("long").alias("weight")).withColumn("g", F.pmod(key, F.lit(groups)).cast("int"))
    every = base.withColumn("h", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    judged = every.filter(F.col("weight") <= p.others).select(F.col("g").alias("i"), F.col("h").alias("j"), F.lit(True).alias("mine"), *names, "weight")
    met = every.select(F.col("h").alias("i"), F.col("g").alias("j"), F.lit(False).alias("mine"), *names, "weight")
    schema = StructType([*[base.schema[c] for c in names], StructField("n", LongType())])

    def run(block: pa.Table) -> pa.Table:
        block = block.combine_chunks()
        mine = block.column("mine").to_numpy()
        xs = np.stack([block.column(c).to_numpy() for c in names], axis=1)
        other = np.random.default_rng(1).permutation(np.flatnonzero(~mine))
        n = nested_loops(xs[mine], xs[other], block.column("weight").to_numpy()[other], p, p.others + 1)
        return block.filter(block.column("mine")).select(names).append_column("n", pa.array(n, pa.int64()))

    blocks = judged.unionByName(met).groupBy("i", "j").applyInArrow(run, schema)
    return blocks.groupBy(*names).agg(F.sum("n").alias("n")).filter(F.col("n") - 1 < p.others).select(*names)


def few_neighbours(points: DataFrame, p: OutlierParams, k: int) -> DataFrame:
    """``id, n_neighbours`` of the points with fewer than ``k``."""
    names = coordinates(points.columns)
    own = 0 if p.count_self else 1
    few = place_weights(points, p, below=k + own)
    return points.select("id", *names).join(few, names).select("id", (F.col("n") - own).alias("n_neighbours"))


def top_isolated(points: DataFrame, p: OutlierParams, n: int) -> DataFrame:
    """The ``n`` points with fewest neighbours, ties by id.

    A point has no more neighbours than the 3^d block of r-wide cells around it holds. The emptiest blocks with ``n`` points in
    their middle cells bound the n-th fewest count, and only places that may lie below it are counted."""
    names = coordinates(points.columns)
    dims = names[:MAX_GRID_DIMS]
    keys = [f"k{i}" for i in range(len(dims))]
    cells = points.select(*cell_keys(dims, float(p.r)), "weight").groupBy(*keys).agg(F.sum("weight").alias("n"), F.count(F.lit(1)).alias("held"))
    marked = cells.select(*keys, *[F.col(k).alias(f"h{i}") for i, k in enumerate(keys)], "n", "held")
    own = [F.col(k) == F.col(f"h{i}") for i, k in enumerate(keys)]
    blocks = spread_keys(marked, keys).groupBy(*keys).agg(F.sum(F.when(reduce(lambda a, b: a & b, own), F.col("held"))).alias("held"), F.sum("n").alias("n"))
    emptiest = blocks.filter("held is not null").orderBy("n").limit(n).collect()  # a cell holds a point at least
    held = 0
    bound = 0
    for row in emptiest:
        held, bound = held + row["held"], row["n"]
        if held >= n:
            break
    return few_neighbours(points, p, bound + 1).orderBy("n_neighbours", "id").limit(n)


def range_count_1d(points: DataFrame, p: OutlierParams, tile: float | None = None) -> DataFrame:
    """Exact one-dimensional counts without a join of pairs: RANGE frames over tiles of the line, each with a copy of the places
    within r of it, so no task sorts the whole line.

    A frame's bounds are rounded sums, which at a gap of r may not agree with the rounded difference that decides. So frames sum
    what lies surely within r, as the difference of two running sums, and list the places within a hair of r, which are compared."""
    r = float(p.r)
    tile = tile or 64 * r
    places = points.groupBy("c0").agg(F.sum("weight").cast("long").alias("weight"))
    greatest = places.agg(F.max(F.abs("c0"))).first()[0] or 0.0
    # bounds are off by an ulp of the greatest coordinate at most
    hair = 1e-9 * r + 4 * float(np.spacing(greatest + r))
    inner, outer = max(r - hair, 0.0), r + hair
    first, last = F.floor((F.col("c0") - outer) / tile), F.floor((F.col("c0") + outer) / tile)
    spread = places.select("c0", "weight", F.floor(F.col("c0") / tile).alias("home"), F.explode(F.sequence(first, last)).alias("tile"))

    def frame(what: str, low: str, high: str) -> Column:
        return F.expr(f"{what} OVER (PARTITION BY tile ORDER BY c0 RANGE BETWEEN {low} AND {high})")

    place = "struct(c0 AS at, weight AS weight)"
    framed = spread.select(
        "*",
        frame("sum(weight)", "UNBOUNDED PRECEDING", f"{inner!r}D FOLLOWING").alias("upper"),
        F.coalesce(frame("sum(weight)", "UNBOUNDED PRECEDING", f"{inner!r}D PRECEDING"), F.lit(0)).alias("lower"),
        frame(f"collect_list({place})", f"{outer!r}D PRECEDING", f"{inner!r}D PRECEDING").alias("below"),
        frame(f"collect_list({place})", f"{inner!r}D FOLLOWING", f"{outer!r}D FOLLOWING").alias("above"),
    ).filter("home = tile")
    # 'upper' has met the places up to c0 + inner
    above = F.filter("above", lambda x: x["at"] > F.col("c0") + F.lit(inner))

    def met(found: Column) -> Column:
        near = F.filter(found, lambda x: within([F.col("c0")], [x["at"]], p))
        return F.aggregate(near, F.lit(0).cast("long"), lambda n, x: n + x["weight"])

    own = 0 if p.count_self else 1
    counted = framed.select("c0", (F.col("upper") - F.col("lower") + met(F.col("below")) + met(above) - own).alias("n_neighbours"))
    return points.select("id", "c0").join(counted, "c0").select("id", "n_neighbours")


def exact_support(routed_core: DataFrame, points: DataFrame, p: OutlierParams) -> DataFrame:
    """``part_id, id`` of the points outside a part within r of one of its core points (a measure, not a route).
    ``routed_core``: core rows with part_id."""
    names = coordinates(points.columns)
    dims = names[:MAX_GRID_DIMS]
    keys = [f"k{i}" for i in range(len(dims))]
    home = routed_core.select(F.col("id"), F.col("part_id").alias("home"))
    outside = points.join(home, "id").select("id", *names, "home", *cell_keys(dims, float(p.r)))
    core = routed_core.select(F.col("part_id"), *[F.col(c).alias(f"o_{c}") for c in names], *[F.floor(F.col(c) / F.lit(float(p.r))).alias(k) for c, k in zip(dims, keys)])
    near = within([F.col(c) for c in names], [F.col(f"o_{c}") for c in names], p)
    met = spread_keys(outside, keys).join(core, keys).filter(near & (F.col("home") != F.col("part_id")))
    return met.select("part_id", "id").distinct()


def knn_distance_top(points: DataFrame, p: OutlierParams, n: int) -> DataFrame:
    """The ``n`` points whose k-th nearest neighbour within r is farthest (those with fewer than k first)."""
    names = coordinates(points.columns)
    left = points.select("id", *names, "weight")
    right = points.select("id", *names, "weight")
    dims = names[:MAX_GRID_DIMS]
    keys = [f"k{i}" for i in range(len(dims))]
    renamed = right.select(F.col("id").alias("o_id"), *[F.col(c).alias(f"o_{c}") for c in names], *[F.floor(F.col(c) / F.lit(float(p.r))).alias(k) for c, k in zip(dims, keys)])
    own = spread_keys(left.select("*", *cell_keys(dims, float(p.r))), keys)
    gap = reduce(lambda a, b: a + b, [F.pow(F.col(c) - F.col(f"o_{c}"), F.lit(2)) for c in names])
    pairs = own.join(renamed, keys).filter((F.col("id") != F.col("o_id")) & within([F.col(c) for c in names], [F.col(f"o_{c}") for c in names], p))
    ranked = pairs.select("id", F.sqrt(gap).alias("distance")).withColumn("_at", F.row_number().over(Window.partitionBy("id").orderBy("distance")))
    kth = ranked.filter(F.col("_at") == p.k).select("id", "distance")
    return points.select("id").join(kth, "id", "left").orderBy(F.col("distance").desc_nulls_first(), "id").limit(n)


def core_points(points: DataFrame, eps: float, min_points: int) -> DataFrame:
    """``id, is_core`` as density clustering defines it (a point counts itself)."""
    names = coordinates(points.columns)
    few = place_weights(points, OutlierParams(eps, min_points), below=min_points).select(*names, F.lit(False).alias("is_core"))
    return points.select("id", *names).join(few, names, "left").select("id", F.coalesce("is_core", F.lit(True)).alias("is_core"))
