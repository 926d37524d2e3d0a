"""Connected components of a link table by alternating large-star and small-star steps.

Links stay distributed: every round is two grouped minima with joins, written to the shared
folder; the driver sees only a row count and a checksum per round. Hub nodes are safe: minima are
pre-aggregated before the shuffle and the joins carry no list of neighbours (AQE may split them).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_path, fresh_path


def _written(edges: DataFrame) -> tuple[DataFrame, str]:
    path = fresh_path(edges.sparkSession, "links")
    edges.write.parquet(path)
    return edges.sparkSession.read.schema(edges.schema).parquet(path), path


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)")).alias("h")).first()
    return row["n"], row["h"]


def _to_minimum(pairs: DataFrame, keep_larger: bool) -> DataFrame:
    """Link each node's neighbours (the larger ones, or all and itself) to the least of them."""
    least = pairs.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    joined = pairs.join(least, "u")
    if keep_larger:
        out = joined.filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
    return out.filter("u <> v").distinct()


def components(links: DataFrame, a: str, b: str, max_rounds: int = 100) -> DataFrame:
    """``node, component`` for every node of a link (``component``: the least node reachable).

    Null ends and self-links are ignored; repeated links count once; no links give no rows.
    """
    edges = links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).filter("u <> v").distinct()
    edges, path = _written(edges)
    state = _state(edges)
    for _ in range(max_rounds):
        if not state[0]:
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _to_minimum(both, keep_larger=True)
        small = _to_minimum(large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")), keep_larger=False)
        edges, new_path = _written(small)
        drop_path(links.sparkSession, path)  # its reader has been replaced
        path = new_path
        now = _state(edges)
        if now == state:
            break
        state = now
    else:
        raise RuntimeError(f"no fixed point after {max_rounds} rounds")
    roots = edges.select(F.col("v").alias("node")).distinct().withColumn("component", F.col("node"))
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)
