"""Adapters that give every point set the same shape: ``id, c0 .. c{d-1}, weight``.

Weighted sets collapse coincident points first (their ``id`` is the least one there), which keeps a
hot place from meeting itself quadratically. Coordinates are doubles; a null, NaN or infinite one is an error or
dropped, as asked. Only the columns named here are read.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import coordinates


def utc_micros(ts: Column) -> Column:
    """Microseconds since 1970 of a timestamp without time zone, whatever the session's zone."""
    day = F.datediff(F.to_date(ts), F.lit("1970-01-01").cast("date")).cast("long")
    second = (F.extract(F.lit("SECOND"), ts) * 1_000_000).cast("long")
    return day * 86_400_000_000 + F.hour(ts).cast("long") * 3_600_000_000 + F.minute(ts).cast("long") * 60_000_000 + second


def make_points(df: DataFrame, features: list[Column], id_expr: Column | None = None, on_invalid: str = "error") -> DataFrame:
    """Canonical points from feature expressions. Without an id, coincident points are collapsed."""
    named = [f.cast("double").alias(f"c{i}") for i, f in enumerate(features)]
    names = [f"c{i}" for i in range(len(features))]
    points = df.select(*([id_expr.cast("long").alias("id")] if id_expr is not None else []), *named)
    bad = reduce(lambda a, b: a | b, [F.col(c).isNull() | F.isnan(c) | (F.abs(c) == float("inf")) for c in names])
    if on_invalid == "drop":
        points = points.filter(~bad)
    elif on_invalid == "error":
        first = F.when(bad, F.raise_error(F.lit("a coordinate is null, NaN or infinite")).cast("double")).otherwise(F.col("c0"))
        points = points.withColumn("c0", first)
    else:
        raise ValueError("on_invalid is 'error' or 'drop'")
    if id_expr is not None:
        return points.withColumn("weight", F.lit(1).cast("long"))
    return collapse(points)


def collapse(points: DataFrame) -> DataFrame:
    """One row per place; ``weight`` counts the points there, ``id`` is a hash of the place."""
    names = coordinates(points.columns)
    weight = F.sum("weight") if "weight" in points.columns else F.count(F.lit(1))
    return points.groupBy(*names).agg(weight.cast("long").alias("weight")).select(F.xxhash64(*names).alias("id"), *names, "weight")


@dataclass(frozen=True)
class PointSet:
    """A point set on one of the given tables: features, optional id, and the same as DuckDB SQL."""

    table: str
    d: int
    features: Callable[[], list[Column]]
    id_expr: Callable[[], Column] | None
    sql_features: tuple[str, ...]
    sql_id: str | None

    def load(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        raw = spark.read.parquet(f"{sf_dir}/{self.table}.parquet")
        return make_points(raw, self.features(), self.id_expr() if self.id_expr else None)

    @property
    def weighted(self) -> bool:
        return self.id_expr is None

    def sql(self) -> str:
        """DuckDB subquery with the canonical columns (weighted sets without an id)."""
        features = ", ".join(f"CAST({f} AS DOUBLE) AS c{i}" for i, f in enumerate(self.sql_features))
        names = ", ".join(f"c{i}" for i in range(self.d))
        if self.weighted:
            return f"SELECT {names}, count(*) AS weight FROM (SELECT {features} FROM {self.table}) GROUP BY {names}"
        return f"SELECT {self.sql_id} AS id, {features}, 1 AS weight FROM {self.table}"


def _c(name: str) -> Column:
    return F.col(name)


def _days(name: str) -> Column:
    return F.datediff(F.to_date(_c(name)), F.lit("1995-01-01").cast("date"))


SETS: dict[str, PointSet] = {
    "ev": PointSet(
        "events", 2, lambda: [utc_micros(_c("ts")) / F.lit(3600000000.0) - F.lit(473352.0), _c("value")], lambda: _c("event_id"),
        ("epoch_us(ts) / 3600000000.0 - 473352.0", "value"), "event_id",
    ),
    "or": PointSet(
        "orders", 2, lambda: [_days("o_orderdate"), _c("o_totalprice") / 1000], lambda: _c("o_orderkey"),
        ("date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))", "o_totalprice / 1000"), "o_orderkey",
    ),
    "li": PointSet("lineitem", 2, lambda: [_c("l_quantity"), _c("l_extendedprice") / 1000], None, ("l_quantity", "l_extendedprice / 1000"), None),
    "li3": PointSet(
        "lineitem", 3, lambda: [_c("l_quantity"), _c("l_extendedprice") / 1000, _c("l_discount") * 100], None,
        ("l_quantity", "l_extendedprice / 1000", "l_discount * 100"), None,
    ),
    "do": PointSet(
        "documents", 2, lambda: [_c("n_chars") / 100, (F.length("text") - F.length(F.replace(_c("text"), F.lit(" "), F.lit("")))) / 100], None,
        ("n_chars / 100", "(length(text) - length(replace(text, ' ', ''))) / 100"), None,
    ),
    "cu1": PointSet("customer", 1, lambda: [_c("c_acctbal")], lambda: _c("c_custkey"), ("c_acctbal",), "c_custkey"),
    "cu": PointSet("customer", 2, lambda: [_c("c_nationkey"), _c("c_acctbal") / 100], lambda: _c("c_custkey"), ("c_nationkey", "c_acctbal / 100"), "c_custkey"),
    "su": PointSet("supplier", 2, lambda: [_c("s_nationkey"), _c("s_acctbal") / 100], lambda: _c("s_suppkey"), ("s_nationkey", "s_acctbal / 100"), "s_suppkey"),
    "pa": PointSet("part", 2, lambda: [_c("p_size"), _c("p_retailprice") / 2], None, ("p_size", "p_retailprice / 2"), None),
    "pg": PointSet(
        "pages", 2, lambda: [F.length("html") / 100, F.length("html") - F.length(F.replace(_c("html"), F.lit("<"), F.lit("")))], lambda: _c("page_id"),
        ("length(html) / 100", "length(html) - length(replace(html, '<', ''))"), "page_id",
    ),
    "co": PointSet(
        "conversations", 2, lambda: [_c("turn"), F.length("text") / 10], lambda: _c("conv_id") * 1000 + _c("turn"),
        ("turn", "length(text) / 10"), "conv_id * 1000 + turn",
    ),
    "em": PointSet(
        "embeddings", 64, lambda: [F.element_at("embedding", i + 1) for i in range(64)], lambda: _c("vec_id"),
        tuple(f"embedding[{i + 1}]" for i in range(64)), "vec_id",
    ),
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return SETS[name].load(spark, sf_dir)


def read_points(spark: SparkSession, path: str, fmt: str, features: list[str], id_col: str | None = None, on_invalid: str = "error", **options) -> DataFrame:
    """Points from any file source (parquet, csv, json, orc, ...) or, with ``fmt='table'``, a table. ``features``
    are SQL expressions."""
    raw = spark.table(path) if fmt == "table" else spark.read.format(fmt).options(**options).load(path)
    return make_points(raw, [F.expr(f) for f in features], F.col(id_col) if id_col else None, on_invalid)


def write_outliers(outliers: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    writer = outliers.write.mode(mode).format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


# Data tools of the experiments ------------------------------------------------


def distort(points: DataFrame, copies: int = 3, scale: float = 1.0, seed: int = 1) -> DataFrame:
    """Every point and ``copies`` jittered copies of it, deterministic in (id, copy, dimension)."""
    names = coordinates(points.columns)
    spread = points.withColumn("_copy", F.explode(F.sequence(F.lit(0), F.lit(copies))))
    jitter = lambda i: (F.pmod(F.xxhash64(F.lit(seed), "id", "_copy", F.lit(i)), F.lit(1 << 20)) / float(1 << 20) - 0.5) * (2 * scale)
    moved = [F.when(F.col("_copy") == 0, F.col(c)).otherwise(F.col(c) + jitter(i)).alias(c) for i, c in enumerate(names)]
    return spread.select((F.col("id") * (copies + 1) + F.col("_copy")).alias("id"), *moved, "weight")


def rescale_to_area(points: DataFrame, area: float, lo: list[float], extent: list[float]) -> DataFrame:
    """Map the box ``lo .. lo + extent`` onto a square of the given area."""
    side = area ** (1 / len(lo))
    names = coordinates(points.columns)
    return points.select("id", *[((F.col(c) - a) / e * side).alias(c) for c, a, e in zip(names, lo, extent)], "weight")


def equal_size_segments(points: DataFrame, n: int, by: str = "c1") -> DataFrame:
    """``segment`` 1..n of equal counts along a coordinate, ties by id; the first ones hold one more where n does not divide
    the count. Ranges of the sorted order are counted, and each cut is looked up by its exact rank in the one range that holds it."""
    ranged = points.select(F.col(by).alias("_by"), "id").repartitionByRange("_by", "id")
    at = F.struct("_by", "id")
    ranges = ranged.groupBy(F.spark_partition_id().alias("_p")).agg(F.count(F.lit(1)).alias("n"), F.min(at).alias("lo"), F.max(at).alias("hi"))
    held = sorted(ranges.collect(), key=lambda r: (r["lo"]["_by"], r["lo"]["id"]))  # a row per partition
    size, rest = divmod(sum(r["n"] for r in held), n)
    cuts = []
    for j in range(1, n):
        rank = j * size + min(j, rest)  # rows up to the cut
        for r in held:
            if 0 < rank <= r["n"]:
                low, high = (F.struct(F.lit(r[x]["_by"]).alias("_by"), F.lit(r[x]["id"]).alias("id")) for x in ("lo", "hi"))
                some = ranged.filter((at >= low) & (at <= high)).orderBy("_by", "id").offset(rank - 1).limit(1)
                cuts.append(some.first())
                break
            rank -= r["n"]
    beyond = [((F.col(by) > c["_by"]) | ((F.col(by) == c["_by"]) & (F.col("id") > c["id"]))).cast("int") for c in cuts]
    return points.withColumn("segment", sum(beyond, F.lit(1)))


def nested_slices(points: DataFrame, by: Column, limits: list[float]) -> list[DataFrame]:
    """Growing subsets ``by < limit``."""
    return [points.filter(by < x) for x in limits]
