"""Measures of a run: times, comparisons, balance, replication, plan quality, accuracy."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import OutlierParams
from ..plans.model import PartitionPlan


@dataclass
class StageClock:
    """Wall seconds by stage name."""

    seconds: dict[str, float] = field(default_factory=dict)

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began

    @property
    def total(self) -> float:
        return sum(self.seconds.values())


def drain(df: DataFrame) -> None:
    """Run a plan to its end without keeping rows."""
    df.write.format("noop").mode("overwrite").save()


def replication(routed: DataFrame) -> DataFrame:
    """``n_core, n_support, factor`` of routed rows (points, weights included)."""
    core = F.sum(F.when(F.col("role") == 0, F.col("weight")).otherwise(0))
    support = F.sum(F.when(F.col("role") == 1, F.col("weight")).otherwise(0))
    return routed.agg(core.alias("n_core"), support.alias("n_support")).withColumn("factor", (F.col("n_core") + F.col("n_support")) / F.col("n_core"))


def points_per_part(routed: DataFrame) -> DataFrame:
    return routed.groupBy("part_id").agg(
        F.sum(F.when(F.col("role") == 0, F.col("weight")).otherwise(0)).alias("n_core"),
        F.sum(F.when(F.col("role") == 1, F.col("weight")).otherwise(0)).alias("n_support"),
    )


def communication(routed: DataFrame) -> DataFrame:
    """``rows, bytes`` that the one exchange moves (fixed-width rows: part, slot, role, id, coordinates, weight)."""
    width = 8 * (2 + sum(c[0] == "c" and c[1:].isdigit() for c in routed.columns)) + 9
    return routed.agg(F.count(F.lit(1)).alias("rows"), (F.count(F.lit(1)) * width).alias("bytes"))


def part_stats(found: DataFrame) -> DataFrame:
    """Counter rows of a detection run (see ``detect_partitioned``)."""
    return found.filter("kind = 'stat'").select("part_id", "slot", "algo", "n_core", "n_support", "comparisons", "indexed", "pruned_in", "pruned_out", "undecided", "seconds")


def balance(stats: DataFrame, plan: PartitionPlan) -> DataFrame:
    """Per quantity (points, modelled cost, comparisons, seconds) the sums of the most and least loaded and of
    the mean slot. Slots without a part count as zero."""
    spark = stats.sparkSession
    cost = spark.createDataFrame([(x.part_id, float(x.cost)) for x in plan.parts], "part_id int, cost double")
    slots = spark.range(plan.slots).select(F.col("id").cast("int").alias("slot"))
    by_slot = stats.join(F.broadcast(cost), "part_id").groupBy("slot").agg(
        F.sum(F.col("n_core") + F.col("n_support")).cast("double").alias("points"),
        F.sum("cost").alias("cost"),
        F.sum("comparisons").cast("double").alias("comparisons"),
        F.sum("seconds").alias("seconds"),
    )
    names = ("points", "cost", "comparisons", "seconds")
    full = slots.join(by_slot, "slot", "left").na.fill(0.0)
    long = full.select("slot", F.explode(F.create_map(*[x for n in names for x in (F.lit(n), F.col(n))])).alias("quantity", "value"))
    return long.groupBy("quantity").agg(F.max("value").alias("most"), F.min("value").alias("least"), F.avg("value").alias("mean")).withColumn(
        "max_over_mean", F.when(F.col("mean") > 0, F.col("most") / F.col("mean")).otherwise(1.0)
    )


def model_error(stats: DataFrame, plan: PartitionPlan) -> DataFrame:
    """Per part the modelled cost beside the counted work, with ranks."""
    spark = stats.sparkSession
    cost = spark.createDataFrame([(x.part_id, float(x.cost), float(plan.density(x))) for x in plan.parts], "part_id int, cost double, density double")
    work = (F.col("comparisons") + F.col("indexed")).cast("double")
    return stats.join(F.broadcast(cost), "part_id").select("part_id", "algo", "density", "cost", work.alias("work"))


def rank_correlation(pairs: DataFrame, a: str, b: str) -> float:
    """Spearman correlation of two columns of a part-level table (ties get their mean rank)."""
    rows = pairs.select(a, b).toPandas()
    return float(rows[a].rank().corr(rows[b].rank())) if len(rows) > 1 else 1.0


def regret(work: dict[str, dict[int, float]], plan: PartitionPlan) -> float:
    """Work of the chosen detectors over the work of the best ones. ``work``: detector -> part -> measured work."""
    chosen = sum(work[x.algo].get(x.part_id, 0.0) for x in plan.parts)
    best = sum(min(w.get(x.part_id, 0.0) for w in work.values()) for x in plan.parts)
    return chosen / best if best else 1.0


def accuracy(found: DataFrame, expected: DataFrame) -> DataFrame:
    """``missing, extra, precision, recall`` of two sets of ids; both are 1 unless something is wrong."""
    a, b = found.select("id").withColumn("_f", F.lit(1)), expected.select("id").withColumn("_e", F.lit(1))
    both = a.join(b, "id", "full")
    return both.agg(
        F.count(F.when(F.col("_f").isNull(), 1)).alias("missing"),
        F.count(F.when(F.col("_e").isNull(), 1)).alias("extra"),
        (F.count(F.when(F.col("_f").isNotNull() & F.col("_e").isNotNull(), 1)) / F.greatest(F.count("_f"), F.lit(1))).alias("precision"),
        (F.count(F.when(F.col("_f").isNotNull() & F.col("_e").isNotNull(), 1)) / F.greatest(F.count("_e"), F.lit(1))).alias("recall"),
    )


def exchanges(df: DataFrame) -> int:
    """Shuffles of a plan: exchange nodes that are not broadcasts."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return sum("Exchange" in line and "BroadcastExchange" not in line and "ReusedExchange" not in line for line in plan.split("\n"))


def plan_quality(plan: PartitionPlan, p: OutlierParams) -> dict[str, float]:
    from ..plans.algorithms import plan_cost, plan_makespan

    sizes = [(b - a) for x in plan.parts for a, b in zip(x.blo, x.bhi)]
    density = [plan.density(x) for x in plan.parts]
    return {
        "parts": len(plan),
        "plan_cost_max_part": plan_cost(plan),
        "plan_cost_makespan": plan_makespan(plan),
        "density_least": min(density),
        "density_most": max(density),
        "longest_side_buckets": max(sizes),
        "scan_parts": sum(x.algo == "scan" for x in plan.parts),
        "cell_parts": sum(x.algo == "cell" for x in plan.parts),
        "planning_seconds": plan.seconds,
    }
