"""The experiments, re-expressed on the given tables: each returns rows of measures.

Detectors run with the whole-part fallback here, as the published comparisons do; ``cell_ring`` rows beside
them show the ring fallback.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import cost as cm
from .operators import measures
from .operators.single_pass import detect_partitioned
from .operators.route import route
from .operators.two_pass import first_pass, two_pass
from .params import OutlierParams
from .plans.algorithms import PlanConfig, make_plan
from .sources import points as pt

SCHEMA = "workload string, dataset string, strategy string, detector string, measure string, value double"


def run_strategy(points: DataFrame, p: OutlierParams, cfg: PlanConfig, support: str = "box") -> dict[str, float]:
    """One measured run: stage seconds, counters, balance, replication, outliers."""
    clock = measures.StageClock()
    with clock.stage("preprocessing"):
        plan = make_plan(points, p, cfg)
    kind = "none" if cfg.strategy == "two_pass" else support
    routed = route(points, plan, p.r, kind)
    dealt = routed.repartitionById(plan.slots, F.col("slot"))
    with clock.stage("partitioning"):
        measures.drain(dealt)
    with clock.stage("processing"):
        if cfg.strategy == "two_pass":
            found = first_pass(points, plan, p, cfg.fallback).persist()
            outliers = two_pass(points, plan, p, cfg.fallback, found)
            total = outliers.agg(F.sum("weight")).first()[0] or 0
        else:
            found = detect_partitioned(routed, plan, p, cfg.fallback, cfg.seed).persist()
            total = found.filter("kind = 'outlier'").agg(F.sum("weight")).first()[0] or 0
    stats = measures.part_stats(found).toPandas()
    by_slot = stats.groupby("slot")[["comparisons", "seconds"]].sum().reindex(range(plan.slots), fill_value=0)
    cost_slot = [sum(x.cost for x in plan.parts if x.slot == s) for s in range(plan.slots)]
    out = {f"seconds_{k}": v for k, v in clock.seconds.items()} | {"seconds_total": clock.total, "outliers": float(total), "parts": float(len(plan))}
    for c in ("comparisons", "indexed", "pruned_in", "pruned_out", "undecided"):
        out[c] = float(stats[c].sum())
    out["work"] = out["comparisons"] + out["indexed"]
    out["replication"] = float((stats["n_core"].sum() + stats["n_support"].sum()) / max(1, stats["n_core"].sum()))
    out["slot_comparisons_most"] = float(by_slot["comparisons"].max())
    out["balance_comparisons"] = float(by_slot["comparisons"].max() / max(1e-9, by_slot["comparisons"].mean())) if len(stats) else 1.0
    out["balance_cost"] = float(max(cost_slot) / max(1e-9, sum(cost_slot) / len(cost_slot)))
    out["plan_cost"] = max((x.cost for x in plan.parts), default=0.0)
    found.unpersist()
    return out


def count_outliers(points: DataFrame, p: OutlierParams, cfg: PlanConfig) -> float:
    """The outliers of a run by the plan, the routes and the detectors of :func:`run_strategy`, which measures its stages besides."""
    plan = make_plan(points, p, cfg)
    if cfg.strategy == "two_pass":
        found = first_pass(points, plan, p, cfg.fallback).persist()
        total = two_pass(points, plan, p, cfg.fallback, found).agg(F.sum("weight")).first()[0]
        found.unpersist()
    else:
        found = detect_partitioned(route(points, plan, p.r), plan, p, cfg.fallback, cfg.seed)
        total = found.filter("kind = 'outlier'").agg(F.sum("weight")).first()[0]
    return float(total or 0)


#: Plans of the experiments that are more than a strategy's name. 'density_gap' joins buckets by the absolute gap of their
#: densities, chooses detectors by density regime alone, and deals parts by costs that include their support.
NAMED = {"density_gap": {"strategy": "density_cluster", "density_scale": "absolute", "chooser": "corollary", "support_cost": True}}


def _rows(name, dataset, strategy, detector, got):
    return [(name, dataset, strategy, detector, k, float(v)) for k, v in sorted(got.items())]


def _config(strategy: str, detector: str, **more) -> PlanConfig:
    fallback = "ring" if detector.endswith("_ring") else "part"
    named = NAMED.get(strategy, {"strategy": strategy})
    return PlanConfig(**named, detector=detector.removesuffix("_ring"), fallback=fallback, **more)


def _runs(spark, name, sets, p, runs, m=16, slots=8, measured=True, **more) -> DataFrame:
    """Runs of (strategy, detector) on every set, which is read once. Without ``measured`` outliers are all that is asked for: nothing
    is timed then, so the runs of a set share the cores instead of waiting for each other."""
    rows = []
    for dataset, points in sets.items():
        points = points.persist()
        cfgs = [_config(strategy, detector, m=m, slots=slots, **more) for strategy, detector in runs]
        if measured:
            got = [run_strategy(points, p, cfg) for cfg in cfgs]
        else:
            points.count()  # held before the runs ask for it together
            with ThreadPoolExecutor(len(cfgs)) as pool:
                each = [pool.submit(inheritable_thread_target(spark)(count_outliers), points, p, cfg) for cfg in cfgs]
                got = [{"outliers": x.result()} for x in each]
        for (strategy, detector), values in zip(runs, got):
            rows += _rows(name, dataset, strategy, detector, values)
        if measured:
            # ratio to equi_cost
            most = {run: values["slot_comparisons_most"] for run, values in zip(runs, got)}
            base = {detector: value for (strategy, detector), value in most.items() if strategy == "equi_cost"}
            rows += [(name, dataset, s, d, "relative_work", value / max(1.0, base[d])) for (s, d), value in most.items() if d in base]
        points.unpersist()
    return spark.createDataFrame(rows, SCHEMA)


def _compare(spark, name, sets, p, strategies, detectors, m=16, slots=8, **more) -> DataFrame:
    return _runs(spark, name, sets, p, [(s, d) for d in detectors for s in strategies], m, slots, **more)


def density_pair(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Equal sizes, areas 1:4."""
    return {f"or_A{a:g}": _rescaled(spark, sf_dir, a) for a in (5e4, 2e5)}


def _rescaled(spark, sf_dir, area):
    first = pt.load(spark, sf_dir, "or").filter("id < 10000")
    return pt.rescale_to_area(first, area, [0.0, 1.0], [2404.0, 499.0])


SWEEP = (2.5e4, 5e4, 7e4, 1e5, 2e5, 3.8e5, 5e5, 1e6)


def _segments(spark, sf_dir):
    cut = pt.equal_size_segments(pt.load(spark, sf_dir, "ev"), 4)
    return {f"ev_segment{i}": cut.filter(F.col("segment") == i).drop("segment") for i in range(1, 5)}


def _nested(spark, sf_dir):
    ev = pt.load(spark, sf_dir, "ev")
    return {f"ev_{d}d": x for d, x in zip((1, 7, 15, 30), pt.nested_slices(ev, F.col("c0"), [24.0, 168.0, 360.0, 720.0]))}


def _nested_places(spark, sf_dir):
    """lineitem by supplier nation 0, region 0, regions 0-1, all."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    placed = read("lineitem").join(read("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(read("nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    features = pt.SETS["li"].features()
    cuts = {"nation": F.col("n_nationkey") == 0, "region": F.col("n_regionkey") == 0, "two_regions": F.col("n_regionkey") <= 1, "all": F.lit(True)}
    return {f"li_{k}": pt.make_points(placed.filter(c), features) for k, c in cuts.items()}


ALL = ("two_pass", "equi_width", "equi_count", "equi_cost")


def w1(spark, sf_dir, **how):
    return _compare(spark, "w1", density_pair(spark, sf_dir), OutlierParams(5.0, 4), ("equi_width",), ("scan",), m=1, slots=1, **how)


def w2(spark, sf_dir, **how):
    sets = {f"or_A{a:g}": _rescaled(spark, sf_dir, a) for a in SWEEP}
    return _compare(spark, "w2", sets, OutlierParams(5.0, 4), ("equi_width",), ("scan", "cell", "cell_ring"), m=1, slots=1, **how)


def w3a(spark, sf_dir, **how):
    return _compare(spark, "w3a", _segments(spark, sf_dir), OutlierParams(10.0, 4), ALL, ("scan",), **how)


def w3b(spark, sf_dir, **how):
    return _compare(spark, "w3b", _segments(spark, sf_dir), OutlierParams(10.0, 4), ALL, ("cell",), **how)


def w4(spark, sf_dir, **how):
    one = _compare(spark, "w4_h1", _nested(spark, sf_dir), OutlierParams(3.0, 4), ALL, ("cell",), **how)
    return one.unionByName(_compare(spark, "w4_h2", _nested_places(spark, sf_dir), OutlierParams(0.5, 4), ALL, ("cell",), **how))


def w4_sizes(spark, sf_dirs: dict[str, str]):
    """Growth over scale factors (directories by name)."""
    sets = {k: pt.load(spark, d, "ev") for k, d in sf_dirs.items()}
    return _compare(spark, "w4_h3", sets, OutlierParams(10.0, 4), ALL, ("cell",))


TACTICS = (("equi_cost", "scan"), ("equi_cost", "cell"), ("multi_tactic", "multi"), ("multi_tactic", "multi_ring"), ("density_gap", "multi"))


def _multi(spark, name, sets, p, **how):
    return _runs(spark, name, sets, p, TACTICS, **how)


def w5(spark, sf_dir, **how):
    return _multi(spark, "w5", _segments(spark, sf_dir), OutlierParams(10.0, 4), **how)


def w6(spark, sf_dir, **how):
    return _multi(spark, "w6_h1", _nested(spark, sf_dir), OutlierParams(3.0, 4), **how)


def w7(spark, sf_dir, **how):
    big = {"ev_distorted": pt.distort(pt.load(spark, sf_dir, "ev"), 3, 1.0)}
    p = OutlierParams(3.0, 4)
    fixed = _compare(spark, "w7", big, p, ("two_pass", "equi_width", "equi_count"), ("cell",), 64, 16, **how)
    return fixed.unionByName(_compare(spark, "w7", big, p, ("multi_tactic",), ("multi", "multi_ring"), 64, 16, **how))


def w8(spark, sf_dir, **how):
    out = _multi(spark, "w8", {"do": pt.load(spark, sf_dir, "do")}, OutlierParams(2.0, 4), **how)
    return out.unionByName(_multi(spark, "w8", {"li": pt.load(spark, sf_dir, "li")}, OutlierParams(0.5, 4), **how))


def w9(spark, sf_dir, **how):
    """The raw projection: id, timestamp, two coordinates."""
    return _multi(spark, "w9", {"ev": pt.load(spark, sf_dir, "ev")}, OutlierParams(10.0, 4), **how)


def w10(spark, sf_dir, **how):
    one = _multi(spark, "w10", {"cu1": pt.load(spark, sf_dir, "cu1")}, OutlierParams(30.0, 4), **how)
    three = _multi(spark, "w10", {"li3": pt.load(spark, sf_dir, "li3")}, OutlierParams(1.5, 4), **how)
    high = _compare(spark, "w10", {"em": pt.load(spark, sf_dir, "em")}, OutlierParams(1.2, 4), ("equi_cost",), ("scan",), **how)
    return one.unionByName(three).unionByName(high)


WORKLOADS = {f.__name__: f for f in (w1, w2, w3a, w3b, w4, w5, w6, w7, w8, w9, w10)}


def run_workload(spark: SparkSession, sf_dir: str, name: str, measured: bool = True) -> DataFrame:
    """``workload, dataset, strategy, detector, measure, value``; without ``measured`` the measure 'outliers' alone."""
    return WORKLOADS[name](spark, sf_dir, measured=measured)


def ablation(spark: SparkSession, sf_dir: str, name: str, p: OutlierParams, rates=(1.0, 0.1)) -> DataFrame:
    """Allocation, support rule and sample rate around the multi-tactic plan."""
    points = pt.load(spark, sf_dir, name).persist()
    rows = []
    base = PlanConfig()
    for how in ("hash", "round_robin", "lpt", "differencing"):
        rows += _rows("ablation", name, f"allocation_{how}", "multi", run_strategy(points, p, replace(base, allocation=how)))
    for support in ("box", "rounded"):
        rows += _rows("ablation", name, f"support_{support}", "multi", run_strategy(points, p, base, support))
    for rate in rates:
        rows += _rows("ablation", name, f"rate_{rate:g}", "multi", run_strategy(points, p, replace(base, rate=rate)))
    for scale in ("absolute", "log", "regime"):
        rows += _rows("ablation", name, f"scale_{scale}", "multi", run_strategy(points, p, replace(base, density_scale=scale)))
    for order in ("row", "z"):
        rows += _rows("ablation", name, f"order_{order}", "multi", run_strategy(points, p, replace(base, order=order)))
    points.unpersist()
    return spark.createDataFrame(rows, SCHEMA)


def model_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scan comparisons counted on the density sweep beside the model, plain and capped."""
    p = OutlierParams(5.0, 4)
    rows = []
    for a in SWEEP:
        got = run_strategy(_rescaled(spark, sf_dir, a), p, PlanConfig("equi_width", "scan", m=1, slots=1, fallback="part"))
        n = 10000.0
        rows.append((a, cm.regime(n, a, p), got["comparisons"], cm.scan_cost(n, a, p), cm.scan_cost(n, a, p, capped=True), got["outliers"]))
    return spark.createDataFrame(rows, "area double, regime string, comparisons double, model double, capped double, outliers double")


def report(rows: DataFrame, measure: str) -> DataFrame:
    """One measure as a table: dataset and detector by strategy."""
    return rows.filter(F.col("measure") == measure).groupBy("workload", "dataset", "detector").pivot("strategy").agg(F.first("value"))
