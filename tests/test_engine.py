"""Detection on Spark: exactness, invariants, worked examples, plan shape."""

from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from distout.functions.geometry import cell_side
from distout.operators import kernels, measures, neighbours, relational, stats
from distout.operators.route import route, route_core, route_support
from distout.operators.single_pass import detect, detect_partitioned, detecting, single_pass
from distout.operators.two_pass import candidates, two_pass
from distout.operators.windowed import asof_nearest, random_partition_outliers, windowed_outliers
from distout.params import OutlierParams
from distout.plans import partition
from distout.plans.algorithms import PlanConfig, make_plan, shard_heavy
from distout.plans.model import load_plan, save_plan
from distout.sources import points as pt
from tests.conftest import DATA, brute, canonical

P = OutlierParams(10.0, 4)


def ids(df):
    return sorted(r[0] for r in df.select("id").collect())


def grid16(points):
    grid = stats.bucket_grid(stats.bounds(points), (4, 4))
    return partition.equal_width(grid, None, (4, 4))


@pytest.fixture(scope="module")
def truth(ev):
    return ids(neighbours.distance_outliers(ev, P))


@pytest.mark.parametrize("name,sf,r,expected", [
    ("ev", "0.001", 20, 99), ("or", "0.01", 10, 6992), ("li", "0.001", 1.5, 203), ("li3", "0.001", 3.0, 167), ("do", "0.01", 2, 46),
    ("cu1", "0.01", 30, 57), ("cu", "0.01", 2, 254), ("su", "0.01", 8, 12), ("pa", "0.01", 2, 68), ("pg", "0.01", 3, 93), ("co", "0.01", 2, 163),
    ("em", "0.01", 1.2, 80),
])
def test_anchor_counts(spark, name, sf, r, expected):
    points = pt.load(spark, f"{DATA}/sf{sf}", name)
    found = detect(points, OutlierParams(float(r), 4))
    assert found.agg(F.sum("weight")).first()[0] == expected


def test_flagship_anchor(truth):
    assert len(truth) == 445


@pytest.mark.parametrize("cfg", [
    PlanConfig(s, d, fallback=f, m=m)
    for s, d, f, m in [
        ("equi_width", "scan", "ring", 7), ("equi_count", "cell", "part", 5), ("equi_cost", "cell", "ring", 23), ("multi_tactic", "multi", "part", 9),
        ("two_pass", "cell", "part", 16), ("two_pass", "scan", "ring", 9), ("equi_count_strips", "multi", "ring", 6),
    ]
])
def test_result_does_not_depend_on_the_plan(ev, truth, cfg):
    assert ids(detect(ev, P, cfg)) == truth


def test_result_does_not_depend_on_sample_layout_or_allocation(ev, truth):
    for cfg in (PlanConfig(rate=0.05, seed=3), PlanConfig(allocation="differencing", slots=5), PlanConfig(buckets=(20, 11), order="z", density_scale="log")):
        assert ids(detect(ev.repartition(3), P, cfg)) == truth
    assert ids(ev.transform(detecting(P, strategy="equi_cost"))) == truth
    assert ids(relational.cell_relational(ev, P)) == truth
    assert ids(random_partition_outliers(ev, P, 3)) == truth


def test_monotone_and_translation(spark, ev, truth):
    more = set(ids(detect(ev, OutlierParams(10.0, 6))))
    fewer = set(ids(detect(ev, OutlierParams(14.0, 4))))
    assert fewer <= set(truth) <= more
    moved = ev.select("id", (F.col("c1") + 1024).alias("c0"), (F.col("c0") - 512).alias("c1"), "weight")
    assert ids(detect(moved, P)) == truth


def test_support_is_needed_and_ordered(ev, truth):
    plan = grid16(ev)
    without = ids(single_pass(ev, plan, P, "none"))
    assert len(without) == 504 and len(set(without) - set(truth)) == 59
    pairs = {s: {tuple(r) for r in route_support(ev, plan, 10.0, s).select("part_id", "id").collect()} for s in ("box", "rounded")}
    exact = {tuple(r) for r in neighbours.exact_support(route_core(ev, plan), ev, P).collect()}
    assert (len(exact), len(pairs["rounded"]), len(pairs["box"])) == (871, 1183, 1188)
    assert exact <= pairs["rounded"] <= pairs["box"]
    assert candidates(ev, plan, P).count() == 133
    assert ids(two_pass(ev, plan, P)) == truth
    core = route_core(ev, plan)
    assert core.count() == core.select("id").distinct().count() == 10_000


def test_single_pass_has_one_shuffle(ev):
    plan = grid16(ev)
    assert measures.exchanges(detect_partitioned(route(ev, plan, 10.0), plan, P)) == 1


def test_scan_is_pruned(spark):
    raw = pt.load(spark, f"{DATA}/sf0.01", "ev")
    plan = raw._jdf.queryExecution().executedPlan().toString()
    assert "user_id" not in plan.split("ReadSchema")[1] and "props" not in plan.split("ReadSchema")[1]


def test_plan_round_trip(spark, ev, tmp_path):
    plan = make_plan(ev, P)
    save_plan(plan, spark, str(tmp_path / "plan"))
    assert load_plan(spark, str(tmp_path / "plan")).parts == plan.parts


# Worked examples and edges ----------------------------------------------------


def test_corner_point_helps_three_parts(spark):
    df = canonical(spark, [(0, 0), (100, 100), (50.5, 50.5)])
    plan = partition.equal_width(stats.bucket_grid(stats.bounds(df), (2, 2)), None, (2, 2))
    roles = route(df, plan, 1.0).filter("id = 2").groupBy("role").count().collect()
    assert {r["role"]: r["count"] for r in roles} == {0: 1, 1: 3}


def test_neighbour_across_a_face_rescues(spark):
    df = canonical(spark, [(0, 0), (100, 100), (49.8, 10), (50.2, 10)])
    plan = partition.equal_width(stats.bucket_grid(stats.bounds(df), (2, 2)), None, (2, 2))
    p = OutlierParams(1.0, 1)
    assert ids(single_pass(df, plan, p)) == [0, 1]
    assert ids(single_pass(df, plan, p, "none")) == [0, 1, 2, 3]


def test_cells_of_half_r_would_be_unsound(spark):
    # diagonal cells of side r/2, 1.2 r apart
    rows = [(0.01, 0.01), (0.01 + 1.2 / 2**0.5, 0.01 + 1.2 / 2**0.5)]
    got = kernels.cell_kernel(np.array(rows), np.ones(2, np.int64), 2, OutlierParams(1.0, 1))
    assert got.outlier.all() and cell_side(1.0, 2) < 0.5


@pytest.mark.parametrize("rows,r,k", [
    ([], 1, 1), ([(1, 1)], 1, 1), ([(1, 1)], 1, 0), ([(1, 1)] * 6, 1, 5), ([(1, 1)] * 6, 1, 6), ([(0, 0), (3, 4)], 5, 1), ([(0, 0), (3, 4.000001)], 5, 1),
    ([(x, y) for x in range(4) for y in range(4)], 1, 3),
])
def test_tiny_sets(spark, rows, r, k):
    df = canonical(spark, rows)
    p = OutlierParams(float(r), k)
    expected = brute(rows, r, k)
    for cfg in (PlanConfig(), PlanConfig("equi_width", "scan", m=4), PlanConfig("equi_cost", "cell", m=3), PlanConfig("two_pass", "cell", m=4)):
        assert ids(detect(df, p, cfg)) == expected
    if rows:
        assert ids(neighbours.distance_outliers(df, p)) == expected


@pytest.mark.parametrize("metric", ["l1", "l2", "linf"])
@pytest.mark.parametrize("d", [1, 2, 3])
def test_kernels_agree_with_brute_force(metric, d):
    rng = np.random.default_rng(d)
    xs = np.concatenate([rng.normal(0, 1, (150, d)), rng.uniform(-8, 8, (60, d)), np.round(rng.uniform(-4, 4, (40, d)))])
    ws = rng.integers(1, 3, len(xs))
    p = OutlierParams(0.9, 5, metric)
    gap = np.abs(xs[:, None] - xs[None])
    dist = {"l1": gap.sum(-1), "l2": np.sqrt((gap**2).sum(-1)), "linf": gap.max(-1)}[metric]
    n = (dist <= 0.9) @ ws - 1
    for kernel, more in ((kernels.scan_kernel, {}), (kernels.cell_kernel, {"fallback": "part"}), (kernels.cell_kernel, {"fallback": "ring", "exact": True})):
        got = kernel(xs, ws, 180, p, seed=4, **more)
        assert (got.outlier == (n[:180] < 5)).all()
    assert (got.count[got.outlier] == n[:180][got.outlier]).all()
    full = kernels.scan_kernel(xs, ws, 180, p, early_stop=False)
    assert (full.count == n[:180]).all() and full.counters.comparisons == 180 * (len(xs) - 1)


def test_early_stop_counts_single_visits():
    xs = np.random.default_rng(0).uniform(0, 10, (400, 2))
    p = OutlierParams(2.0, 3)
    rows = np.arange(400)
    count, comparisons = kernels.scan_rows(rows, xs, np.ones(400, np.int64), p, 5)
    rng = np.random.default_rng(5)
    order, start, total = rng.permutation(400), rng.integers(0, 400, 400), 0
    for i in rows:
        hits = 0
        for t in range(400):
            j = order[(start[i] + t) % 400]
            if j == i:
                continue
            total += 1
            hits += ((xs[i] - xs[j]) ** 2).sum() <= 4
            if hits == 3:
                break
        assert hits == count[i]
    assert comparisons == total


def test_count_self_and_invalid_values(spark):
    df = canonical(spark, [(0, 0), (0.5, 0), (9, 9)])
    assert ids(detect(df, OutlierParams(1.0, 2, count_self=True))) == ids(detect(df, OutlierParams(1.0, 1))) == [2]
    raw = spark.createDataFrame([(1, 1.0), (2, float("nan")), (3, None)], "k long, x double")
    assert pt.make_points(raw, [F.col("x")], F.col("k"), "drop").count() == 1
    with pytest.raises(Exception, match="null, NaN or infinite"):
        pt.make_points(raw, [F.col("x")], F.col("k")).collect()


def test_plugged_detector(ev, truth):
    kernels.register_detector("mine", kernels.cell_kernel, lambda n, v, p, d=2, **_: n)
    try:
        plan = grid16(ev)
        plan = plan.with_parts([type(x)(**{**x.__dict__, "algo": "mine"}) for x in plan.parts])
        assert ids(single_pass(ev, plan, P)) == truth
    finally:
        del kernels.DETECTORS["mine"]


def test_scan_model_against_counts():
    from distout.functions import cost as cm

    xs = np.random.default_rng(2).uniform(0, 1, (4000, 2)) * 200.0
    p = OutlierParams(5.0, 4)
    got = kernels.scan_kernel(xs, np.ones(4000, np.int64), 4000, p, 1)
    assert got.counters.comparisons == pytest.approx(cm.scan_cost(4000, 40_000, p), rel=0.08)


# Joins, windows, streams, SQL ------------------------------------------------------


def test_range_count_and_top(spark):
    cu = pt.load(spark, f"{DATA}/sf0.01", "cu1")
    p = OutlierParams(30.0, 4)
    a = {tuple(r) for r in neighbours.range_count_1d(cu, p).collect()}
    b = {tuple(r) for r in neighbours.neighbour_counts(cu, p).collect()}
    assert a == b
    top = neighbours.knn_distance_top(cu, OutlierParams(500.0, 3), 5).collect()
    assert len(top) == 5 and top == sorted(top, key=lambda r: (-(r["distance"] or 1e99), r["id"]))


def test_stream_equals_batch(spark, tmp_path):
    from distout.streaming.windows import event_stream, stream_outliers, window_of

    sf = f"{DATA}/sf0.001"
    p = OutlierParams(20.0, 4)
    got = {tuple(r) for r in stream_outliers(event_stream(spark, sf), p, f"file://{tmp_path}/s").collect()}
    batch = windowed_outliers(pt.load(spark, sf, "ev").withColumn("w", window_of(24.0)), p)
    assert got == {tuple(r) for r in batch.collect()} and got
    # started again on the same folder: nothing is judged twice, nothing is lost
    again = stream_outliers(event_stream(spark, sf), p, f"file://{tmp_path}/s").collect()
    assert sorted(tuple(r) for r in again) == sorted(got)


def test_late_rows_are_counted(spark, tmp_path):
    from distout.streaming.windows import WindowConfig, late_rows, stream_outliers

    src = str(tmp_path / "in")
    rows = [(0, 1.0, 1.0, 1), (1, 30.0, 1.0, 1)]
    schema = "id long, c0 double, c1 double, weight long"
    cfg = WindowConfig(flush=False)
    for n, part in enumerate((rows, [(2, 2.0, 1.0, 1), (3, 60.0, 1.0, 1)])):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(src)
        got = stream_outliers(spark.readStream.schema(schema).parquet(src), OutlierParams(5.0, 1), f"file://{tmp_path}/late", cfg)
        # row 2 belongs to a window that was judged already
        assert sorted(tuple(r) for r in got.collect()) == ([(0, 0)] if n == 0 else [(0, 0), (1, 1)])
    assert late_rows(spark, f"file://{tmp_path}/late") == 1


def test_a_stop_between_results_and_their_record(spark, tmp_path, monkeypatch):
    """Windows whose results were written but not recorded are judged again, together with later ones: nothing doubles."""
    from distout.streaming import windows as sw

    src, schema, p = str(tmp_path / "in"), "id long, c0 double, c1 double, weight long", OutlierParams(5.0, 1)
    folder = f"file://{tmp_path}/crash"
    parts = [[(0, 1.0, 1.0, 1), (1, 30.0, 1.0, 1)], [(2, 60.0, 1.0, 1), (4, 31.0, 50.0, 1)], [(3, 100.0, 1.0, 1), (5, 2.0, 2.0, 1)]]
    cfg = sw.WindowConfig(flush=False)
    record = sw._record

    def stopped(*args):
        raise RuntimeError("stop")

    for n, part in enumerate(parts):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(src)
        stream = spark.readStream.schema(schema).parquet(src)
        monkeypatch.setattr(sw, "_record", stopped if n == 1 else record)
        if n == 1:
            with pytest.raises(Exception, match="stop"):
                sw.stream_outliers(stream, p, folder, cfg)
        else:
            got = sorted(tuple(r) for r in sw.stream_outliers(stream, p, folder, cfg).collect())
    # batch 1 is replayed before batch 2; row 5 comes after its window was judged
    assert got == [(0, 0), (1, 1), (1, 4), (2, 2)]
    assert sw.late_rows(spark, folder) == 1


def test_sliding_windows_on_a_stream(spark, tmp_path):
    from distout.streaming.windows import WindowConfig, event_stream, in_windows, stream_outliers

    sf, p = f"{DATA}/sf0.001", OutlierParams(20.0, 4)
    cfg = WindowConfig(hours=48.0, slide_hours=24.0)
    got = {tuple(r) for r in stream_outliers(event_stream(spark, sf), p, f"file://{tmp_path}/s", cfg).collect()}
    rows = in_windows(pt.load(spark, sf, "ev"), cfg).toPandas()
    want = set()
    for w, g in rows.groupby("w"):
        assert ((g.c0 >= w * 24) & (g.c0 < w * 24 + 48)).all()
        x = g[["c0", "c1"]].to_numpy()
        near = ((x[:, None] - x[None]) ** 2).sum(axis=2) <= 400
        want |= {(int(w), int(i)) for i, n in zip(g.id, near.sum(axis=1) - 1) if n < 4}
    assert len(rows) == 2000 and got == want


def test_sessions(spark):
    from distout.streaming.windows import session_outliers

    rows = [(1, 0.0, 0.0, 1, "a"), (2, 0.5, 0.1, 1, "a"), (3, 5.0, 0.0, 1, "a"), (4, 0.2, 0.0, 1, "b")]
    df = spark.createDataFrame(rows, "id long, c0 double, c1 double, weight long, user string")
    got = sorted((r.w, r.id) for r in session_outliers(df, OutlierParams(1.0, 1), "user", 2.0).collect())
    assert len(got) == 2 and {i for _, i in got} == {3, 4}


def test_event_stream_reads_part_files(spark, tmp_path):
    from distout.streaming.windows import event_stream, stream_outliers, window_of

    sf, p = str(tmp_path / "sf"), OutlierParams(10.0, 4)
    spark.read.parquet(f"{DATA}/sf0.001/events.parquet").repartition(4).write.parquet(f"{sf}/events.parquet")
    want = {tuple(r) for r in windowed_outliers(pt.load(spark, sf, "ev").withColumn("w", window_of(24.0)), p).select("w", "id").collect()}
    got = {tuple(r) for r in stream_outliers(event_stream(spark, sf), p, f"file://{tmp_path}/s").collect()}
    assert got == want and want


def test_drift_histogram_streams(spark):
    from distout.streaming.windows import drift

    raw = spark.readStream.format("rate").load()
    out = drift(raw.select(F.col("timestamp").alias("ts"), F.col("value")), "ts", F.col("value") % 4)
    assert out.isStreaming and out.columns == ["window", "bucket_id", "n"]


def test_sql_surface(spark, ev, truth):
    from distout.sql import register, register_table_function

    register(spark, f"{DATA}/sf0.01", ["ev", "cu1"])
    assert sorted(r[0] for r in spark.sql("SELECT id FROM outliers_ev").collect()) == truth
    register_table_function(spark)
    route(ev, grid16(ev), 10.0).createOrReplaceTempView("routed_ev")
    got = spark.sql("SELECT id FROM distance_outliers_local(TABLE(SELECT part_id, role, id, c0, c1 FROM routed_ev) PARTITION BY (part_id), 10.0D, 4)").collect()
    assert sorted(r[0] for r in got) == truth


def test_readers_and_sink(spark, ev, tmp_path):
    some = ev.limit(50)
    for fmt in ("parquet", "csv", "json", "orc"):
        path = str(tmp_path / fmt)
        some.write.format(fmt).options(header=True).save(path)
        more = {"header": "true", "inferSchema": "true"} if fmt == "csv" else {}
        assert pt.read_points(spark, path, fmt, ["c0", "c1"], "id", **more).count() == 50
    pt.write_outliers(some, str(tmp_path / "out"), partition_by=["weight"])
    assert spark.read.parquet(str(tmp_path / "out")).count() == 50


def test_measures(spark, ev, truth):
    plan = make_plan(ev, P)
    found = detect_partitioned(route(ev, plan, 10.0), plan, P).cache()
    rows = {r["quantity"]: r for r in measures.balance(measures.part_stats(found), plan).collect()}
    assert set(rows) == {"points", "cost", "comparisons", "seconds"} and all(r["max_over_mean"] >= 1 for r in rows.values())
    expected = neighbours.distance_outliers(ev, P)
    assert tuple(measures.accuracy(found.filter("kind = 'outlier'"), expected).first()) == (0, 0, 1.0, 1.0)
    assert -1 <= measures.rank_correlation(measures.model_error(measures.part_stats(found), plan), "cost", "work") <= 1
    assert measures.regret({"scan": {0: 2.0}, "cell": {0: 1.0}}, plan.with_parts([type(plan.parts[0])(0, (0, 0), (1, 1), algo="scan")])) == 2.0
    assert measures.plan_quality(plan, P)["parts"] == len(plan)


def test_asof(spark):
    e = spark.createDataFrame([("a", 5), ("a", 1), ("b", 3)], "k string, t int")
    r = spark.createDataFrame([("a", 2, "x"), ("a", 5, "y")], "k string, t int, v string")
    got = {(x.k, x.t): x.v for x in asof_nearest(e, r, "k", "t", "v").collect()}
    assert got == {("a", 5): "y", ("a", 1): None, ("b", 3): None}


def test_distort_is_deterministic(ev):
    big = pt.distort(ev, 3, 1.0)
    assert big.count() == 40_000 and big.select("id").distinct().count() == 40_000
    assert big.filter("pmod(id, 4) = 0").count() == 10_000
    a, b = (pt.distort(ev, 1, 0.5).agg(F.sum("c0")).first()[0] for _ in range(2))
    assert a == pytest.approx(b)


def test_workload_trends(spark):
    from distout.workloads import run_workload

    rows = run_workload(spark, f"{DATA}/sf0.01", "w3a").toPandas()
    work = rows[rows.measure == "slot_comparisons_most"].set_index(["dataset", "strategy"]).value
    # on the skewed segment cost balancing beats count balancing beats equal widths
    assert work["ev_segment4", "equi_cost"] < work["ev_segment4", "equi_count"] < work["ev_segment4", "equi_width"]
    out = rows[rows.measure == "outliers"].groupby("dataset").value.unique()
    assert {k: list(v) for k, v in out.items()} == {"ev_segment1": [0], "ev_segment2": [0], "ev_segment3": [1], "ev_segment4": [445]}


def test_heavy_parts_are_shared_out(ev, truth):
    plan = make_plan(ev, P, PlanConfig("equi_width", "cell", m=4, t_max=900))
    assert max(x.shards for x in plan.parts) > 1
    routed = route(ev, plan, 10.0)
    assert routed.filter("role = 0").count() == 10_000
    assert ids(single_pass(ev, plan, P)) == truth


def test_a_hot_place_is_never_held(spark, ev, truth):
    """A place of a million rows, in a bucket that can't be cut: no task gets more than its part's bound."""
    from distout.operators.route import around
    from distout.operators.single_pass import heavy_parts

    hot = spark.range(1_000_000, 2_000_000, 1, 8).select("id", F.lit(5.0).alias("c0"), F.lit(480.0).alias("c1"), F.lit(1).cast("long").alias("weight"))
    both = ev.select("id", "c0", "c1", "weight").unionByName(hot)
    plan = make_plan(both, P, PlanConfig("equi_width", "cell", m=64, t_max=100_000))
    counts = both.select(plan.grid.bucket_id().alias("b")).groupBy("b").count().toPandas().set_index("b")["count"]
    owner = plan.lookup(0.0)[0]
    n = {x.part_id: 0 for x in plan.parts}
    for b, c in counts.items():
        n[int(owner[b])] += int(c)
    plan = shard_heavy(plan.with_parts([replace(x, n=n[x.part_id]) for x in plan.parts]), 100_000)
    heavy = [x.part_id for x in plan.parts if x.shards > 1]
    assert len(heavy) == 1
    got = ids(single_pass(both, plan, P))
    near_hot = {r.id for r in ev.filter("(c0 - 5) * (c0 - 5) + (c1 - 480) * (c1 - 480) <= 100").collect()}
    assert set(got) == set(truth) - near_hot and set(ids(heavy_parts(both, plan, P, heavy))) <= set(got)
    whole = plan.with_parts([replace(x, shards=1) for x in plan.parts])
    light = route(both, whole, 10.0).filter(~F.col("part_id").isin(heavy))
    assert light.groupBy("part_id").count().agg(F.max("count")).first()[0] <= 10_000
    places = pt.collapse(around(both, whole, 10.0, heavy).select("c0", "c1", "weight"))
    assert places.count() < 1_000 and places.agg(F.max("weight")).first()[0] == 1_000_000


def test_slots_and_parts_follow_the_data():
    from distout.plans.algorithms import sized

    small, large = sized(PlanConfig(), 1e4, 8), sized(PlanConfig(), 1e12, 4000)
    assert (small.slots, small.m) == (8, 16) and large.slots == 200_000 and large.m == 400_000
    assert sized(PlanConfig(m=5, slots=3), 1e12, 4000) == PlanConfig(m=5, slots=3)


def test_segments_by_exact_ranks(ev):
    from pyspark.sql import Window

    for n in (4, 7):
        cut = pt.equal_size_segments(ev, n).select("id", "segment")
        want = ev.select("id", F.ntile(n).over(Window.orderBy("c1", "id")).alias("want"))
        assert cut.join(want, "id").filter("segment <> want").count() == 0
    assert pt.equal_size_segments(ev.limit(0), 4).count() == 0


def test_two_pass_with_shared_out_parts(ev, truth):
    plan = make_plan(ev, P, PlanConfig("two_pass", "cell", m=4, t_max=900))
    assert max(x.shards for x in plan.parts) > 1
    assert ids(two_pass(ev, plan, P)) == truth
    whole = make_plan(ev, P, PlanConfig("two_pass", "cell", m=4))
    assert max(x.shards for x in whole.parts) == 1
    rows = [sorted(tuple(r) for r in candidates(ev, x, P).select("id", "part_id", "local_n").collect()) for x in (plan, whole)]
    assert rows[0] == rows[1]


def test_grouped_variant_and_summaries(ev, truth):
    from distout.operators.single_pass import detect_grouped

    plan = make_plan(ev, P)
    assert ids(detect_grouped(route(ev, plan, 10.0), plan, P)) == truth
    rows = stats.region_summaries(route_core(ev, plan)).collect()
    assert sum(r.n for r in rows) == 10_000
    got = measures.communication(route_core(ev, plan)).first()
    assert (got["rows"], got["bytes"]) == (10_000, 10_000 * 41)


def test_report(spark):
    from distout.workloads import SCHEMA, report

    rows = spark.createDataFrame([("w", "d", s, "scan", "work", v) for s, v in (("a", 1.0), ("b", 2.0))], SCHEMA)
    assert report(rows, "work").first().asDict() == {"workload": "w", "dataset": "d", "detector": "scan", "a": 1.0, "b": 2.0}
