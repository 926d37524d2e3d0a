"""Tumbling, sliding and session windows over points: each closed window is judged by the batch operator.

Micro-batches are appended to a table in shared storage that is partitioned by window; once the watermark (greatest
event time less the allowed delay) passes a window's end, the window is judged, its result is written under its number,
it is recorded as judged, and its rows are dropped. Rows that come later are counted. Every write goes under the window's or
batch's own number and replaces what stood there, so a batch or a judgement that runs again after a stop
changes nothing: results can't double, and rows of a window that the same batch closed are not late.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions.geometry import coordinates
from ..operators.windowed import windowed_outliers
from ..params import OutlierParams
from ..sources.shared import drop_path, is_folder, path_exists


@dataclass(frozen=True)
class WindowConfig:
    hours: float = 24.0
    delay_hours: float = 0.0
    #: at the end of a bounded stream, judge the windows that are still open
    flush: bool = True
    #: a window begins every so many hours (a divisor of ``hours``); default: when the last one ends
    slide_hours: float | None = None

    @property
    def slide(self) -> float:
        return self.slide_hours or self.hours

    def end(self, w):
        return w * self.slide + self.hours


def window_of(hours: float):
    """Number of the tumbling window of a point whose c0 is event time in hours."""
    return F.floor(F.col("c0") / F.lit(hours))


def in_windows(points: DataFrame, cfg: WindowConfig) -> DataFrame:
    """``id, c.., weight, w``: a row per window that holds the point; window w begins at w times the slide."""
    last = window_of(cfg.slide)
    each = round(cfg.hours / cfg.slide)
    numbers = F.array(last) if each == 1 else F.sequence(last - (each - 1), last)
    return points.select("id", *coordinates(points.columns), "weight", F.explode(numbers).alias("w"))


def _replace(df: DataFrame, path: str, *by: str) -> None:
    """Write ``df`` by partition values; partitions that stand there are replaced, others stay."""
    df.write.option("partitionOverwriteMode", "dynamic").mode("overwrite").partitionBy(*by).parquet(path)


def _record(spark: SparkSession, path: str, batch: int, windows: list[int], greatest: float) -> None:
    rows = spark.createDataFrame([(w, greatest, batch) for w in windows], "w bigint, greatest double, batch bigint")
    _replace(rows.coalesce(1), path, "batch")


def stream_outliers(points: DataFrame, p: OutlierParams, folder: str, cfg: WindowConfig = WindowConfig()) -> DataFrame:
    """Run a bounded stream of canonical points (c0: event time in hours) to its end; returns ``w, id``.

    ``folder`` (shared by all executors) holds the buffered windows, the results, the record of judged windows
    and the checkpoint: a query started again on the same folder goes on where the last one stopped.
    """
    spark = points.sparkSession
    names = coordinates(points.columns)
    buffer, results, judged, late = (f"{folder}/{x}" for x in ("buffer", "results", "judged", "late"))
    shape = points.select("id", *names, "weight").schema
    buffered = StructType([*shape.fields, *StructType.fromDDL("w bigint, batch bigint").fields])
    closed_by: dict[int, int] = {}  # window -> batch that closed it
    greatest = float("-inf")
    if path_exists(spark, judged):
        for w, top, n in spark.read.schema("w bigint, greatest double, batch bigint").parquet(judged).collect():
            closed_by[w] = n
            greatest = max(greatest, top)
    if path_exists(spark, buffer):
        greatest = max(greatest, spark.read.schema(buffered).parquet(buffer).agg(F.max("c0")).first()[0] or greatest)

    def judge(until: float, number: int) -> None:
        rows = spark.read.schema(buffered).parquet(buffer)
        held = [int(r[0]) for r in rows.select("w").distinct().collect()]  # a row per open window
        fresh = sorted(w for w in held if cfg.end(w) <= until and w not in closed_by)
        if fresh:
            found = windowed_outliers(rows.filter(F.col("w").isin(fresh)), p)
            _replace(found.select("id", "w"), results, "w")
            known = [w for w, n in closed_by.items() if n == number]
            _record(spark, judged, number, sorted({*known, *fresh}), greatest)
            closed_by.update(dict.fromkeys(fresh, number))
        for w in held:
            if w in closed_by:
                drop_path(spark, f"{buffer}/w={w}")

    def batch(rows: DataFrame, number: int) -> None:
        nonlocal greatest
        rows = in_windows(rows, cfg)
        met = [int(r[0]) for r in rows.select("w").distinct().collect()]
        gone = [w for w in met if closed_by.get(w, number) < number]
        replayed = [w for w in met if closed_by.get(w) == number]  # this batch closed them before it was stopped
        if gone:
            missed = rows.filter(F.col("w").isin(gone)).agg(F.count(F.lit(1)).alias("late"))
            missed.write.mode("overwrite").parquet(f"{late}/batch={number}")
        rows = rows.filter(~F.col("w").isin([*gone, *replayed]))
        _replace(rows.withColumn("batch", F.lit(number).cast("long")), buffer, "w", "batch")
        last = rows.agg(F.max("c0")).first()[0]
        if last is not None:
            greatest = max(greatest, last)
        if greatest > float("-inf"):
            judge(greatest - cfg.delay_hours, number)

    query = points.writeStream.foreachBatch(batch).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    if cfg.flush and path_exists(spark, buffer):
        judge(float("inf"), -1)
    if not path_exists(spark, results):
        return spark.createDataFrame([], "w bigint, id bigint")
    return spark.read.schema("id bigint, w bigint").parquet(results).select("w", "id")


def session_outliers(points: DataFrame, p: OutlierParams, key: str, gap_hours: float) -> DataFrame:
    """``w, id``: outliers inside each session, a run of one key's points (c0: event time in hours) without a pause longer
    than ``gap_hours``. ``w`` numbers sessions by their first event's time and key."""
    from pyspark.sql import Window

    order = Window.partitionBy(key).orderBy("c0", "id")
    pause = F.col("c0") - F.lag("c0").over(order)
    begun = F.when(F.coalesce(pause, F.lit(float("inf"))) > gap_hours, F.col("c0"))
    start = F.last("_begun", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0))
    marked = points.withColumn("_begun", begun).withColumn("_begun", start)
    return windowed_outliers(marked.withColumn("w", F.xxhash64(key, "_begun")).drop("_begun", key), p)


def late_rows(spark: SparkSession, folder: str) -> int:
    """Rows that came after their window was judged."""
    if not path_exists(spark, f"{folder}/late"):
        return 0
    return spark.read.parquet(f"{folder}/late").agg(F.sum("late")).first()[0] or 0


def drift(events: DataFrame, ts: str, bucket, window: str = "1 day", delay: str = "1 hour") -> DataFrame:
    """Streaming bucket histogram per window, for deciding when to plan anew: ``window, bucket_id, n``."""
    return events.withWatermark(ts, delay).groupBy(F.window(ts, window), bucket.alias("bucket_id")).agg(F.count(F.lit(1)).alias("n"))


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of canonical points."""
    from ..sources.points import SETS, make_points

    path = f"{sf_dir}/events.parquet"
    stream = spark.readStream.schema(spark.read.parquet(path).schema)
    # a stream reads folders only, and its name filter looks at the names of files
    raw = stream.parquet(path) if is_folder(spark, path) else stream.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    s = SETS["ev"]
    return make_points(raw, s.features(), s.id_expr(), "drop")
