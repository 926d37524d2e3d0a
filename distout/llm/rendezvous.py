"""Rendezvous hashing of stable record keys over weighted shards (DataFrame functions only).

Every (key, shard) pair has a pseudo-random draw u in (0, 1) from XXH64; a key goes to the shard
with the smallest -ln(u) / weight. The choice depends on the key and the shard list alone, so a
new shard only takes rows into itself and a removed one only gives its own rows away.

``slots`` numbers the rows of each shard from 0 without gaps: rows are dealt into ``SLOT_BUCKETS``
hash buckets per shard, numbered inside a bucket by a window, and shifted by the bucket's offset,
a running sum over at most shards x SLOT_BUCKETS counts (a fixed bound, so it is broadcast).
Equal rows are counted before they are dealt, so a record repeated any number of times is one row
in the window; it is spread again afterwards in chunks.

Edges: a null key is a key like any other (its own hash); null text has size 1 and the CRC of no
bytes; repeated rows take the same shard and neighbouring slots; ties in a draw go to the lower
shard; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SLOT_BUCKETS = 256
#: Equal records per generated chunk.
REPEAT_CHUNK = 4096


def draw(key: Column, shard: int) -> Column:
    """A number in (0, 1) from 53 bits of the pair's hash."""
    bits = F.shiftrightunsigned(F.xxhash64(F.lit(shard), key), 11)
    return (bits.cast("double") + F.lit(0.5)) * F.lit(2.0**-53)


def shard_of(key: Column, weights: Mapping[int, float]) -> Column:
    """The shard (int) that wins ``key``; shards of weight 0 or less never win."""
    live = {s: float(w) for s, w in sorted(weights.items()) if w > 0}
    if not live:
        raise ValueError("no shard has a positive weight")
    costs = [F.struct((-F.ln(draw(key, s)) / F.lit(w)).alias("cost"), F.lit(s).alias("shard")) for s, w in live.items()]
    return (F.least(*costs) if len(costs) > 1 else costs[0])["shard"]


def assign(df: DataFrame, key: str, weights: Mapping[int, float], out: str = "shard") -> DataFrame:
    """``df`` with a shard column; no shuffle."""
    return df.withColumn(out, shard_of(F.col(key), weights))


def slots(records: DataFrame, shard: str = "shard", order: list[str] | None = None, buckets: int = SLOT_BUCKETS) -> DataFrame:
    """``records`` with ``slot`` (long), gapless from 0 in each shard."""
    columns = records.columns
    order = order or [c for c in columns if c != shard]
    counted = records.groupBy(*columns).agg(F.count(F.lit(1)).alias("_copies"))
    counted = counted.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(buckets)).cast("int"))
    totals = counted.groupBy(shard, "_bucket").agg(F.sum("_copies").alias("_rows"))
    earlier = Window.partitionBy(shard).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select(shard, "_bucket", F.coalesce(F.sum("_rows").over(earlier), F.lit(0)).alias("_offset"))
    within = Window.partitionBy(shard, "_bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    placed = counted.withColumn("_before", F.coalesce(F.sum("_copies").over(within), F.lit(0)))
    placed = placed.join(F.broadcast(offsets), [shard, "_bucket"])
    first = F.col("_offset") + F.col("_before")
    single = placed.filter("_copies = 1").select(*columns, first.alias("slot"))
    chunks = placed.filter("_copies > 1").select(
        *columns, first.alias("_first"), "_copies", F.explode(F.sequence(F.lit(0), F.col("_copies") - 1, F.lit(REPEAT_CHUNK))).alias("_at")
    )
    last = F.least(F.col("_at") + REPEAT_CHUNK, F.col("_copies")) - 1
    many = chunks.repartition("_first", "_at").select(*columns, F.col("_first"), F.explode(F.sequence("_at", last)).alias("_k"))
    return single.unionByName(many.select(*columns, (F.col("_first") + F.col("_k")).alias("slot")))


def shard_report(sharded: DataFrame, shard: str = "shard", size: str = "size") -> DataFrame:
    """Rows and bytes per shard."""
    return sharded.groupBy(shard).agg(F.count(F.lit(1)).alias("rows"), F.sum(size).alias("bytes"))


def moved(df: DataFrame, key: str, before: Mapping[int, float], after: Mapping[int, float]) -> DataFrame:
    """Rows that change shard between two shard lists, counted by (from, to)."""
    pair = df.select(shard_of(F.col(key), before).alias("from_shard"), shard_of(F.col(key), after).alias("to_shard"))
    return pair.filter("from_shard <> to_shard").groupBy("from_shard", "to_shard").agg(F.count(F.lit(1)).alias("rows"))


def digest_columns(docs: DataFrame, shards: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Id, size and CRC of every whole text with its shard and the shard it would have with one more."""
    raw = F.coalesce(F.encode(F.col(text_col), "UTF-8"), F.lit(b""))
    now = dict.fromkeys(range(shards), 1.0)
    grown = now | {shards: 1.0}
    out = docs.select(F.col(id_col), (F.length(raw) + 1).cast("long").alias("size"), F.crc32(raw).alias("text_crc32"))
    return out.withColumn("shard", shard_of(F.col(id_col), now)).withColumn("grown_shard", shard_of(F.col(id_col), grown))
