"""SimHash near-duplicates by multi-index hashing.

Fingerprints: XXH64 (seed 42) of word shingles, bitwise majority. Equal fingerprints are one node
(grouped before any search, so copies cost nothing). Two nodes within ``RADIUS`` differing bits
differ in at most one bit in one of the two 32-bit segments, so:

* table: every node once per segment, under that segment's value;
* probes: the Hamming ball of radius 1 around each segment. A pair one bit apart in a segment is
  found from the side that has the bit set, so only set bits are cleared (17 probes on average);
* matches are verified on all 64 bits.

A segment value shared by more than ``HOT_BUCKET`` nodes would pair quadratically. Its nodes are
taken out of that index and enumerate the rest of the ball themselves: all fingerprints within the
radius that keep or differ in one bit of the segment, matched by the whole fingerprint (a unique
key) with all nodes. That is a fixed number of lookups a node, so the work stays linear; as a hot node meets its
whole ball that way, probes start from the other nodes only, and no link is lost.

Edges: null and wordless texts have fingerprint zero, linked like any other; repeated rows and ties
share a node and take the least id; null ids take part as rows, and a component of null ids alone
has a null id; an empty table gives an empty table; columns beside id and text are not read.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, per_batch, restore, with_computed
from .components import components

SEED = 42
SHINGLE_WORDS = 3
RADIUS = 3
#: Nodes under one segment value beyond which ball enumeration is cheaper than comparing.
HOT_BUCKET = 4096
_LOW = 0xFFFFFFFF


def fingerprint(text: str, shingle: int = SHINGLE_WORDS) -> int:
    """Signed 64-bit fingerprint. Words are runs of bytes outside 0x20 and 0x09-0x0D; A-Z are lowered."""
    words = text.encode().lower().split()
    if not words:
        return 0
    line = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    if len(words) <= shingle:
        hashes = np.array([digest(line, SEED)], np.uint64)
    else:
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        ends = np.cumsum(lengths + 1) - 1
        begins = (ends - lengths)[: len(words) - shingle + 1].tolist()
        stops = ends[shingle - 1 :].tolist()
        hashes = np.fromiter((digest(line[a:b], SEED) for a, b in zip(begins, stops)), np.uint64, len(stops))
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = np.packbits(ones * 2 > len(hashes), bitorder="little")
    return int(bits.view("<i8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE_WORDS) -> DataFrame:
    """``id_col, fp`` (long) of every whole text."""

    def run(texts):
        known: dict[str, int] = {}
        out = []
        for t in texts:
            if t not in known:
                known[t] = fingerprint(t, shingle)
            out.append(known[t])
        return [out]

    return per_batch(docs, text_col, [id_col], "fp bigint", run)


def distance(a: Column, b: Column) -> Column:
    return F.bit_count(a.bitwiseXOR(b))


def _segment(fp: Column, s: int) -> Column:
    return fp.bitwiseAND(F.lit(_LOW)) if s == 0 else F.shiftrightunsigned(fp, 32)


def _flips(s: int, least: int, most: int) -> str:
    """SQL array of all masks with ``least`` to ``most`` bits, all of them in segment ``s``."""
    masks = [sum(1 << i for i in c) for n in range(least, most + 1) for c in combinations(range(32 * s, 32 * s + 32), n)]
    return f"array({','.join(f'{m - (1 << 64) if m >> 63 else m}L' for m in masks)})"


def _ball(crowd: DataFrame, s: int, radius: int) -> DataFrame:
    """``x, fp`` for all fp within ``radius`` bits of x that differ in at most one bit of segment ``s``."""
    if radius == 0:
        return crowd.select("x", F.col("x").alias("fp")).limit(0)
    same = crowd.select("x", F.explode(F.expr(_flips(1 - s, 1, radius))).alias("flip"))
    near = crowd.select("x", F.explode(F.expr(_flips(s, 1, 1))).alias("near"))
    one = near.select("x", "near", F.explode(F.expr(_flips(1 - s, 0, radius - 1))).alias("far"))
    flips = same.unionByName(one.select("x", F.col("near").bitwiseOR(F.col("far")).alias("flip")))
    return flips.select("x", F.col("x").bitwiseXOR(F.col("flip")).alias("fp"))


def near_pairs(nodes: DataFrame, fp: str = "fp", radius: int = RADIUS, hot_bucket: int = HOT_BUCKET) -> DataFrame:
    """``a, b`` (a < b): every pair of distinct fingerprints within ``radius`` (at most 3) bits."""
    if not 0 <= radius <= 3:
        raise ValueError("two segments with balls of radius 1 cover at most 3 differing bits")
    node = nodes.select(F.col(fp).alias("fp"))
    found = None
    for s in (0, 1):
        keyed = node.select("fp", _segment(F.col("fp"), s).alias("key"))
        hot = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > hot_bucket).select("key")
        hot = materialize(hot, "hot-segments")
        some_hot = not hot.isEmpty()
        table = keyed
        if some_hot:
            # hot keys hold over hot_bucket nodes each: at most nodes / hot_bucket of them
            table = keyed.join(hot, "key", "left_anti")
            crowd = keyed.join(hot, "key", "left_semi").select(F.col("fp").alias("x"))
            reach = _ball(crowd, s, radius)
            met = reach.join(node, "fp").select(F.least("x", "fp").alias("a"), F.greatest("x", "fp").alias("b"))
            found = met if found is None else found.unionByName(met)
        balls = F.expr("transform(filter(sequence(0, 31), i -> getbit(key, i) = 1), i -> key ^ shiftleft(1L, i))")
        probes = table.select(F.col("fp").alias("x"), F.explode(F.concat(F.array("key"), balls)).alias("key"))
        met = (
            probes.join(table, "key")
            .filter((F.col("x") != F.col("fp")) & (distance(F.col("x"), F.col("fp")) <= radius))
            .select(F.least("x", "fp").alias("a"), F.greatest("x", "fp").alias("b"))
        )
        found = met if found is None else found.unionByName(met)
    return found.distinct()


def classes(marked: DataFrame, id_col: str, radius: int = RADIUS, hot_bucket: int = HOT_BUCKET) -> DataFrame:
    """``fp, root, component_id`` of distinct fingerprints: the least fingerprint and least id of their class."""
    nodes = materialize(marked.groupBy("fp").agg(F.min(id_col).alias("least_id")), "nodes")
    linked = components(near_pairs(nodes, "fp", radius, hot_bucket), "a", "b")
    owner = nodes.join(linked, nodes.fp == linked.node, "left").select("fp", "least_id", F.coalesce("component", "fp").alias("root"))
    least = owner.groupBy("root").agg(F.min("least_id").alias("component_id"))
    return owner.join(least, "root").select("fp", "root", "component_id")


def near_duplicates(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    radius: int = RADIUS,
    hot_bucket: int = HOT_BUCKET,
) -> DataFrame:
    """``id_col, fp, component_id`` per row; ``component_id`` is the least id reachable over links."""
    marked = materialize(fingerprints(docs, id_col, text_col), "fingerprints")
    of_fp = classes(marked, id_col, radius, hot_bucket)
    return marked.join(of_fp, "fp").select(id_col, "fp", "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each class: that of the least id. Same columns.

    Rows are picked by a semi-join on the id. Ids that are null or stand on several rows cannot pick one; those rows are marked again and reduced to one per class (a class of null ids keeps one row).
    """
    marked = materialize(fingerprints(docs, id_col, text_col), "fingerprints")
    of_fp = materialize(classes(marked, id_col), "classes")
    ids = marked.groupBy(F.col(id_col).alias("_id")).agg(F.count(F.lit(1)).alias("_rows"), F.min("fp").alias("fp"))
    single = ids.filter("_rows = 1 and _id is not null")
    keep = single.join(of_fp, "fp").filter("_id = component_id").select("_id")
    kept = docs.join(keep, docs[id_col] == keep["_id"], "left_semi")
    odd = materialize(ids.filter("_rows > 1 or _id is null").select("_id"), "odd-ids")
    if not odd.isEmpty():
        rows = docs.join(odd, docs[id_col].eqNullSafe(odd["_id"]), "left_semi")
        again, names = with_computed(rows, text_col, "fp bigint", lambda texts: [[fingerprint(t) for t in texts]])
        own = F.col(f"_k{names.index(id_col)}")
        again = again.join(of_fp, "fp").filter(own.eqNullSafe(F.col("component_id"))).dropDuplicates(["root"])
        kept = kept.unionByName(restore(again, names))
    return kept


def hex_fingerprint(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
