"""The registered query of each operator: production parameters, whole tables, digest columns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, html_text, language, pieces, records, rendezvous, secrets, simhash, toxicity, transport
from .common import tables

Query = Callable[[SparkSession, str], DataFrame]


def tokenizer_file(name: str) -> str:
    from distout import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.round_trip_digests(tables(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))


def op2_transport_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    stored = transport.store_texts(tables(spark, sf_dir, "documents"))
    return transport.probe_media(stored, ["doc_id", "n_bytes"])


def op3_rendezvous(spark: SparkSession, sf_dir: str) -> DataFrame:
    sharded = rendezvous.digest_columns(tables(spark, sf_dir, "documents"), 16)
    placed = rendezvous.slots(sharded, order=["doc_id", "size", "text_crc32"])
    return placed.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    linked = simhash.near_duplicates(tables(spark, sf_dir, "documents"))
    return linked.select("doc_id", simhash.hex_fingerprint(F.col("fp")).alias("fingerprint"), "component_id")


def op5_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(tables(spark, sf_dir, "pages"))


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.languages(tables(spark, sf_dir, "documents"))


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination_digests(tables(spark, sf_dir, "documents"), tables(spark, sf_dir, "benchmark"))


def op8_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return records.records_round_trip(tables(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.json"), end_id=2)


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.secret_digests(tables(spark, sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(tables(spark, sf_dir, "documents"), tables(spark, sf_dir, "labels"))


QUERIES: dict[str, Query] = {
    f.__name__: f
    for f in (
        op1_sentencepiece,
        op2_transport_stream,
        op3_rendezvous,
        op4_simhash,
        op5_html_text,
        op6_language,
        op7_decontamination,
        op8_records,
        op9_secrets,
        op10_toxicity,
    )
}

_WORDS = r"regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

#: Windows of items and texts as joined words; a text is cut at every window length that items have.
_CONTAMINATION = f"""
WITH b AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark WHERE text IS NOT NULL),
windows AS (SELECT DISTINCT item, least(len(w), {decontaminate.WINDOW}) AS n, array_to_string(w[i : i + least(len(w), {decontaminate.WINDOW}) - 1], ' ') AS phrase
  FROM (SELECT *, unnest(range(1, 2 + len(w) - least(len(w), {decontaminate.WINDOW}))) AS i FROM b WHERE len(w) > 0)),
d AS (SELECT row_number() OVER () AS r, doc_id, coalesce({_WORDS}, []) AS w FROM documents),
cuts AS (SELECT r, n, i, array_to_string(w[i : i + n - 1], ' ') AS phrase
  FROM (SELECT r, w, n, unnest(range(1, 2 + len(w) - n)) AS i FROM d, (SELECT DISTINCT n FROM windows) WHERE len(w) >= n)),
found AS (SELECT r, item, i, n FROM cuts JOIN windows USING (n, phrase)),
hits AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS p FROM (SELECT DISTINCT r, i, n FROM found)) GROUP BY r),
items AS (SELECT r, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS listed FROM (SELECT DISTINCT r, item FROM found) GROUP BY r)
SELECT doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(listed, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN hits USING (r) LEFT JOIN items USING (r)
"""

#: The other operators' digests (XXH64, tokens, trained scores, DOM rules, transport packets) are beyond DuckDB's functions;
#: tests/llm holds each against a brute-force version, round trip or held-out rows.
ORACLE_SQL: dict[str, str] = {"op7_decontamination": _CONTAMINATION}
