"""Corpus preparation: language ID, near-duplicates, decontamination, secrets, tokens.

Each stage takes what its predecessor kept, as a DataFrame with the columns of ``documents``, and
returns what it keeps; the last returns the token table. ``run`` writes every stage's result as
Parquet in the shared folder and reads it again, so a lost executor costs one stage at most. What a stage
and its operators left there goes when the next stage is written.

* language_id: rows whose language cannot be determined go.
* near_duplicates: of each class of linked SimHash fingerprints the row of the least id stays.
* decontamination: rows with a twentieth of their words inside benchmark windows go.
* secret_scan: secrets are replaced by a mark, ``n_chars`` follows; no row goes.
* tokenize: SentencePiece ids with an end id, and whether decoding them gives the text again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from distout.llm import decontaminate, language, pieces, secrets, simhash
from distout.llm.common import materialize, tables
from distout.llm.queries import tokenizer_file
from distout.sources.shared import drop_made, latest, made


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return language.keep_identified(docs, language.train(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_one(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.keep_clean(docs, tables(spark, sf_dir, "benchmark"))


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact_secrets(docs, length_col="n_chars")


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pieces.tokenized(docs, tokenizer_file("piece_bpe_32k.model"), ["doc_id", "lang", "source", "n_chars"])


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("secret_scan", secret_scan),
    ("tokenize", tokenize),
]

#: Fingerprints, trained scores and tokens are beyond DuckDB's SQL; tests/llm compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = tables(spark, sf_dir, "documents")
    mark = made()
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), name)
        drop_made(spark, mark, keep=[latest()])
    return docs
