"""Every dealt operator: nulls, empty and long texts, ties and repeated rows, empty tables, clashing columns."""

import pytest

from distout.llm import decontaminate, html_text, language, pieces, records, rendezvous, secrets, simhash, toxicity, transport
from distout.llm.queries import tokenizer_file

LONG = "wörd and more " * 20_000
ROWS = [
    (1, "The cat sat on the mat. token = abcdef0123456789", "en", "s", 5),
    (2, None, None, None, None),
    (3, "", "en", "s", 0),
    (4, "The cat sat on the mat. token = abcdef0123456789", "en", "s", 5),
    (None, "a text without id", "de", "s", 5),
    (5, LONG, "de", None, len(LONG)),
    (6, "12345 !!! \n\t", None, "s", 3),
    (7, "x" * 50_000, "en", "s", 50_000),
    (8, "日本語 テキスト ‮ \U0001f600 <|endoftext|> </s>", "en", "s", 9),
    (9, "same id twice", "en", "s", 9),
    (9, "same id twice", "en", "s", 9),
]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="module")
def docs(spark):
    # extra columns whose names clash with outputs and helpers
    from pyspark.sql import functions as F

    df = spark.createDataFrame(ROWS, SCHEMA)
    clash = ["n_tokens", "media", "shard", "slot", "fp", "score", "n_words", "spans", "start", "held_out", "key", "node", "root", "n"]
    return df.select("*", *[F.lit(-1).alias(c) for c in clash]).cache()


@pytest.fixture(scope="module")
def model(spark):
    texts = {"en": "the thing and that other thing with them", "de": "und der die das nicht eine über schön", "fr": "le la les des une être avec où", "es": "el los las una niño con por qué"}
    rows = [(i * 4 + k, f"{t} {i}", lang, "s", 1) for i in range(30) for k, (lang, t) in enumerate(texts.items())]
    return language.train(spark.createDataFrame(rows, SCHEMA))


@pytest.fixture(scope="module")
def network():
    return toxicity.fit(["you idiot", "such an idiot", "an idiot there"] * 3 + ["good day", "a fine thing", "hello there"] * 3, [1] * 9 + [0] * 9)


def runs(docs, model, network, empty_test=False):
    spark = docs.sparkSession
    test = spark.createDataFrame([] if empty_test else [("b1", "the cat sat on the mat"), ("b2", None), (None, "!!"), ("b1", "the cat sat on the mat")], "item_id string, text string")
    pages = docs.withColumnRenamed("doc_id", "page_id").withColumnRenamed("text", "html").withColumnRenamed("source", "url")
    sp, bpe = tokenizer_file("piece_bpe_32k.model"), tokenizer_file("byte_bpe_50k.json")
    return {
        "pieces": pieces.round_trip_digests(docs, sp),
        "pieces_table": pieces.tokenized(docs, sp, ["doc_id", "lang"]),
        "transport": transport.probe_media(transport.store_texts(docs), ["doc_id", "n_bytes"]),
        "rendezvous": rendezvous.slots(rendezvous.digest_columns(docs, 16), order=["doc_id", "size", "text_crc32"]),
        "simhash": simhash.near_duplicates(docs),
        "html": html_text.extract(pages),
        "language": language.identify(docs, model),
        "decontaminate": decontaminate.contamination_digests(docs, test),
        "records": records.records_round_trip(docs, bpe, 2),
        "secrets": secrets.secret_digests(docs),
        "redacted": secrets.redact_secrets(docs, length_col="n_chars"),
        "toxicity": toxicity.score_texts(docs, network),
    }


def test_every_operator_takes_odd_rows(docs, model, network):
    for name, df in runs(docs, model, network).items():
        rows = df.collect()
        assert len(rows) == len(ROWS), name
        key = df.columns[0] if name != "html" else "page_id"
        assert sorted(str(r[key]) for r in rows) == sorted(str(r[0]) for r in ROWS), name


def test_equal_texts_get_equal_values(docs, model, network):
    for name, df in runs(docs, model, network).items():
        if name in ("rendezvous", "records", "redacted"):
            continue
        key = "page_id" if name == "html" else "doc_id"
        by = {}
        for r in df.collect():
            by.setdefault(r[key], []).append(tuple(v for c, v in r.asDict().items() if c != key))
        assert by[1] == by[4], name
        assert by[9][0] == by[9][1], name


def test_empty_tables(docs, model, network):
    none = docs.limit(0)
    for name, df in runs(none, model, network, empty_test=True).items():
        assert df.collect() == [], name
    assert decontaminate.contamination_digests(docs, docs.sparkSession.createDataFrame([], "item_id string, text string")).filter("n_hit > 0").count() == 0


def test_undetermined_language(docs, model):
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identify(docs, model).collect()}
    assert got[2] == got[3] == got[6] == ("und", 0.0)
    assert got[1][0] in ("en", "de", "fr", "es") and 0 < got[1][1] <= 1


def test_pipeline_steps_keep_columns_and_rows(docs, model):
    kept = language.keep_identified(docs, model)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {1, 4, 5, 7, 8, 9, None}
    one = simhash.keep_one(docs)
    assert one.columns == docs.columns
    ids = sorted((r["doc_id"] for r in one.collect()), key=str)
    # 1 and 4 are copies; 2, 3 are wordless; 9 stands twice; the row without id has a class of its own
    assert ids == sorted([1, 2, 5, 6, 7, 8, 9, None], key=str)
    test = docs.sparkSession.createDataFrame([("b1", "the cat sat on the mat")], "item_id string, text string")
    clean = decontaminate.keep_clean(docs, test)
    assert clean.columns == docs.columns and 1 not in {r["doc_id"] for r in clean.collect()}


def test_all_queries_on_empty_and_odd_tables(spark, docs, tmp_path):
    import corpus_pipeline
    from distout.llm.queries import QUERIES

    plain = docs.select("doc_id", "text", "lang", "source", "n_chars")
    schemas = {"benchmark": "item_id long, text string", "labels": "doc_id long, quality int, toxic int", "pages": "page_id long, url string, html string"}
    for name, table in (("empty", plain.limit(0)), ("odd", plain)):
        sf = str(tmp_path / name)
        table.write.parquet(f"{sf}/documents.parquet")
        for t, schema in schemas.items():
            spark.createDataFrame([], schema).write.parquet(f"{sf}/{t}.parquet")
        for q, run in QUERIES.items():
            rows = run(spark, sf).count()
            assert rows == (0 if name == "empty" or q == "op5_html_text" else len(ROWS)), q
        # rows without a letter go; copies 1/4 and the twice written 9 are one each
        assert corpus_pipeline.run(spark, sf).count() == (0 if name == "empty" else 6)
