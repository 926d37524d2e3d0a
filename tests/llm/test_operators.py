"""Properties of the operators below their queries."""

import math
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from distout.llm import components, decontaminate, html_text, language, pieces, records, rendezvous, secrets, simhash, toxicity, transport
from distout.llm.queries import tokenizer_file

MODEL = "piece_bpe_32k.model"

# Pieces --------------------------------------------------------------------------


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=list("ab e\n▁é日\U0001f600.0<>x\t\x00'ſK "), max_size=30))
def test_agenda_equals_library(text):
    c = pieces.codec(tokenizer_file(MODEL))
    ids = c.encode(text)
    assert ids == c.library.encode(text) and c.decode(ids) == c.library.decode(ids)


def test_memo_generations_and_verification(spark):
    c = pieces.PieceCodec(tokenizer_file(MODEL), memo_units=50)
    texts = [" ".join(f"word{i * k}" for i in range(40)) for k in range(1, 9)]
    assert [list(x) for t in texts for x in c.encode_all([t])] == [c.library.encode(t) for t in texts]
    c.order = {k: v for k, v in c.order.items() if k != "▁the"}
    c.memo = type(c.memo)(50)
    with pytest.raises(ValueError, match="differs"):
        c.encode("the then there")
    docs = spark.createDataFrame([(1, "some text"), (2, None)], "doc_id long, text string")
    assert pieces.verify_texts(docs, tokenizer_file(MODEL)).count() == 0
    enc = pieces.encode_texts(docs, tokenizer_file(MODEL))
    assert {r.doc_id: r.text for r in pieces.decode_ids(enc, tokenizer_file(MODEL)).collect()} == {1: "some text", 2: ""}


# Transport streams -------------------------------------------------------------------


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 60_000), st.integers(1, 9000), st.integers(1, 9))
def test_streams_round_trip(n, unit, every):
    raw = random.Random(n).randbytes(n)
    payload = transport.pad(raw)
    media = transport.mux(payload, unit, every)
    s = transport.demux(media)
    assert s.payload == payload and s.units == -(-len(payload) // unit) and len(s.access_points) == -(-s.units // every)
    # a reader may start at any random-access point
    for pts, at in s.access_points[1:3]:
        tail = transport.demux(media[at - 376 :])
        assert tail.payload == payload[pts // transport.TICKS * unit :]


def test_damaged_streams_are_seen():
    media = transport.mux(transport.pad(b"x" * 20_000))
    lost = media[: 188 * 5] + media[188 * 6 :]
    with pytest.raises(ValueError, match="continuity"):
        transport.demux(lost)
    assert transport.demux(lost, strict=False).continuity_errors > 0
    flipped = bytearray(media)
    flipped[12] ^= 1
    with pytest.raises(ValueError):
        transport.demux(bytes(flipped))
    with pytest.raises(ValueError, match="sync"):
        transport.demux(b"\0" + media[1:])


def test_access_point_table(spark):
    docs = spark.createDataFrame([(1, "x" * 200_000), (2, None)], "doc_id long, text string")
    got = transport.access_points(transport.store_texts(docs)).collect()
    assert {r.doc_id for r in got} == {1, 2} and sum(r.doc_id == 1 for r in got) == math.ceil(200_064 / 6144 / 8)


# Rendezvous ---------------------------------------------------------------------------


def test_rendezvous_moves_little_and_follows_weights(spark):
    df = spark.range(20_000).select(F.col("id").alias("k"))
    even = {r.shard: r.rows for r in rendezvous.shard_report(rendezvous.assign(df.withColumn("size", F.lit(1)), "k", dict.fromkeys(range(8), 1.0))).collect()}
    assert set(even) == set(range(8)) and max(even.values()) < 1.15 * min(even.values())
    heavy = {r.shard: r.rows for r in rendezvous.shard_report(rendezvous.assign(df.withColumn("size", F.lit(1)), "k", {0: 3.0, 1: 1.0})).collect()}
    assert heavy[0] / heavy[1] == pytest.approx(3, rel=0.1)
    base = dict.fromkeys(range(8), 1.0)
    grown = rendezvous.moved(df, "k", base, base | {8: 1.0}).collect()
    assert {r.to_shard for r in grown} == {8} and sum(r.rows for r in grown) == pytest.approx(20_000 / 9, rel=0.1)
    shrunk = rendezvous.moved(df, "k", base, {k: v for k, v in base.items() if k != 3}).collect()
    assert {r.from_shard for r in shrunk} == {3}
    with pytest.raises(ValueError):
        rendezvous.shard_of(F.col("k"), {0: 0.0})


def test_slots_of_a_hot_record(spark):
    df = spark.range(30_000).select(F.when(F.col("id") % 3 == 0, 7).otherwise(F.col("id")).alias("k"), F.lit(0).alias("shard"))
    slots = sorted(r.slot for r in rendezvous.slots(df, order=["k"]).collect())
    assert slots == list(range(30_000))


# Components and SimHash ------------------------------------------------------------------


def _classes(pairs):
    parent = {}
    for x in {x for p in pairs for x in p}:
        parent[x] = x

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in pairs:
        x, y = find(a), find(b)
        parent[max(x, y)] = min(x, y)
    return {x: find(x) for x in parent}


@pytest.mark.parametrize("pairs", [
    [], [(1, 2)], [(1, 1)], [(i, i + 1) for i in range(40)], [(0, i) for i in range(1, 300)], [(99, i) for i in range(50)],
    [(random.Random(i).randint(0, 60), random.Random(i + 999).randint(0, 60)) for i in range(50)],
])
def test_components(spark, pairs):
    df = spark.createDataFrame(pairs, "a long, b long")
    got = {r.node: r.component for r in components.components(df, "a", "b").collect()}
    assert got == _classes([p for p in pairs if p[0] != p[1]])


@pytest.mark.parametrize("hot_bucket", [4096, 3])
def test_near_pairs_are_complete(spark, hot_bucket):
    rng = random.Random(5)
    base = [rng.getrandbits(64) for _ in range(60)]
    fps = {0}
    for b in base:
        fps.add(b)
        for _ in range(6):
            x = b
            for bit in rng.sample(range(64), rng.randint(1, 5)):
                x ^= 1 << bit
            fps.add(x)
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    df = spark.createDataFrame([(x,) for x in signed], "fp long")
    got = {(r.a, r.b) for r in simhash.near_pairs(df, hot_bucket=hot_bucket).collect()}
    want = {(min(a, b), max(a, b)) for i, a in enumerate(signed) for b in signed[:i] if ((a ^ b) & (2**64 - 1)).bit_count() <= 3}
    assert got == want and want


def test_two_hot_segments_a_bit_apart(spark):
    """Crowds under segment values that are one bit apart: all links are found, and no crowd is paired with another."""
    rng = random.Random(8)
    low = 0x1234ABCD
    fps = set()
    for key in (low, low ^ 4):
        fps |= {rng.getrandbits(32) << 32 | key for _ in range(300)}
    some = sorted(fps)[:40]
    fps |= {x ^ 4 ^ (1 << 40) for x in some} | {x ^ (1 << 50) ^ (1 << 60) for x in some[:20]}
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    df = spark.createDataFrame([(x,) for x in signed], "fp long")
    got = {(r.a, r.b) for r in simhash.near_pairs(df, hot_bucket=50).collect()}
    assert got == {(min(a, b), max(a, b)) for i, a in enumerate(signed) for b in signed[:i] if ((a ^ b) & (2**64 - 1)).bit_count() <= 3}
    assert len(got) >= 60


# HTML ------------------------------------------------------------------------------------


def test_blocks_of_awkward_markup():
    page = """<html><head><title>T</title><script>if (a < b) "</p>"</script></head><body class="no-sidebar">
    <header>Site</header><nav>menu</nav><div class="cookie-notice">We use cookies</div>
    <main><article><header><h1>Head &amp; line</h1></header><p>One<br>two <b>three<p>Four &eacute;&#233; &am x
    <aside>by the way</aside><ul><li>a<li>b</ul><form>mail <input value="x"></form><!-- <p>gone</p> --></article>
    <section id="comments"><article class="comment">first!</article></section></main><footer>c</footer></body>"""
    kept = [t for k, t in html_text.blocks(page) if k == html_text.MAIN]
    assert kept == ["Head & line", "One two three", "Four éé &am x", "a", "b"]
    assert html_text.blocks("") == [] and html_text.blocks("no tags at all") == [(html_text.OPEN, "no tags at all")]
    assert html_text.blocks("<p>cut off <b") == [(html_text.OPEN, "cut off <b")]


def test_repeated_runs_go_without_a_main_element(spark):
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    furniture = "follow us on all the usual networks for more news every day"
    rows, want = [], {}
    for i in range(12):
        own = " ".join(word() for _ in range(30))
        mixed = " ".join(word() for _ in range(12))
        rows.append((i, "http://h.example/p", f"<body><div>{own}</div><div>{furniture}</div><div>{mixed} {furniture}</div></body>"))
        want[i] = f"{own}\n\n{mixed}"
    rows.append((99, "http://other.example/", f"<body><div>{furniture}</div></body>"))
    want[99] = furniture
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert {r.page_id: r.text for r in html_text.extract(df).collect()} == want


def test_rare_repeats_of_a_large_host_go(spark):
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    notice = "this notice stands on just three of the many pages here"
    twice = "this sentence stands on no more than two of the pages"
    rows, want = [], {}
    for i in range(5 * html_text.CHUNK_PAGES):
        own = " ".join(word() for _ in range(20))
        more = notice if i in (7, 407, 807) else twice if i in (8, 808) else "more"
        rows.append((i, "http://h.example/p", f"<body><div>{own}</div><div>{more}</div></body>"))
        want[i] = own if more == notice else f"{own}\n\n{more}"
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert {r.page_id: r.text for r in html_text.extract(df).collect()} == want


@pytest.mark.parametrize("chunk_pages", [200, 2])
def test_copies_count_once_and_short_remainders_stay(spark, monkeypatch, chunk_pages):
    monkeypatch.setattr(html_text, "CHUNK_PAGES", chunk_pages)
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    article = " ".join(word() for _ in range(30))
    footer = "follow us on all the usual networks for more news every day"
    # copies of one article, with different page furniture around it
    rows = [(i, f"http://h.example/{i}", f"<body><nav>{word()}</nav><div>{article}</div></body>") for i in range(5)]
    want = {i: article for i in range(5)}
    for i in range(5, 10):
        own = word()
        rows.append((i, "http://h.example/p", f"<body><div>by {own} {footer}</div></body>"))
        want[i] = f"by {own}"
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert {r.page_id: r.text for r in html_text.extract(df).collect()} == want


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(0, 3), max_size=14), min_size=1, max_size=6), st.integers(1, 9))
def test_suffix_classes_against_brute_force(streams, run):
    order, number = html_text.suffix_classes(np.array([x for s in streams for x in s], np.int64), np.array([len(s) for s in streams]), run)
    flat = [x for k, s in enumerate(streams) for x in (*s, 100 + k)]
    assert sorted(order.tolist()) == list(range(len(flat)))
    groups = {}
    for at, n in zip(order.tolist(), number.tolist()):
        groups.setdefault(n, set()).add(tuple(flat[at : at + run]))
    assert all(len(g) == 1 for g in groups.values()) and len(groups) == len({x for g in groups.values() for x in g})


@pytest.mark.parametrize("chunk_pages", [200, 7])
def test_template_inside_main_elements_goes_by_the_array_alone(spark, monkeypatch, chunk_pages):
    monkeypatch.setattr(html_text, "CHUNK_PAGES", chunk_pages)
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    share = "share this story with your friends on all the usual networks"
    quoted = "a sentence that nearly half of the articles of this host quote in full"
    copied = " ".join(word() for _ in range(60))
    rows, want = [], {}
    for i in range(40):
        own = " ".join(word() for _ in range(50))
        body = [own, *[quoted] * (i % 5 < 2), *[share] * (i % 5 != 4)]
        rows.append((i, "http://h.example/p", f"<nav>menu</nav><article>{''.join(f'<p>{b}</p>' for b in body)}</article>"))
        want[i] = "\n\n".join(b for b in body if b != share)
    for i in range(100, 140):  # a host of copies of one article stays
        rows.append((i, "http://copies.example/", f"<article><p>{copied}</p><p>{word()}</p></article>"))
    for i in range(200, 205):  # too few pages to tell
        rows.append((i, "http://few.example/", f"<article><p>{word()} {word()}</p><p>{share}</p></article>"))
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r for r in html_text.extract(df).collect()}
    assert all(got[i].text == want[i] and got[i].tag_blocks == 1 for i in range(40))
    assert all(got[i].run_tokens == len(share.split()) * (i % 5 != 4) for i in range(40))
    assert all(got[i].text.startswith(copied + "\n\n") and got[i].run_tokens == 0 for i in range(100, 140))
    assert all(got[i].text.endswith(share) for i in range(200, 205))
    off = {r.page_id: r.text for r in html_text.extract(df, votes=False).collect()}
    assert sum(off[i] != want[i] for i in range(40)) == 32  # without the array the template stays


def test_votes_on_the_given_pages(spark):
    from tests.conftest import DATA

    got = html_text.extract(spark.read.parquet(f"{DATA}/sf0.01/pages.parquet"))
    row = got.agg(*[F.sum(c).alias(c) for c in ("tag_blocks", "tag_and_run_blocks", "run_tokens")]).first()
    # the elements and the repeats agree on some blocks; nothing of an article goes
    assert row.tag_blocks > row.tag_and_run_blocks > 0 and row.run_tokens == 0


# Language ----------------------------------------------------------------------------------


def test_numerals_are_no_letters(spark):
    texts = ["\u00b2", "\u00bd", "\u2167", "\u2460 \u00b3", "12", "_", "a\u00b2", "\u02b0"]
    assert [bool(language._LETTER.search(t)) for t in texts] == [any(map(str.isalpha, t)) for t in texts]
    model = language.train(spark.createDataFrame([(i, f"hello world {i}", "en") for i in range(5)], "doc_id long, text string, lang string"))
    odd = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: (r.lang_pred, r.score) for r in language.identify(odd, model).collect()}
    assert all(got[i] == ("und", 0.0) for i in range(6)) and got[6][0] == got[7][0] == "en"


def test_rare_languages_are_learned(spark):
    rows = [(i, f"hello common words {i} of one language", "en") for i in range(3000)] + [(5000 + i, f"mots rares numero {i} d une autre langue", "fr") for i in range(3)]
    model = language.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"), sample_rows=100)
    assert model.languages == ["en", "fr"]
    assert language.even_share({"en": 3000, "fr": 3}, 100) == 97 and language.even_share({"en": 3, "fr": 3}, 100) >= 3


def test_unlearned_languages_and_random_letters_go(spark):
    from tests.conftest import DATA

    docs = spark.read.parquet(f"{DATA}/sf0.01/documents.parquet")
    model = language.train(docs)
    rng = random.Random(1)
    strange = [
        "Это предложение написано на языке, которого модель не учила, и оно достаточно длинное.",
        "これは日本語で書かれた文章です。モデルはこの言語を学んでいません。",
        "To zdanie jest napisane po polsku i model nigdy nie widział tego języka wcześniej.",
        *(" ".join("".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=rng.randint(2, 10))) for _ in range(40)) for _ in range(20)),
    ]
    odd = spark.createDataFrame([(-1 - i, t) for i, t in enumerate(strange)], "doc_id long, text string")
    kept = language.keep_identified(docs.select("doc_id", "text").unionByName(odd), model)
    labelled = docs.filter("lang is not null and text rlike '[A-Za-z]'").select("doc_id")
    assert kept.filter("doc_id < 0").count() == 0
    assert labelled.join(kept, "doc_id", "left_anti").count() == 0


def test_one_language_and_no_label(spark):
    schema = "doc_id long, text string, lang string"
    one = spark.createDataFrame([(i, f"hello world {i}", "en") for i in range(5)], schema)
    assert {r.lang_pred for r in language.identify(one, language.train(one)).collect()} == {"en"}
    none = language.train(spark.createDataFrame([(1, "x", None)], schema))
    assert {(r.lang_pred, r.score) for r in language.identify(one, none).collect()} == {("und", 0.0)}
    assert language.family_of("de") == language.family_of("en") == "germanic" and language.family_of("eu") == "eu"


def test_histograms_of_parts_add_up():
    both, n = language.histograms(["Über alles", "x1y", ""])
    for i, t in enumerate(["Über alles", "x1y", ""]):
        alone, m = language.histograms([t])
        assert (alone[0] == both[i]).all() and m[0] == n[i]


# Decontamination ------------------------------------------------------------------------------


def test_blocks_of_the_test_side_add_up(spark):
    rng = random.Random(2)
    vocab = [f"w{i}" for i in range(40)]
    items = [(f"i{k}", " ".join(rng.choice(vocab) for _ in range(rng.randint(1, 30)))) for k in range(30)]
    texts = [(k, " ".join([*(rng.choice(vocab) for _ in range(20)), items[k][1], *(rng.choice(vocab) for _ in range(5))])) for k in range(30)]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    test = spark.createDataFrame(items, "item_id string, text string")
    whole = {r.doc_id: (r.n_hit, r["items"], r.hit_runs) for r in decontaminate.contamination(decontaminate.build_index(docs), test).collect()}
    cut = {r.doc_id: (r.n_hit, r["items"], r.hit_runs) for r in decontaminate.contamination(decontaminate.build_index(docs, shard_bytes=300), test, block_bytes=200).collect()}
    assert whole == cut and all(f"i{k}" in v[1] for k, v in whole.items())
    assert all(sum(x.end - x.start for x in v[2]) == v[0] for v in whole.values())


def test_phrase_proximity_and_postings(spark):
    docs = spark.createDataFrame([(1, "The quick brown fox"), (2, "fox, quick: the brown one"), (3, "quick"), (4, "brown"), (5, None)], "doc_id long, text string")
    index = decontaminate.build_index(docs.coalesce(1))  # one shard
    assert index.count() == 1
    assert {r.doc_id: r.positions for r in decontaminate.search(index, "QUICK brown").collect()} == {1: [1]}
    assert {r.doc_id for r in decontaminate.search(index, "brown quick", span=3).collect()} == {1, 2}
    # the end of one document and the start of the next are no match
    assert {r.doc_id for r in decontaminate.search(index, "quick brown", span=9).collect()} == {1, 2}
    assert decontaminate.search(index, "quick unheard").collect() == []
    lists = {(r.term, r.doc_id): r.positions for r in decontaminate.postings(index).collect()}
    assert lists["fox", 2] == [0] and lists["brown", 1] == [2] and len(lists) == 11


def test_posting_lists_answer_every_window():
    rng = random.Random(5)
    vocab = [f"w{i}" for i in range(12)]
    texts = [" ".join(rng.choice(vocab) for _ in range(rng.randint(0, 60))) for _ in range(40)]
    n, terms, lengths, positions = decontaminate.shard_of(texts)
    start = np.concatenate([[0], np.cumsum(np.frombuffer(lengths, "<i4"))])
    shard = decontaminate.Shard(np.array(n), decontaminate.split_words(terms), start, np.frombuffer(positions, "<i4"))
    block = decontaminate.TestBlock.of([(f"i{k}", " ".join(rng.choice(vocab) for _ in range(rng.randint(0, 9)))) for k in range(60)], window=3)
    block = decontaminate.TestBlock.unpack(block.pack())
    names, held = block.terms.to_pylist(), shard.terms.to_pylist()
    df = np.array([shard.df[held.index(t)] if t in held else 0 for t in names])
    win, at = decontaminate.block_matches(shard, block, *block.file_under(df))
    shown = [tuple(names[t] for t in block.tokens[b : b + s]) for b, s in zip(block.begin, block.size)]
    assert len(set(shown)) == len(shown)
    got = sorted((shown[w], int(shard.document(np.array([a]))[0]), int(a - shard.first[shard.document(np.array([a]))[0]])) for w, a in zip(win, at))
    want = []
    for d, t in enumerate(texts):
        w = t.split()
        want += [(p, d, a) for p in shown for a in range(len(w) - len(p) + 1) if tuple(w[a : a + len(p)]) == p]
    assert got == sorted(want) and want


def test_a_large_test_side_in_little_memory():
    import tracemalloc

    rng = np.random.default_rng(1)
    vocab = np.array([f"w{i:x}" for i in range(200_000)])
    item = " ".join(vocab[rng.zipf(1.2, 1_300_000) % len(vocab)])
    assert len(item) > 5 << 20
    tracemalloc.start()
    block = decontaminate.TestBlock.of([("a", item)])
    start, order = block.file_under(np.bincount(block.tokens, minlength=len(block.terms)))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak * decontaminate.BLOCK_BYTES / len(item) < 600e6 and len(order) == len(block.begin)
    assert sum(getattr(block, a).nbytes for a in block.ARRAYS) + block.terms.nbytes < 100e6


# Records ---------------------------------------------------------------------------------------


def test_frames_and_shuffled_reads(spark, tmp_path):
    frame = records.frame(b"abc")
    assert records.unframe(__import__("io").BytesIO(frame).read) == b"abc"
    for at in (0, 9, 13, len(frame) - 1):
        bad = bytearray(frame)
        bad[at] ^= 4
        with pytest.raises(ValueError, match="damaged"):
            records.unframe(__import__("io").BytesIO(bytes(bad)).read)
    docs = spark.createDataFrame([(i, f"text number {i} " * (i % 7)) for i in range(100)], "doc_id long, text string")
    manifest = records.write_records(docs, f"file://{tmp_path}/shards", tokenizer_file("byte_bpe_50k.json"), 2)
    plain = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32, r.ids) for r in records.read_records(manifest).collect()}
    mixed = records.read_records(manifest, shuffle_seed=5).collect()
    assert {r.doc_id: (r.start, r.n_tokens, r.ids_crc32, r.ids) for r in mixed} == plain and len(plain) == 100
    files = [p for p in (tmp_path / "shards").iterdir() if p.suffix == ".rec"]
    raw = bytearray(files[0].read_bytes())
    raw[-1] ^= 1
    files[0].write_bytes(raw)
    with pytest.raises(Exception, match="damaged"):
        records.read_records(manifest).collect()


def test_units_against_the_library():
    enc = records.byte_bpe(tokenizer_file("byte_bpe_50k.json"))
    rng = random.Random(3)
    alphabet = list("ab'st llre  \n\t\r.,!1²½éßÖ“”…-") + ["日", "\x85", "\xa0", "\x1f", "<|endoftext|>"]
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(2000)]
    want = [enc.library.encode(t, add_special_tokens=False).ids for t in texts]
    assert [np.frombuffer(x, enc.dtype).tolist() for x in enc.encode(texts)] == want


def test_added_tokens_as_in_a_fresh_library():
    from tokenizers import Tokenizer

    file = tokenizer_file("byte_bpe_50k.json")
    fresh, enc = Tokenizer.from_file(file), records.byte_bpe(file)
    rng = random.Random(4)
    alphabet = ["a", "st ", " ", "\n", "é", "<|endoftext|>", "<|endoftext", "|>", "日"]
    texts = ["one<|endoftext|>two", "<|endoftext|>", *("".join(rng.choice(alphabet) for _ in range(rng.randint(0, 12))) for _ in range(500))]
    want = [fresh.encode(t, add_special_tokens=False).ids for t in texts]
    assert want[0] == [505, 50256, 11545]
    assert [np.frombuffer(x, enc.dtype).tolist() for x in enc.encode(texts)] == want


def test_other_rules_send_whole_texts_to_the_library(tmp_path):
    import json

    made = json.load(open(tokenizer_file("byte_bpe_50k.json")))
    made["pre_tokenizer"] = {"type": "Sequence", "pretokenizers": [{"type": "Digits", "individual_digits": True}, made["pre_tokenizer"]]}
    file = tmp_path / "other.json"
    file.write_text(json.dumps(made))
    own, other = records.ByteBpe(tokenizer_file("byte_bpe_50k.json")), records.ByteBpe(str(file))
    assert own.cut_known and not other.cut_known
    assert np.frombuffer(other.encode(["in 12345 days"])[0], other.dtype).tolist() == other.library.encode("in 12345 days").ids
    own.unit = __import__("re").compile(r"[a-z]+|[^a-z]+")  # a wrong cut is seen
    with pytest.raises(RuntimeError, match="disagrees"):
        own.encode(["in 12345 days"])


# Secrets -----------------------------------------------------------------------------------------


@settings(max_examples=80, deadline=None)
@given(st.text(alphabet="abC1", max_size=40), st.integers(2, 8), st.floats(0.2, 2.0))
def test_windows_against_plain_entropy(s, window, bits):
    good = [False] * len(s)
    for a in range(len(s) - window + 1):
        part = s[a : a + window]
        h = -sum(part.count(c) / window * math.log2(part.count(c) / window) for c in set(part))
        if abs(h - bits) < 1e-6:
            return
        if h >= bits:
            good[a : a + window] = [True] * window
    got = [False] * len(s)
    for a, b in secrets.window_spans(s, window, bits):
        got[a:b] = [True] * (b - a)
    assert got == good


def test_entropy_spans_and_the_allow_list():
    s = secrets.SecretScanner()
    key = "wJalrXUtnFEMI9K7MDENG2bPxRfiCYzq8T4kLo3V"
    text = f"use {key} here"
    assert s.scan(text) == [("entropy", 4, 4 + len(key))]
    assert s.redact(text) == "use [secret] here"
    for harmless in ("123e4567-e89b-12d3-a456-426614174000", "EXAMPLE" + key, "aaaaaaaaaaaaaaaaaaaaaaaaa1", "internationalization-of-everything-2024", "x" * 3000):
        assert [k for k, _, _ in s.scan(harmless) if k == "entropy"] == []
    # spans inside a base span add nothing
    assert [k for k, _, _ in s.scan(f"password = {key}")] == ["assign"]
    assert s.scan("tOKen: short token=abcdefghijkl") == [("assign", 13, 31)]


def test_an_allowed_word_hides_no_long_key():
    s = secrets.SecretScanner()
    key = "k7Qz0000Lm2Xp9Rt4Vb8Nc6Yh1Gd3Fs5Jw"
    assert s.scan(key) == [("entropy", 0, len(key))]
    assert s.scan("k7Qzxxxxxxxxxxxxxxxxxxxxxxx9Lm") == []
    for piece in ("a1b", "ab1", "12a34", "a12b", "1a2b3c", "aaa", "123", ""):
        runs = len([1 for i, c in enumerate(piece) if not i or c.isdigit() != piece[i - 1].isdigit()])
        assert secrets.turns(piece, 2) == (runs >= 3)


def test_a_very_long_candidate_ends():
    import time

    rng = random.Random(3)
    text = "".join(rng.choices("abcdefghijklmnopqrstuvwxyz0123456789", k=1 << 20))
    began = time.perf_counter()
    spans = secrets.SecretScanner().scan(text)
    assert time.perf_counter() - began < 60 and sum(b - a for k, a, b in spans if k == "entropy") > 0.9 * len(text)


# Toxicity -------------------------------------------------------------------------------------------


def test_gradient():
    rng = np.random.default_rng(0)
    net = toxicity._fresh([[b"idiot", b"foo"]] * 3, 3)
    for k in net.p:
        net.p[k] = (net.p[k] + rng.standard_normal(net.p[k].shape) * 0.3).astype(np.float64)
    distinct = [b"idiot", b"foo", b"barbaz"]
    ids = np.zeros((3, toxicity.WINDOW), int)
    real = np.zeros_like(ids, bool)
    for i, n in enumerate((5, 32, 0)):
        ids[i, :n] = rng.integers(1, 4, n)
        real[i, :n] = True
    c = np.array([1.0, -2.0, 0.5])

    def loss(grad=False):
        v, (num, w, b, s) = net.embed(distinct)
        v = np.concatenate([np.zeros((1, 2 * toxicity.DIM)), v])
        logit, kept = net.window_logits(v, ids, real, keep=True)
        how = (np.concatenate([[0], num]), w + 1, b, np.concatenate([[0], s]))
        return (logit @ c, net.gradient(c, kept, how)) if grad else logit @ c

    _, g = loss(True)
    for k in net.p:
        flat, got = net.p[k].reshape(-1), g[k].reshape(-1)
        for j in np.argsort(-abs(got))[:3]:
            old = flat[j]
            flat[j] = old + 1e-4
            up = loss()
            flat[j] = old - 1e-4
            down = loss()
            flat[j] = old
            assert (up - down) / 2e-4 == pytest.approx(got[j], rel=2e-2, abs=1e-4), k


def test_windows_cover_every_word():
    n = np.array([0, 1, 31, 32, 33, 48, 49, 500])
    text, first = toxicity.windows(n)
    for d, words in enumerate(n):
        starts = first[text == d]
        assert starts[0] == 0 and (np.diff(starts) == toxicity.STRIDE).all() and starts[-1] + toxicity.WINDOW >= words
    assert (np.bincount(text) >= 1).all()


def test_one_class_or_no_label_gives_the_share(spark):
    assert toxicity.fit(["a", "b"], [1, 1]).score(["x", ""]) == [0.75, 0.75]
    docs = spark.createDataFrame([(1, "a")], "doc_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert [r.score for r in toxicity.toxicity(docs, labels).collect()] == [0.5]


def test_batches_do_not_change_scores():
    net = toxicity.fit(["you idiot", "such an idiot", "an idiot there", "good day", "a fine thing", "hello there"], [1, 1, 1, 0, 0, 0])
    texts = ["you idiot " * 40, "hello", "", "a fine day with " * 30]
    assert net.score(texts) == pytest.approx([net.score([t])[0] for t in texts], abs=1e-5)
