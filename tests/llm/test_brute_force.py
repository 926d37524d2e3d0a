"""The registered queries against brute force on the smallest tables, as their contracts read."""

import hashlib
import html
import os
import re
import zlib

import duckdb
import numpy as np
import pytest
import xxhash

from distout.llm import queries as q
from distout.llm.secrets import BASE_KINDS, KIND_ORDER
from tests.conftest import DATA

SF = f"{DATA}/sf0.001"


def rows(sql):
    return duckdb.connect().execute(sql).fetchall()


@pytest.fixture(scope="module")
def docs():
    return dict(rows(f"select doc_id, text from '{SF}/documents.parquet'"))


def result(spark, name, key="doc_id"):
    return {r[key]: r for r in q.QUERIES[name](spark, SF).collect()}


def lower(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t)


def find(parent, x):
    while parent[x] != x:
        x = parent[x]
    return x


def classes(fps):
    """Least id reachable over links of at most 3 bits."""
    parent = {k: k for k in fps}
    ids = sorted(fps)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if (fps[a] ^ fps[b]).bit_count() <= 3:
                x, y = find(parent, a), find(parent, b)
                parent[max(x, y)] = min(x, y)
    return {k: find(parent, k) for k in ids}


def fingerprint(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", lower(t))
    if not w:
        return 0
    h = [xxhash.xxh64(" ".join(w[i : i + 3]).encode(), seed=42).intdigest() for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def hits(t, windows):
    w = WORD.findall(lower(t))
    hit, items = np.zeros(len(w), bool), set()
    for n, found in windows.items():
        for a in range(len(w) - n + 1):
            got = found.get(tuple(w[a : a + n]))
            if got:
                hit[a : a + n] = True
                items |= got
    return len(w), int(hit.sum()), items


def bench_windows():
    out = {}
    for i, t in rows(f"select item_id, text from '{SF}/benchmark.parquet'"):
        w = WORD.findall(lower(t))
        n = min(13, len(w))
        for a in range(len(w) - n + 1 if n else 0):
            out.setdefault(n, {}).setdefault(tuple(w[a : a + n]), set()).add(str(i))
    return out


def base_spans(t):
    out = []
    for k, pattern, g, n in BASE_KINDS:
        pattern = pattern.replace("(password|passwd|secret|token|api_?key)", "((?i:password|passwd|secret|token|api_?key))")
        out += [(k, *m.span()) for m in re.finditer(pattern, t, re.ASCII) if len(m[g]) >= n]
    return sorted(out, key=lambda x: (x[1], KIND_ORDER[x[0]]))


def test_op1(spark, docs):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=q.tokenizer_file("piece_bpe_32k.model"))
    got = result(spark, "op1_sentencepiece")
    assert set(got) == set(docs)
    for k, t in docs.items():
        ids = [*sp.encode(t), 2]
        want = (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(sp.decode(ids).encode()).hexdigest())
        assert (got[k].n_tokens, got[k].ids_sha256, got[k].decoded_sha256) == want


def test_op2(spark, docs):
    got = result(spark, "op2_transport_stream")
    assert set(got) == set(docs)
    for k, t in docs.items():
        raw = t.encode()
        payload = raw + b" " * (-len(raw) % 192 or (0 if raw else 192))
        want = (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert (got[k].n_bytes, got[k].payload_bytes, got[k].payload_sha256, got[k].tail_crc32) == want
        assert got[k].media_bytes % 188 == 0 and "cc_errors=0" in got[k].feature


def test_op3(spark, docs):
    got = result(spark, "op3_rendezvous")
    assert set(got) == set(docs)
    by = {}
    for k, r in got.items():
        raw = docs[k].encode()
        assert (r["size"], r.text_crc32, r.law) == (len(raw) + 1, zlib.crc32(raw), "key")
        assert r.grown_shard in (r.shard, 16)
        by.setdefault(r.shard, []).append(r.slot)
    assert set(by) <= set(range(16))
    assert all(sorted(s) == list(range(len(s))) for s in by.values())


def test_op4(spark, docs):
    got = result(spark, "op4_simhash")
    fps = {k: fingerprint(t) for k, t in docs.items()}
    assert {k: int(r.fingerprint, 16) for k, r in got.items()} == fps
    assert {k: r.component_id for k, r in got.items()} == classes(fps)


def test_op5(spark):
    got = result(spark, "op5_html_text", "page_id")
    pages = rows(f"select page_id, html from '{SF}/pages.parquet'")
    assert len(got) == len(pages)
    for k, h in pages:
        body = re.search(r"<article>(.*?)</article>", h, re.DOTALL)[1]
        parts = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", p.replace("<br>", " "))).split()) for p in re.split(r"</?(?:p|h1)>", body)]
        want = "\n\n".join(p for p in parts if p)
        assert (got[k].text, got[k].n_chars) == (want, len(want))


def test_op6(spark, docs):
    got = result(spark, "op6_language")
    langs = dict(rows(f"select doc_id, lang from '{SF}/documents.parquet'"))
    assert set(got) == set(docs)
    held = [k for k in docs if zlib.crc32(str(k).encode()) % 4 == 2]
    assert {k for k, r in got.items() if r.held_out} == set(held)
    assert np.mean([got[k].lang_pred == langs[k] for k in held]) >= 0.95
    assert all(0 <= r.score <= 1 for r in got.values())


def test_op7(spark, docs):
    got = result(spark, "op7_decontamination")
    windows = bench_windows()
    assert set(got) == set(docs)
    for k, t in docs.items():
        n, h, items = hits(t, windows)
        r = got[k]
        want = (n, h, len(items), hashlib.sha256(",".join(sorted(items)).encode()).hexdigest(), h > 0 and 20 * h >= n)
        assert (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) == want


def test_op8(spark, docs):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    bpe = Tokenizer.from_file(q.tokenizer_file("byte_bpe_50k.json"))
    got = result(spark, "op8_records")
    start = 0
    for k in sorted(docs):
        ids = [*bpe.encode(docs[k], add_special_tokens=False).ids, 2]
        assert (got[k].start, got[k].n_tokens, got[k].ids_crc32) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_op9(spark, docs):
    got = result(spark, "op9_secrets")
    for k, t in docs.items():
        want = base_spans(t)
        kinds = [x[0] for x in want]
        digest = hashlib.sha256(",".join(f"{a}:{b}:{c}" for a, b, c in want).encode()).hexdigest()
        r = got[k]
        assert (r.n_assign, r.n_access, r.n_hex, r.base_sha256) == (kinds.count("assign"), kinds.count("access"), kinds.count("hex"), digest)
        assert {f"{a}:{b}:{c}" for a, b, c in want} <= set(r.spans.split(","))


def test_op10(spark):
    got = {r.doc_id: r for r in q.QUERIES["op10_toxicity"](spark, f"{DATA}/sf0.01").collect()}
    labels = dict(rows(f"select doc_id, toxic from '{DATA}/sf0.01/labels.parquet'"))
    held = [k for k in labels if zlib.crc32(str(k).encode()) % 5 == 0]
    assert all(got[k].held_out for k in held)
    score = np.array([got[k].score for k in held])
    y = np.array([labels[k] for k in held])
    assert ((score >= 0.5) == [got[k].predicted for k in held]).all()
    pairs = score[y == 1][:, None] - score[y == 0][None]
    assert (pairs > 0).mean() >= 0.9


def test_pipeline(spark, docs):
    import sentencepiece

    import corpus_pipeline as c
    from distout.llm.secrets import SecretScanner

    assert c.ORACLE_SQL is None and [n for n, _ in c.STAGES] == ["language_id", "near_duplicates", "decontamination", "secret_scan", "tokenize"]
    got = {r.doc_id: r for r in c.run(spark, SF).collect()}
    # all texts of this table have a language
    kept = dict(docs)
    root = classes({k: fingerprint(t) for k, t in kept.items()})
    kept = {k: t for k, t in kept.items() if root[k] == k}
    windows = bench_windows()
    clean = {}
    for k, t in kept.items():
        n, h, _ = hits(t, windows)
        if not (h > 0 and 20 * h >= n):
            clean[k] = t
    scanner = SecretScanner()
    sp = sentencepiece.SentencePieceProcessor(model_file=q.tokenizer_file("piece_bpe_32k.model"))
    assert set(got) == set(clean)
    for k, t in clean.items():
        spans = [(a, b) for _, a, b in scanner.scan(t)]
        text = "".join(c for i, c in enumerate(t) if not any(a <= i < b for a, b in spans)) if spans else t
        redacted = scanner.redact(t)
        assert redacted.replace("[secret]", "") == text.replace("[secret]", "")
        assert got[k].ids == [*sp.encode(redacted), 2] and got[k].n_chars == len(redacted) or not spans and got[k].ids == [*sp.encode(t), 2]


def test_entry_registers_all():
    import __spark_entry__ as e

    names = list(e.queries())
    assert all(sum(n.startswith(f"op{i}_") for n in names) == 1 for i in range(1, 11)) and "pipeline" in names
