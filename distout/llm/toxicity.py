"""Toxicity: a bidirectional gated recurrent network with attention pooling, trained in numpy.

Each word enters as a learned word vector (words of the training vocabulary; others are zero) beside
the scaled sum of hashed character n-gram vectors (word ends included). Two gated recurrent layers read
a window forwards and backwards, attention pools their states, a logistic unit scores the window. Every text
is cut into overlapping windows of ``WINDOW`` words, ``STRIDE`` apart, over its whole length; its
score is the highest of its windows.

Training (on the driver, deterministic) uses a bounded sample: at most about ``SAMPLE_ROWS`` labelled ids of each
class, picked by a hash of the id; equal texts with equal labels count once. Labels belong to whole texts, so each epoch
learns from the window of each text that scores highest now (of a harmless text the two highest; in the first epoch,
which has no scores yet, from at most ``FIRST_WINDOWS`` windows a text): multiple-instance learning. Word vectors
are learned for the ``VOCABULARY`` commonest words that ``MIN_TEXTS`` sample texts hold; all other words are read through
their character n-grams alone. The gradient is written out below; Adam takes the steps. All rows are scored, whole.

Scoring works on slices of texts: distinct words are embedded once, their input projections
are gathered step by step, and windows run in blocks, so memory is bounded whatever a text's length.

Edges: null texts and texts without a word get the score of an empty window; repeated rows get equal scores (a repeated text in a slice
is scored once); an empty table gives an empty table; where the labelled rows are none or of one class, all
texts score the smoothed share of toxic ones, (toxic + 1) / (rows + 2).
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import per_batch

WINDOW, STRIDE = 32, 16
SAMPLE_ROWS = 1200
HIDDEN, DIM, ATTENTION = 8, 8, 8
VOCABULARY, MIN_TEXTS = 16_384, 3
GRAM_BITS, GRAM_ORDERS = 15, (3, 4, 5)
EPOCHS, BATCH, RATE, DECAY = 14, 128, 0.02, 1e-4
FIRST_WINDOWS = 8
BLOCK = 8192

_FOLD = bytes(
    c + 32 if 65 <= c <= 90 else c if c > 127 or 48 <= c <= 57 or 97 <= c <= 122 or c == 39 else 32 for c in range(256)
)


def words(text: str) -> list[bytes]:
    return text.encode().translate(_FOLD).split()


def windows(n_words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(text, first word) of all windows: steps of STRIDE until a window reaches the end; one for an empty text."""
    count = 1 + np.maximum(0, -(-(n_words - WINDOW) // STRIDE))
    text = np.repeat(np.arange(len(n_words)), count)
    first = (np.arange(len(text)) - np.repeat(np.cumsum(count) - count, count)) * STRIDE
    return text, first


def _sigmoid(x: np.ndarray) -> np.ndarray:
    """In place; by tanh, which stays finite."""
    x *= np.float32(0.5)
    np.tanh(x, out=x)
    x += np.float32(1)
    x *= np.float32(0.5)
    return x


def gram_buckets(distinct: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(word number, bucket) of all character n-grams of " word "."""
    if not distinct:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    raw = np.frombuffer(b" " + b" ".join(distinct) + b"  ", np.uint8).astype(np.uint32)[:-1]
    lengths = np.fromiter(map(len, distinct), np.int64, len(distinct)) + 1  # with the space in front
    word = np.repeat(np.arange(len(distinct)), lengths)
    left = np.repeat(np.cumsum(lengths), lengths) - np.arange(len(word)) + 1  # bytes to the space behind, included
    h = np.zeros(len(raw), np.uint32)
    out_word, out_bucket = [], []
    for order in range(1, max(GRAM_ORDERS) + 1):
        n = max(0, len(raw) - order + 1)
        h = h[:n]
        h ^= raw[order - 1 : order - 1 + n]
        h *= np.uint32(0x01000193)
        h ^= h >> np.uint32(15)
        if order in GRAM_ORDERS:
            inside = np.flatnonzero(left[: min(n, len(left))] >= order)
            out_word.append(word[inside])
            out_bucket.append(((h[inside] + np.uint32(order)) * np.uint32(0x9E3779B1)) >> np.uint32(32 - GRAM_BITS))
    return np.concatenate(out_word), np.concatenate(out_bucket).astype(np.int64)


@dataclass
class Network:
    vocabulary: dict[bytes, int]  # 1.. ; 0 is any other word
    p: dict[str, np.ndarray]
    cache: dict = field(default_factory=dict, repr=False)

    # words ---------------------------------------------------------------
    def embed(self, distinct: list[bytes]) -> tuple[np.ndarray, tuple]:
        """Input vectors of distinct words, and what their gradient needs."""
        number = np.fromiter((self.vocabulary.get(w, 0) for w in distinct), np.int64, len(distinct))
        word, bucket = gram_buckets(distinct)
        n = np.bincount(word, minlength=len(distinct))
        scale = (1.0 / np.sqrt(np.maximum(n, 1))).astype(np.float32)
        chars = np.zeros((len(distinct), DIM), np.float32)
        for d in range(DIM):
            chars[:, d] = np.bincount(word, self.p["grams"][:, d].take(bucket), len(distinct))
        return np.concatenate([self.p["words"][number], chars * scale[:, None]], axis=1), (number, word, bucket, scale)

    # forward ---------------------------------------------------------------
    def _layer(self, side: str, proj: np.ndarray, ids: np.ndarray, mask: np.ndarray | None, trace: list | None) -> list[np.ndarray]:
        """States of one direction, in reading order. proj: input projections by word row."""
        u = self.p["u" + side]
        h = np.zeros((len(ids), HIDDEN), np.float32)
        states: list[np.ndarray] = [h] * ids.shape[1]
        steps = range(ids.shape[1]) if side == "f" else range(ids.shape[1] - 1, -1, -1)
        for t in steps:
            a = proj.take(ids[:, t], axis=0)
            g = h @ u
            zr = _sigmoid(a[:, : 2 * HIDDEN] + g[:, : 2 * HIDDEN])
            z, r = zr[:, :HIDDEN], zr[:, HIDDEN:]
            gn = g[:, 2 * HIDDEN :]
            n = np.tanh(a[:, 2 * HIDDEN :] + r * gn)
            new = n + z * (h - n)
            if mask is not None:
                new *= mask[:, t : t + 1]
            if trace is not None:
                trace.append((t, h, z, r, n, gn))
            states[t] = h = new
        return states

    def window_logits(self, vectors: np.ndarray, ids: np.ndarray, real: np.ndarray, keep: bool = False):
        """Logits of windows given as rows of ``vectors``; ``real`` marks the places that hold a word."""
        p = self.p
        full = real.all()
        tf: list | None = [] if keep else None
        tb: list | None = [] if keep else None
        pf, pb = vectors @ p["wf"] + p["bf"], vectors @ p["wb"] + p["bb"]
        f = self._layer("f", pf, ids, None, tf)
        b = self._layer("b", pb, ids, None if full else real.astype(np.float32), tb)
        h = np.concatenate([np.stack(f), np.stack(b)], axis=2)  # steps x windows x states
        k = np.tanh(h @ p["wa"] + p["ba"])
        e = k @ p["va"]
        if not full:
            e = np.where(real.T, e, np.float32(-30))
        e -= e.max(axis=0)
        w = np.exp(e)
        w /= w.sum(axis=0)
        pooled = np.einsum("tb,tbh->bh", w, h)
        logit = pooled @ p["wo"] + p["bo"][0]
        return (logit, (ids, real, full, tf, tb, h, k, w, pooled, vectors)) if keep else logit

    # backward --------------------------------------------------------------
    def gradient(self, d_logit: np.ndarray, kept: tuple, how: tuple) -> dict[str, np.ndarray]:
        ids, real, full, tf, tb, h, k, w, pooled, vectors = kept
        p, g = self.p, {}
        g["wo"], g["bo"] = pooled.T @ d_logit, np.array([d_logit.sum()], np.float32)
        d_pooled = d_logit[:, None] * p["wo"]
        dh = w[:, :, None] * d_pooled[None]
        dw = np.einsum("bh,tbh->tb", d_pooled, h)
        de = w * (dw - (w * dw).sum(axis=0))
        if not full:
            de = de * real.T
        g["va"] = np.einsum("tb,tba->a", de, k)
        dk = de[:, :, None] * p["va"] * (1 - k * k)
        g["wa"], g["ba"] = np.einsum("tbh,tba->ha", h, dk), dk.sum(axis=(0, 1))
        dh += dk @ p["wa"].T
        dx = np.zeros_like(vectors)
        for side, trace, part in (("f", tf, slice(0, HIDDEN)), ("b", tb, slice(HIDDEN, None))):
            u, w_in = p["u" + side], p["w" + side]
            du, d_proj = np.zeros_like(u), np.zeros((len(vectors), 3 * HIDDEN), np.float32)
            after = np.zeros((len(ids), HIDDEN), np.float32)
            for t, before, z, r, n, gn in reversed(trace):
                d = dh[t][:, part] + after
                if side == "b" and not full:
                    d = d * real[:, t : t + 1]
                dn = d * (1 - z) * (1 - n * n)
                dz = d * (before - n) * z * (1 - z)
                dr = dn * gn * r * (1 - r)
                dg = np.concatenate([dz, dr, dn * r], axis=1)
                du += before.T @ dg
                after = d * z + dg @ u.T
                np.add.at(d_proj, ids[:, t], np.concatenate([dz, dr, dn], axis=1))
            g["u" + side], g["w" + side], g["b" + side] = du, vectors.T @ d_proj, d_proj.sum(axis=0)
            dx += d_proj @ w_in.T
        number, word, bucket, scale = how
        g["words"] = np.zeros_like(p["words"])
        np.add.at(g["words"], number, dx[:, :DIM])
        g["words"][0] = 0
        chars = dx[:, DIM:] * scale[:, None]
        g["grams"] = np.stack([np.bincount(bucket, chars[:, d].take(word), 1 << GRAM_BITS) for d in range(DIM)], axis=1).astype(np.float32)
        return g

    # texts -----------------------------------------------------------------
    def window_scores(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(text, logit) of every window of every text."""
        lists = [words(t) for t in texts]
        numbers = dict.fromkeys(w for x in lists for w in x)
        distinct = list(numbers)
        numbers = dict(zip(distinct, range(1, len(distinct) + 1)))  # row 0: no word
        flat = np.fromiter((numbers[w] for x in lists for w in x), np.int32, sum(map(len, lists)))
        vectors, _ = self.embed(distinct)
        vectors = np.concatenate([np.zeros((1, 2 * DIM), np.float32), vectors])
        n_words = np.fromiter(map(len, lists), np.int64, len(lists))
        base = np.cumsum(n_words) - n_words
        text, first = windows(n_words)
        at = base[text] + first
        length = np.minimum(n_words[text] - first, WINDOW)
        logits = np.empty(len(text), np.float32)
        padded = np.concatenate([flat, np.zeros(WINDOW, np.int32)])
        whole = np.flatnonzero(length == WINDOW)
        rest = np.flatnonzero(length < WINDOW)
        places = np.arange(WINDOW)
        for group in (whole, rest):
            for k in range(0, len(group), BLOCK):
                rows = group[k : k + BLOCK]
                real = places < length[rows][:, None]
                ids = np.where(real, padded[at[rows][:, None] + places], 0)
                logits[rows] = self.window_logits(vectors, ids, real)
        return text, logits

    def score(self, texts: list[str]) -> list[float]:
        distinct = list(dict.fromkeys(texts))
        text, logits = self.window_scores(distinct)
        top = np.full(len(distinct), -np.inf)
        np.maximum.at(top, text, logits)
        value = dict(zip(distinct, (1 / (1 + np.exp(-np.clip(top, -60, 60)))).tolist()))
        return [value[t] for t in texts]


def _fresh(lists: list[list[bytes]], seed: int) -> Network:
    seen: dict[bytes, int] = {}
    for x in lists:
        for w in set(x):
            seen[w] = seen.get(w, 0) + 1
    common = sorted((w for w, n in seen.items() if n >= MIN_TEXTS), key=lambda w: (-seen[w], w))[:VOCABULARY]
    rng = np.random.default_rng(seed)

    def normal(*shape):
        return (rng.standard_normal(shape) / np.sqrt(shape[0])).astype(np.float32)

    zeros = lambda *shape: np.zeros(shape, np.float32)
    p = {"words": zeros(len(common) + 1, DIM), "grams": zeros(1 << GRAM_BITS, DIM)}
    for side in "fb":
        p |= {"w" + side: normal(2 * DIM, 3 * HIDDEN), "u" + side: normal(HIDDEN, 3 * HIDDEN), "b" + side: zeros(3 * HIDDEN)}
    p |= {"wa": normal(2 * HIDDEN, ATTENTION), "ba": zeros(ATTENTION), "va": normal(ATTENTION), "wo": normal(2 * HIDDEN), "bo": zeros(1)}
    return Network({w: k + 1 for k, w in enumerate(common)}, p)


@dataclass
class Prior:
    """Stands in for a network where there is nothing to learn from."""

    value: float

    def score(self, texts: list[str]) -> list[float]:
        return [self.value] * len(texts)


def fit(texts: list[str], labels: list[int], seed: int = 7) -> Network | Prior:
    """Multiple-instance training on whole texts with 0/1 labels (order does not matter)."""
    rows = sorted(set(zip(texts, labels)))
    texts, y = [t for t, _ in rows], np.array([v for _, v in rows], np.float32)
    if len(set(y.tolist())) < 2:
        return Prior((float(y.sum()) + 1) / (len(y) + 2))
    lists = [words(t) for t in texts]
    net = _fresh(lists, seed)
    rng = np.random.default_rng(seed)
    text, first = windows(np.array([len(x) for x in lists]))
    weight_of = np.where(y > 0, 0.5 / y.mean(), 0.5 / (1 - y.mean())).astype(np.float32)
    m = {k: np.zeros_like(v) for k, v in net.p.items()}
    v2 = {k: np.zeros_like(v) for k, v in net.p.items()}
    step = 0
    places = np.arange(WINDOW)
    counts = np.bincount(text, minlength=len(texts))
    for epoch in range(EPOCHS):
        if epoch == 0:
            # no opinion yet: a few windows of each text, spread over it
            order = rng.permutation(len(text))
            rank = np.empty(len(text), np.int64)
            by_text = order[np.argsort(text[order], kind="stable")]
            rank[by_text] = np.arange(len(text)) - np.repeat(np.cumsum(counts) - counts, counts)
            chosen = np.flatnonzero(rank < FIRST_WINDOWS)
            share = (1.0 / np.minimum(counts, FIRST_WINDOWS))[text[chosen]].astype(np.float32)
        else:
            logits = np.concatenate([net.window_scores(texts[k : k + 400])[1] for k in range(0, len(texts), 400)])
            order = np.lexsort((-logits, text))
            starts = np.cumsum(counts) - counts
            second = starts[counts > 1] + 1
            # the highest window of each text; of a harmless one the next, too
            second = second[y[text[order[second]]] == 0]
            chosen = order[np.concatenate([starts, second])]
            share = np.ones(len(chosen), np.float32)
        shuffled = rng.permutation(len(chosen))
        for k in range(0, len(chosen), BATCH):
            pick = shuffled[k : k + BATCH]
            win, part = chosen[pick], share[pick]
            rows_ = [lists[d][a : a + WINDOW] for d, a in zip(text[win].tolist(), first[win].tolist())]
            distinct = list(dict.fromkeys(w for x in rows_ for w in x))
            number = {w: i + 1 for i, w in enumerate(distinct)}
            real = places < np.array([len(x) for x in rows_])[:, None]
            ids = np.zeros(real.shape, np.int64)
            ids[real] = [number[w] for x in rows_ for w in x]
            vectors, (num, word, bucket, scale) = net.embed(distinct)
            vectors = np.concatenate([np.zeros((1, 2 * DIM), np.float32), vectors])
            how = (np.concatenate([[0], num]), word + 1, bucket, np.concatenate([[np.float32(0)], scale]))
            logit, kept = net.window_logits(vectors, ids, real, keep=True)
            target = y[text[win]]
            d_logit = ((1 / (1 + np.exp(-logit)) - target) * weight_of[text[win]] * part / len(pick)).astype(np.float32)
            grad = net.gradient(d_logit, kept, how)
            step += 1
            rate = RATE * min(1.0, step / 20) * (1 - 0.8 * epoch / EPOCHS)
            norm = np.sqrt(sum(float((x * x).sum()) for x in grad.values()))
            for name, x in grad.items():
                x *= min(1.0, 5.0 / (norm + 1e-9))
                m[name] += 0.1 * (x - m[name])
                v2[name] += 0.01 * (x * x - v2[name])
                hat = m[name] / (1 - 0.9**step) / (np.sqrt(v2[name] / (1 - 0.99**step)) + 1e-8)
                net.p[name] -= rate * (hat + DECAY * net.p[name])
    return net


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample_rows: int = SAMPLE_ROWS) -> Network | Prior:
    """Learn from the labelled rows (a hash sample of about ``sample_rows`` a class)."""
    known = labels.filter(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull()).select(id_col, F.col(label_col).alias("_label")).distinct()
    sizes = {r["_label"]: r["n"] for r in known.groupBy("_label").agg(F.count(F.lit(1)).alias("n")).collect()}
    share = F.pmod(F.xxhash64(id_col), F.lit(1 << 30))
    most = {k: int(min(1.0, sample_rows / n) * (1 << 30)) for k, n in sizes.items()}
    if len(most) < 2:
        return Prior((sizes.get(1, 0) + 1) / (sum(sizes.values()) + 2))
    sample = known.filter(share < F.when(F.col("_label") == 1, F.lit(most[1])).otherwise(F.lit(most[0])))
    # the sample has about 2 * sample_rows ids, whatever the size of the tables
    rows = docs.select(id_col, F.coalesce(text_col, F.lit("")).alias("_text")).join(F.broadcast(sample), id_col).select("_text", "_label").distinct()
    texts, y = [], []
    for text, label in rows.toLocalIterator():
        texts.append(text)
        y.append(label)
    return fit(texts, y)


def score_texts(docs: DataFrame, net: Network | Prior, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, score`` of every whole text."""
    shared = docs.sparkSession.sparkContext.broadcast(net)
    return per_batch(docs, text_col, [id_col], "score double", lambda texts: [shared.value.score(texts)])


def toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fit outside the held-out fold, score all rows."""
    fold = F.crc32(F.encode(F.coalesce(F.col(id_col).cast("string"), F.lit("")), "UTF-8")) % 5 == 0
    net = train(docs, labels.filter(~fold), id_col, text_col)
    scored = score_texts(docs, net, id_col, text_col)
    return scored.select(id_col, fold.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
