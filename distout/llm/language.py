"""Language identification by hierarchical discrimination.

First a linear support vector machine picks the language family, then one-versus-one linear
support vector machines separate the languages inside the chosen family by votes.
Features are relative frequencies of hashed byte n-grams (1 to 4 bytes) of the lower-cased letters of the whole text;
every other character becomes a word gap. Scoring is numpy over concatenated slices: one histogram
per document, times the weights of all machines.

Training (squared hinge loss, accelerated gradient, on the driver) uses a bounded sample of the
labelled rows: at most about ``SAMPLE_ROWS`` rows picked by a hash of id and text, shared out evenly over the
languages (a language with fewer rows than its share gives all of them), repeats once, each reduced on the
executors to the n-gram counts of the whole text and of ``PIECES`` short pieces of it (so that short texts are met in
training too). Everything else covers all rows.

Families come from a table of language codes; a code not listed is a family of its own.

Edges: null texts and texts without a letter (Unicode category L; numerals such as a superscript two or a Roman
numeral sign are none) are ``und`` with score 0; ties go to the first language
in alphabetical order; repeated rows get equal results; very long texts count whole; an empty table
gives an empty table; one learned language is predicted for all; without a labelled row everything is
``und``.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import per_batch, restore, with_computed

#: Families of ISO 639-1 codes.
FAMILIES = {
    "germanic": "af da de en fy is lb nb nl nn no sv yi",
    "romance": "ca es fr gl it la oc pt ro",
    "slavic": "be bg bs cs hr mk pl ru sk sl sr uk",
    "uralic": "et fi hu se",
    "turkic": "az kk ky tk tr tt ug uz",
    "indic": "bn gu hi mr ne pa si ur",
    "semitic": "am ar he mt",
}
UNKNOWN = "und"
BITS = 12
DIMS = 1 << BITS
ORDERS = 4
SAMPLE_ROWS = 2000
PIECES = 2
PIECE_CHARS = 80
ROUNDS = 80
DECAY = 1e-6
#: Features are frequencies; this brings a text's vector to about unit length.
SCALE = 30.0

#: Of little effect: the score compares machines with each other, and where the winner lost no duel it is 0.25 at least.
LEAST_SCORE = 0.2
#: How far below the least familiar labelled text (mean log frequency of n-grams) a text of a learned language may be,
#: and what the mean of n of them may be off by chance, times the root of n.
SLACK, NOISE = 0.15, 1.5
FEWEST_ROWS = 50

_LETTER = regex.compile(r"\p{L}")
_GAP = regex.compile(r"\P{L}+")


def family_of(lang: str) -> str:
    for name, codes in FAMILIES.items():
        if lang in codes.split():
            return name
    return lang


def histograms(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(texts x buckets) counts of hashed n-grams of whole texts, and how many n-grams each has."""
    parts = [letters(t) for t in texts]
    lengths = np.array([len(p) for p in parts], np.int64)
    raw = np.frombuffer(b"".join(parts), np.uint8).astype(np.uint32)
    row = np.repeat(np.arange(len(texts), dtype=np.int64) << BITS, lengths)
    left = np.repeat(np.cumsum(lengths), lengths) - np.arange(len(raw))  # bytes from here to the text's end
    out = np.zeros(len(texts) << BITS, np.int64)
    h = np.zeros(len(raw), np.uint32)
    for order in range(1, ORDERS + 1):
        n = max(0, len(raw) - order + 1)
        h = h[:n]
        h ^= raw[order - 1 : order - 1 + n]
        h *= np.uint32(0x01000193)
        h ^= h >> np.uint32(15)
        bucket = ((h + np.uint32(order)) * np.uint32(0x9E3779B1)) >> np.uint32(32 - BITS)
        inside = left[:n] >= order
        out += np.bincount((row[:n] + bucket)[inside], minlength=len(out))
    out = out.reshape(len(texts), DIMS)
    return out, out.sum(axis=1)


def letters(text: str) -> bytes:
    """Lower-cased letter runs between single spaces."""
    return b" " + _GAP.sub(" ", text.lower()).strip().encode() + b" "


def counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Sparse relative frequencies of a text's n-grams: (buckets, values)."""
    held, n = histograms([text])
    at = np.flatnonzero(held[0])
    return at.astype(np.int32), (held[0, at] * (SCALE / max(1, int(n[0])))).astype(np.float32)


@dataclass
class LanguageModel:
    languages: list[str]
    families: list[str]
    #: columns: one machine per family (one-versus-rest), then one per pair of languages of a family
    weights: np.ndarray
    biases: np.ndarray
    pairs: list[tuple[int, int]]
    #: log frequency of every n-gram bucket in the labelled texts, and the least mean of a text that counts as familiar
    typical: np.ndarray
    least: float

    def margins(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(texts x machines) scores of whole texts, and how familiar each text is."""
        columns = np.column_stack([self.weights * SCALE, self.typical])
        out = np.empty((len(texts), columns.shape[1]))
        chance = np.empty(len(texts))
        for at in range(0, len(texts), 256):
            held, n = histograms(texts[at : at + 256])
            out[at : at + 256] = held @ columns / np.maximum(n, 1)[:, None]
            chance[at : at + 256] = NOISE / np.sqrt(np.maximum(n, 1))
        return out[:, :-1] + self.biases, out[:, -1] + chance

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        return self.judge(texts)[:2]

    def judge(self, texts: list[str]) -> tuple[list[str], list[float], list[bool]]:
        """Language and score of each text, and whether it is like the labelled texts at all."""
        langs, scores, known = [UNKNOWN] * len(texts), [0.0] * len(texts), [False] * len(texts)
        which = [i for i, t in enumerate(texts) if _LETTER.search(t)]
        if not which or not self.languages:
            return langs, scores, known
        m, familiar = self.margins([texts[i] for i in which])
        nf = len(self.families)
        family = m[:, :nf].argmax(axis=1) if nf > 1 else np.zeros(len(which), int)
        best = np.sort(m[:, :nf], axis=1)
        sure = _logistic(best[:, -1] - best[:, -2]) if nf > 1 else np.ones(len(which))
        members = {f: [k for k, x in enumerate(self.languages) if family_of(x) == name] for f, name in enumerate(self.families)}
        for row, i in enumerate(which):
            held = members[int(family[row])]
            votes = dict.fromkeys(held, 0)
            wins: dict[int, list[float]] = {k: [] for k in held}
            for c, (a, b) in enumerate(self.pairs):
                if a in votes and b in votes:
                    x = float(m[row, nf + c])
                    votes[a if x >= 0 else b] += 1
                    wins[a].append(x)
                    wins[b].append(-x)
            k = max(held, key=lambda k: (votes[k], sum(wins[k]), -k))
            langs[i] = self.languages[k]
            known[i] = bool(familiar[row] >= self.least)
            closest = min(wins[k], default=None)
            scores[i] = float(sure[row] * (1.0 if closest is None else _logistic(np.array(closest))))
        return langs, scores, known


def _logistic(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-4 * np.clip(x, -20, 20)))


def _machine(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, float]:
    """Linear machine under squared hinge loss with class-balanced weights, by accelerated gradient."""
    weight = np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y < 0).sum())).astype(np.float32)
    step = 1.0 / (2 * float((weight * ((x * x).sum(axis=1) + 1)).sum()) + DECAY)
    w, b = np.zeros(x.shape[1], np.float32), 0.0
    v, vb = w.copy(), b
    for t in range(ROUNDS):
        slack = np.maximum(0, 1 - y * (x @ v + vb))
        g = -2 * weight * y * slack
        new, newb = v - step * (x.T @ g + DECAY * v), vb - step * float(g.sum())
        k = t / (t + 3)
        v, vb = new + k * (new - w), newb + k * (newb - b)
        w, b = new, newb
    return w, b


def fit(labels: list[str], features: list[tuple[np.ndarray, np.ndarray]], whole: list[bool] | None = None) -> LanguageModel:
    """``whole``: which rows are whole texts (all, if not given); the others are pieces of them."""
    if not labels:
        return LanguageModel([], [], np.zeros((DIMS, 0)), np.zeros(0), [], np.zeros(DIMS), 0.0)
    order = sorted(range(len(labels)), key=lambda i: (labels[i], len(features[i][0]), features[i][0].tobytes(), features[i][1].tobytes()))
    labels = [labels[i] for i in order]
    x = np.zeros((len(labels), DIMS), np.float32)
    for r, i in enumerate(order):
        x[r, features[i][0]] = features[i][1]
    languages = sorted(set(labels))
    families = sorted({family_of(lang) for lang in languages})
    fam = np.array([families.index(family_of(lang)) for lang in labels])
    lab = np.array([languages.index(lang) for lang in labels])
    machines = [_machine(x, np.where(fam == f, 1.0, -1.0).astype(np.float32)) for f in range(len(families))]
    pairs = [(a, b) for a, b in combinations(range(len(languages)), 2) if family_of(languages[a]) == family_of(languages[b])]
    for a, b in pairs:
        rows = (lab == a) | (lab == b)
        machines.append(_machine(x[rows], np.where(lab[rows] == a, 1.0, -1.0).astype(np.float32)))
    weights, biases = np.stack([w for w, _ in machines], axis=1).astype(np.float64), np.array([b for _, b in machines])
    return LanguageModel(languages, families, weights, biases, pairs, *_familiarity(x if whole is None else x[np.array([whole[i] for i in order])]))


def _familiarity(x: np.ndarray) -> tuple[np.ndarray, float]:
    """Log frequencies over all rows, and the least mean that still counts as familiar. Each half of the different rows
    is measured by the other half, so few labelled rows give a low bar, not one that only they pass; fewer than
    ``FEWEST_ROWS`` of them give none."""
    x = np.unique(x, axis=0)

    def logs(rows):
        return np.log((rows.sum(axis=0, dtype=np.float64) / SCALE + 1 / DIMS) / (len(rows) + 1))

    if len(x) < FEWEST_ROWS:
        return logs(x), -np.inf
    halves = [x[k::2] for k in (0, 1)]
    means = [halves[k].astype(np.float64) @ logs(halves[1 - k]) / SCALE for k in (0, 1)]
    # a text's least frequency is about one n-gram's
    n = [SCALE / np.where(h > 0, h, np.inf).min(axis=1, initial=SCALE) for h in halves]
    return logs(x), float(min(np.concatenate(means) + NOISE / np.sqrt(np.concatenate(n)))) - SLACK


def pieces(text: str) -> list[str]:
    """The whole text and a few short pieces of it, spread evenly."""
    out = [text]
    for k in range(PIECES):
        at = (len(text) - PIECE_CHARS) * (2 * k + 1) // (2 * PIECES)
        if at > 0:
            out.append(text[at : at + PIECE_CHARS])
    return out


def even_share(sizes: Mapping[str, int], rows: int) -> float:
    """The most that each language may give so that ``rows`` are not exceeded."""
    left, share = float(rows), float(rows)
    for k, n in enumerate(sorted(sizes.values())):
        share = left / (len(sizes) - k)
        if n > share:
            break
        left -= n
    return share


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_rows: int = SAMPLE_ROWS) -> LanguageModel:
    """Learn from the labelled rows of ``docs`` (a hash sample of about ``sample_rows`` of them)."""
    known = docs.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(id_col, text_col, lang_col)
    sizes = dict(known.groupBy(lang_col).agg(F.count(F.lit(1))).collect())  # a row per language
    least = even_share(sizes, sample_rows)
    if any(n > least for n in sizes.values()):
        rates = F.create_map(*[F.lit(x) for lang, n in sizes.items() for x in (lang, int(min(1.0, least / n) * (1 << 30)))])
        known = known.filter(F.pmod(F.xxhash64(id_col, text_col), F.lit(1 << 30)) < F.element_at(rates, F.col(lang_col)))
    known = known.select(lang_col, text_col).distinct()  # a row that stands there very often is one

    def run(texts):
        out = []
        for t in texts:
            rows = [counts(p) for p in pieces(t)] if _LETTER.search(t) else []
            out.append([{"at": a.tolist(), "x": v.tolist(), "whole": k == 0} for k, (a, v) in enumerate(rows)])
        return [out]

    schema = "rows array<struct<at:array<int>,x:array<float>,whole:boolean>>"
    rows = per_batch(known, text_col, [lang_col], schema, run).select(lang_col, F.inline("rows")).toLocalIterator()
    labels, features, whole = [], [], []
    for lang, at, x, first in rows:
        labels.append(lang)
        whole.append(first)
        features.append((np.array(at, np.int32), np.array(x, np.float32)))
    return fit(labels, features, whole)


def identify(docs: DataFrame, model: LanguageModel, text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """``keep`` columns with ``lang_pred`` and ``score`` of every whole text."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    return per_batch(docs, text_col, keep or ["doc_id"], "lang_pred string, score double", lambda texts: shared.value.predict(texts))


def keep_identified(docs: DataFrame, model: LanguageModel, text_col: str = "text", least_score: float = LEAST_SCORE) -> DataFrame:
    """``docs`` without the rows whose language is undetermined, scored under ``least_score``, or unlike all labelled
    texts (languages never learned, random letters). Same columns."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    found, names = with_computed(docs, text_col, "lang_pred string, score double, known boolean", lambda texts: shared.value.judge(texts))
    return restore(found.filter((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least_score) & F.col("known")), names)


def held_out(id_col: str, folds: int, fold: int):
    """Rows whose CRC-32 of the decimal id falls into ``fold`` (a null id counts as the empty text)."""
    return F.crc32(F.encode(F.coalesce(F.col(id_col).cast("string"), F.lit("")), "UTF-8")) % folds == fold


def languages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Fit on the rows outside the held-out fold and predict all rows."""
    out = held_out(id_col, 4, 2)
    model = train(docs.filter(~out), id_col, text_col, lang_col)
    return identify(docs, model, text_col, [id_col]).withColumn("held_out", out)
