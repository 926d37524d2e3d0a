"""Secret scans: fixed patterns, and sliding-window entropy over candidate strings.

Candidates are runs of key-like characters. Inside a candidate, each character class has its own
runs, window and threshold; the Shannon entropy of every window is kept by incremental counts
(one character leaves, one enters), and touching windows over the threshold form one span.
Allow lists suppress: a candidate that is an identifier as a whole (``ALLOW_WHOLE``), and a span of which placeholders
or alphabets (``ALLOW_INSIDE``) make up ``ALLOW_SHARE`` or more, so that a long key with four zeros in it stays. Pattern matches
("base" kinds) always stay; entropy spans that lie inside one of them add nothing and are left out.

Spans are in code points, end exclusive. Null texts count as empty (no spans); repeated rows get
equal results; very long texts and candidates are scanned whole, in linear time (what a span must hold is decided by
one pass over it); an empty table
gives an empty table; only the id and the text are read.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import islice
from math import log2

from pyspark.sql import DataFrame

from .common import per_batch

#: Kind, pattern (ASCII, see below), group whose length counts (0: all), least length.
BASE_KINDS = (
    ("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    ("access", r"AKIA[A-Z0-9]+", 0, 18),
    ("hex", r"[0-9a-f]+", 0, 16),
)
ENTROPY = "entropy"
KIND_ORDER = {k: i for i, k in enumerate([*(b[0] for b in BASE_KINDS), ENTROPY])}

_ASSIGN = re.compile(BASE_KINDS[0][1], re.IGNORECASE | re.ASCII)
# A run shorter than the least length is wholly consumed by the plain pattern too, so asking for
# the length in the pattern gives the same matches and skips the short runs.
_ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
_HEX = re.compile(r"[0-9a-f]{16,}")
_DIGIT = re.compile(r"[0-9]")
_KIND_RUN = re.compile(r"[0-9]+|[^0-9]+")


@dataclass(frozen=True)
class CharClass:
    """One alphabet: window length, entropy threshold in bits, and what a span must have: one character at least of
    each of ``needs``, and ``turns`` changes at least between digits and other characters."""

    name: str
    chars: str
    window: int
    bits: float
    needs: tuple[str, ...] = ()
    turns: int = 0


CLASSES = (
    CharClass("base64", r"[A-Za-z0-9+/_=-]", 20, 3.7, (r"[0-9]", r"[A-Z]", r"[a-z]")),
    CharClass("lower", r"[a-z0-9]", 20, 3.5, (), 2),
    CharClass("upper", r"[A-Z0-9]", 20, 3.5, (), 2),
)
#: Of a span these (any case) may make up less than ``ALLOW_SHARE``.
ALLOW_INSIDE = r"example|placeholder|changeme|dummy|sample|redacted|x{4,}|0{4,}|abcdefgh|01234567|12345678|qwerty"
ALLOW_SHARE = 0.2
#: A candidate that is one of these (any case) is no secret.
ALLOW_WHOLE = (
    r"^[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}$",
    r"^sha(1|256|512)[-=]|^md5[-=]",
    r"^(example|placeholder|changeme|dummy|sample|redacted)|example(key)?$",
    r"^(www\.|/)?([a-z]+[/_-])+[a-z]*[0-9]{0,4}$",
)


def turns(s: str, least: int) -> bool:
    """Whether digits and other characters take turns ``least`` times at least."""
    return least <= 0 or next(islice(_KIND_RUN.finditer(s), least, None), None) is not None


def window_spans(s: str, window: int, bits: float) -> list[tuple[int, int]]:
    """Maximal unions of windows of ``s`` whose Shannon entropy is at least ``bits``."""
    n = len(s)
    if n < window:
        return []
    gain = [k * log2(k) if k else 0.0 for k in range(window + 1)]
    counts: dict[str, int] = {}
    total = 0.0  # sum of c log c over the window
    most = (log2(window) - bits) * window + 1e-9
    out: list[tuple[int, int]] = []
    for i, c in enumerate(s):
        if i >= window:
            gone = s[i - window]
            k = counts[gone]
            counts[gone] = k - 1
            total += gain[k - 1] - gain[k]
        k = counts.get(c, 0)
        counts[c] = k + 1
        total += gain[k + 1] - gain[k]
        if i >= window - 1 and total <= most:
            a = i - window + 1
            if out and a <= out[-1][1]:
                out[-1] = (out[-1][0], i + 1)
            else:
                out.append((a, i + 1))
    return out


@dataclass
class SecretScanner:
    classes: tuple[CharClass, ...] = CLASSES
    allow_whole: tuple[str, ...] = ALLOW_WHOLE
    allow_inside: str = ALLOW_INSIDE
    allow_share: float = ALLOW_SHARE
    candidate_chars: str = r"A-Za-z0-9+/_=-"
    _parts: list = field(default_factory=list, init=False)

    def __post_init__(self):
        shortest = min(c.window for c in self.classes)
        self.candidate = re.compile(f"[{self.candidate_chars}]{{{shortest},}}")
        self._whole = [re.compile(a, re.IGNORECASE) for a in self.allow_whole]
        self._inside = re.compile(self.allow_inside, re.IGNORECASE)
        self._parts = [(c, re.compile(f"{c.chars}{{{c.window},}}"), [re.compile(x) for x in c.needs]) for c in self.classes]

    def base(self, text: str) -> list[tuple[str, int, int]]:
        found = [("assign", *m.span()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 12]
        found += [("access", *m.span()) for m in _ACCESS.finditer(text)]
        found += [("hex", *m.span()) for m in _HEX.finditer(text)]
        return found

    def entropy(self, text: str) -> list[tuple[int, int]]:
        found: list[tuple[int, int]] = []
        for m in self.candidate.finditer(text):
            run = m.group()
            if not _DIGIT.search(run) or any(a.search(run) for a in self._whole):
                continue
            for c, chars, needs in self._parts:
                for part in chars.finditer(run):
                    for a, b in window_spans(part.group(), c.window, c.bits):
                        piece = part.group()[a:b]
                        if all(x.search(piece) for x in needs) and turns(piece, c.turns) and not self._allowed(piece):
                            found.append((m.start() + part.start() + a, m.start() + part.start() + b))
        return _merged(found)

    def _allowed(self, piece: str) -> bool:
        return sum(m.end() - m.start() for m in self._inside.finditer(piece)) >= self.allow_share * len(piece)

    def scan(self, text: str) -> list[tuple[str, int, int]]:
        """All spans, by start, then kind."""
        base = self.base(text)
        cover = _merged((a, b) for _, a, b in base)
        added = []
        k = 0
        for a, b in self.entropy(text):
            while k < len(cover) and cover[k][1] < b:
                k += 1
            if not (k < len(cover) and cover[k][0] <= a):
                added.append((ENTROPY, a, b))
        return sorted(base + added, key=lambda x: (x[1], KIND_ORDER[x[0]]))

    def redact(self, text: str, mark: str = "[secret]") -> str:
        out, at = [], 0
        for a, b in _merged((a, b) for _, a, b in self.scan(text)):
            out += [text[at:a], mark]
            at = b
        return "".join([*out, text[at:]]) if at else text


def _merged(spans: Iterable[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def shown(spans: Iterable[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", scanner: SecretScanner | None = None) -> DataFrame:
    """``id_col, spans array<struct<kind,start,end>>`` of every whole text."""
    s = scanner or SecretScanner()

    def run(texts):
        return [[[{"kind": k, "start": a, "end": b} for k, a, b in s.scan(t)] for t in texts]]

    return per_batch(docs, text_col, [id_col], "spans array<struct<kind:string,start:bigint,end:bigint>>", run)


def secret_digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", scanner: SecretScanner | None = None) -> DataFrame:
    s = scanner or SecretScanner()

    def run(texts):
        rows = []
        for t in texts:
            spans = s.scan(t)
            kinds = [k for k, _, _ in spans]
            base = shown(x for x in spans if x[0] != ENTROPY)
            rows.append((kinds.count("assign"), kinds.count("access"), kinds.count("hex"), hashlib.sha256(base.encode()).hexdigest(), shown(spans)))
        return list(zip(*rows))

    schema = "n_assign bigint, n_access bigint, n_hex bigint, base_sha256 string, spans string"
    return per_batch(docs, text_col, [id_col], schema, run)


def redact_secrets(docs: DataFrame, text_col: str = "text", length_col: str | None = None, scanner: SecretScanner | None = None) -> DataFrame:
    """``docs`` with every span replaced by a mark; same columns. ``length_col`` gets the new length of
    the texts that changed. A null text stays null."""
    from pyspark.sql.pandas.types import to_arrow_schema

    s = scanner or SecretScanner()
    arrow = to_arrow_schema(docs.schema)

    def run(batches):
        import pyarrow as pa

        from .common import slices

        for batch in batches:
            for part in slices(batch, text_col):
                old = part.column(text_col).to_pylist()
                new = [t and s.redact(t) for t in old]
                columns = dict(zip(part.schema.names, part.columns))
                columns[text_col] = pa.array(new, pa.string())
                if length_col:
                    lengths = part.column(length_col).to_pylist()
                    columns[length_col] = pa.array([len(n) if n != o else k for o, n, k in zip(old, new, lengths)], arrow.field(length_col).type)
                yield pa.RecordBatch.from_arrays([columns[f.name].cast(f.type) for f in arrow], schema=arrow)

    return docs.mapInArrow(run, docs.schema)
