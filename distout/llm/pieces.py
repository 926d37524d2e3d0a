"""SentencePiece encoding and decoding for merge-type (BPE) vocabularies.

A text is normalised (identity map, word-start mark in front, spaces as marks), cut into units
that no vocabulary merge can cross, and every unit is merged by an agenda: a heap of adjacent
symbol pairs ordered by piece score, then position; a popped pair is merged unless one of its
sides has changed meanwhile. Characters outside the vocabulary fall back to byte pieces.

Units repeat, so each worker keeps a bounded memo of their ids. Every unit that enters the memo
is checked against the sentencepiece library, one call per Arrow slice; a difference raises. Units
are cut only where no piece of the vocabulary has the two neighbouring characters in a row.
``verify_texts`` checks whole texts in the same way.

Null texts count as empty (no pieces but the end id), repeated rows are encoded alike, an empty
table gives an empty table, very long texts are processed whole (the agenda is O(n log n) in the
longest unit), and columns other than the id and the text are not read.
"""

from __future__ import annotations

import hashlib
import re
from array import array
from collections.abc import Iterator
from functools import lru_cache
from heapq import heapify, heappop, heappush

import numpy as np
from pyspark.sql import DataFrame

from .common import UnitMemo, int_lists, per_batch

MARK = "▁"
POSITION = (1 << 40) - 1
#: Letters whose runs may be cut off from what stands beside them, if the vocabulary allows it.
LATIN = "A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f"
#: Units a worker remembers; half as many are on trial, twice.
MEMO_UNITS = 300_000
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


class PieceCodec:
    """Encoder and decoder for one model file; holds a bounded memo of encoded units."""

    def __init__(self, model_file: str, memo_units: int = MEMO_UNITS):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as pb

        proto = pb.ModelProto()
        with open(model_file, "rb") as f:
            raw = f.read()
        proto.ParseFromString(raw)
        if proto.trainer_spec.model_type != pb.TrainerSpec.BPE:
            raise ValueError("only merge-type vocabularies are supported")
        norm = proto.normalizer_spec
        if norm.name != "identity" or norm.remove_extra_whitespaces or not norm.add_dummy_prefix:
            raise ValueError("only identity normalisation with a leading mark is supported")
        if any(p.type in (USER, UNUSED) for p in proto.pieces):
            raise ValueError("user-defined and unused pieces are not supported")
        self.library = sentencepiece.SentencePieceProcessor(model_proto=raw)
        self.ids_of = {p.piece: i for i, p in enumerate(proto.pieces) if p.type == NORMAL}
        dense = {x: k for k, x in enumerate(sorted({p.score for p in proto.pieces}, reverse=True))}
        self.order = {p.piece: dense[p.score] + 1 << 40 for p in proto.pieces if p.type == NORMAL and len(p.piece) > 1}
        self.bytes = [0] * 256
        for i, p in enumerate(proto.pieces):
            if p.type == BYTE:
                self.bytes[int(p.piece[1:-1], 16)] = i
        self.pieces = [p.piece for p in proto.pieces]
        self.kinds = [p.type for p in proto.pieces]
        self.unknown = next(i for i, k in enumerate(self.kinds) if k == UNKNOWN)
        self.end_id = self.library.eos_id()
        self.fallback = proto.trainer_spec.byte_fallback
        latin = re.compile(f"[{LATIN}]").match
        pairs = {(a, b) for p in self.ids_of for a, b in zip(p, p[1:])}
        if any(b == MARK != a for a, b in pairs):
            self.unit = re.compile(r"(?s).+")  # a piece spans words: no cut is safe
        elif any(a != MARK and bool(latin(a)) != bool(latin(b)) for a, b in pairs):
            self.unit = re.compile(f"{MARK}++[^{MARK}]*|[^{MARK}]+")
        else:
            self.unit = re.compile(f"{MARK}++(?:[{LATIN}]+|[^{LATIN}{MARK}]+)?|[{LATIN}]+|[^{LATIN}{MARK}]+")
        self.names = list(map(str, range(len(self.pieces))))
        # What the library is given in front of a unit to check, when the unit has no mark of its own.
        self.front = "\n" if not any("\n" in p for p in self.ids_of) else None
        self.code = "H" if len(self.pieces) <= 1 << 16 else "I"  # of the ids in the memo
        self.memo = UnitMemo(memo_units)

    def merge(self, unit: str) -> list[int]:
        """Agenda merging of one unit. An entry is score order and left position in one integer; it is
        stale if the symbols now standing at its position no longer have its order."""
        order, ids_of = self.order.get, self.ids_of
        symbols = list(unit)
        n = len(symbols)
        agenda = [o + i for i, o in enumerate(map(order, map(str.__add__, symbols, symbols[1:]))) if o]
        if agenda:
            after, before = list(range(1, n + 1)), list(range(-1, n - 1))
            symbols.append("")
            heapify(agenda)
            while agenda:
                entry = heappop(agenda)
                left = entry & POSITION
                symbol = symbols[left]
                right = after[left]
                joined = symbol + symbols[right]
                if not symbol or order(joined) != entry - left:
                    continue
                symbols[left] = joined
                symbols[right] = ""
                nxt = after[left] = after[right]
                if nxt < n:
                    before[nxt] = left
                    o = order(joined + symbols[nxt])
                    if o:
                        heappush(agenda, o + left)
                prev = before[left]
                if prev >= 0:
                    o = order(symbols[prev] + joined)
                    if o:
                        heappush(agenda, o + prev)
        try:
            return [ids_of[s] for s in symbols if s]
        except KeyError:
            ids: list[int] = []
            for s in filter(None, symbols):
                if s in ids_of:
                    ids.append(ids_of[s])
                else:
                    ids.extend([self.bytes[b] for b in s.encode()] if self.fallback else [self.unknown])
            return ids

    def units(self, text: str) -> list[str]:
        return self.unit.findall(MARK + text.replace(" ", MARK)) if text else []

    def encode_units(self, fresh: list[str]) -> dict[str, bytes]:
        """Encode new units and check them against the library in one call."""
        own = [self.merge(u) for u in fresh]
        # The library puts a mark in front of each text. A unit that starts with a mark stands for
        # itself without it; any other is checked behind a newline, which no piece contains.
        if fresh and self.front is not None:
            lead = len(self.library.encode(self.front))
            marked = [len(u) > 1 and u[0] == MARK for u in fresh]
            shown = [(u[1:] if m else self.front + u).replace(MARK, " ") for u, m in zip(fresh, marked)]
            for u, m, ids, lib in zip(fresh, marked, own, self.library.encode(shown, num_threads=1)):
                if ids != (lib if m else lib[lead:]):
                    raise ValueError(f"unit {u!r}: agenda {ids} differs from the library's {lib}")
        return {u: array(self.code, ids).tobytes() for u, ids in zip(fresh, own)}

    def encode_all(self, texts: list[str]) -> Iterator[list[int]]:
        """Ids of each text, without an end id; lists are made as they are asked for."""
        joined = self.memo.join([self.units(t) for t in texts], self.encode_units)
        return (memoryview(x).cast(self.code).tolist() for x in joined)

    def encode(self, text: str, end: bool = False) -> list[int]:
        ids = next(self.encode_all([text]))
        return [*ids, self.end_id] if end else ids

    def decimal(self, ids: list[int]) -> str:
        return " ".join(map(self.names.__getitem__, ids))

    def decode(self, ids: list[int]) -> str:
        """Own decoding: bytes gathered, marks to spaces, the leading mark dropped, control ids silent."""
        out: list[str] = []
        held = bytearray()
        first = True
        for i in [*ids, None]:
            if i is not None and self.kinds[i] == BYTE:
                held.append(int(self.pieces[i][1:-1], 16))
                first = False
                continue
            if held:
                out.append(_utf8(bytes(held)))
                held.clear()
            if i is None or self.kinds[i] == CONTROL:
                continue
            if i == self.unknown:
                out.append(" ⁇ ")
            else:
                piece = self.pieces[i]
                out.append((piece[1:] if first and piece[0] == MARK else piece).replace(MARK, " "))
            first = False
        return "".join(out)


def _utf8(raw: bytes) -> str:
    """Each byte that starts no whole character becomes one replacement mark."""
    out, i = [], 0
    while i < len(raw):
        for n in (1, 2, 3, 4):
            try:
                out.append(raw[i : i + n].decode())
                i += n
                break
            except UnicodeDecodeError:
                if n == 4 or i + n >= len(raw):
                    out.append("�")
                    i += 1
                    break
    return "".join(out)


@lru_cache(maxsize=2)
def codec(model_file: str) -> PieceCodec:
    """One per worker process and model."""
    return PieceCodec(model_file)


def encode_texts(docs: DataFrame, model_file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, ids array<int>`` (end id last) of every whole text."""

    def run(texts):
        c = codec(model_file)
        return [int_lists([[*ids, c.end_id] for ids in c.encode_all(texts)])]

    return per_batch(docs, text_col, [id_col], "ids array<int>", run)


def decode_ids(encoded: DataFrame, model_file: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """``id_col, text`` from arrays of ids, by the library's decoder (null ids: the empty text)."""
    from pyspark.sql.types import StringType, StructField, StructType

    source = encoded.select(id_col, ids_col)

    def run(batches):
        import pyarrow as pa

        lib = codec(model_file).library
        for b in batches:
            texts = [lib.decode(x) if x else "" for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string())], names=[id_col, "text"])

    return source.mapInArrow(run, StructType([source.schema[id_col], StructField("text", StringType())]))


def round_trip_digests(docs: DataFrame, model_file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, n_tokens, ids_sha256, decoded_sha256`` of every whole text, encoded with an end id."""

    def run(texts):
        c = codec(model_file)
        n, ids_sha, dec_sha = [], [], []
        for ids in c.encode_all(texts):
            ids.append(c.end_id)
            n.append(len(ids))
            ids_sha.append(hashlib.sha256(c.decimal(ids).encode()).hexdigest())
            dec_sha.append(hashlib.sha256(c.library.decode(ids).encode()).hexdigest())
        return [n, ids_sha, dec_sha]

    return per_batch(docs, text_col, [id_col], "n_tokens bigint, ids_sha256 string, decoded_sha256 string", run)


def tokenized(docs: DataFrame, model_file: str, keep: list[str], text_col: str = "text") -> DataFrame:
    """``keep`` columns, n_tokens, ids (end id last), and whether decoding them gives the text again."""

    def run(texts):
        c = codec(model_file)
        rows, exact = [], []
        for ids, t in zip(c.encode_all(texts), texts):
            ids.append(c.end_id)
            exact.append(c.library.decode(ids) == t)
            rows.append(np.array(ids, np.int32))
        return [[len(x) for x in rows], int_lists(rows), exact]

    return per_batch(docs, text_col, keep, "n_tokens bigint, ids array<int>, exact boolean", run)


def verify_texts(docs: DataFrame, model_file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows whose whole text the agenda and the library encode differently (none are expected)."""

    def run(texts):
        c = codec(model_file)
        return [[a == b for a, b in zip(c.encode_all(texts), c.library.encode(texts, num_threads=1))]]

    return per_batch(docs, text_col, [id_col], "same boolean", run).filter("not same").select(id_col)
