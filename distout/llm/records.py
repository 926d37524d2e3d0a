"""Length-delimited binary records of token ids, with a separate offset index for shuffled reads.

One data file and one index file per range of ids, in ascending id order over all files.

Data file, a record per document (little-endian)::

    u64 payload bytes | u32 masked CRC-32 of that length | payload | u32 masked CRC-32 of the payload

The payload is the token ids as u16 (u32 where the vocabulary has over 65,536). The mask is the
usual rotation by 15 bits plus 0xA282EAD8, which keeps a checksum of data that holds checksums
apart from its own. The CRC is zlib's CRC-32 rather than CRC-32C: Python has it at memory speed.

Index file: ``RIDX1``, u8 bytes per id, u64 record count, then u64 offsets and i64 document ids
(null ids are stored as the least i64), so a reader can fetch any record in any order.

Writers are idempotent: a task writes under a name of its own attempt and renames at the end, so
a lost executor or a speculative copy leaves one whole file. Readers check every length and CRC.

Edges: null and empty texts hold the end id alone; repeated rows are repeated records; ties in id are
ordered by the text's length in bytes, then by text; very long texts are one record; an empty table writes nothing and reads nothing;
only the id and the text are read.
"""

from __future__ import annotations

import gc
import json
import os
import re
import struct
import unicodedata
import uuid
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import UnitMemo, fresh_path, materialize, slices, store_of, texts_of

MAGIC = b"RIDX1"
NULL_ID = -(1 << 63)
#: Units a worker remembers; half as many are on trial, twice.
MEMO_UNITS = 350_000


def masked_crc(data: bytes) -> int:
    c = zlib.crc32(data)
    return ((c >> 15 | c << 17) + 0xA282EAD8) & 0xFFFFFFFF


def frame(payload: bytes) -> bytes:
    head = struct.pack("<Q", len(payload))
    return b"".join((head, struct.pack("<I", masked_crc(head)), payload, struct.pack("<I", masked_crc(payload))))


def unframe(read, where: str = "record") -> bytes | None:
    """Next payload from ``read(n)``; None at the end; ValueError on damage."""
    head = read(12)
    if not head:
        return None
    if len(head) < 12 or struct.unpack("<I", head[8:])[0] != masked_crc(head[:8]):
        raise ValueError(f"{where}: damaged length")
    n = struct.unpack("<Q", head[:8])[0]
    body = read(n + 4)
    if len(body) < n + 4 or struct.unpack("<I", body[n:])[0] != masked_crc(body[:n]):
        raise ValueError(f"{where}: damaged payload")
    return body[:n]


def _ranges(chars: list[str]) -> str:
    out, codes, i = "", sorted(map(ord, chars)), 0
    while i < len(codes):
        j = i
        while j + 1 < len(codes) and codes[j + 1] == codes[j] + 1:
            j += 1
        out += re.escape(chr(codes[i])) + (f"-{re.escape(chr(codes[j]))}" if j > i else "")
        i = j + 1
    return out


class ByteBpe:
    """Ids of whole texts by the tokenizers library, its merge model being asked once for units met lately.

    The library merges inside pre-token units only, so units are cut here and remembered. The cut is
    the vocabulary's own (letters, numbers, other marks, white space) over Latin text and common
    punctuation; a text with any other character, or with the string of an added token, is handed to
    the library whole. So is every text if the file's normaliser, pre-token rule or model is another one than the
    cut assumes. The first text of every slice that brings new units is encoded by the library too, and both must agree.
    """

    #: Characters on which the cut below is known to agree with the library's.
    PLAIN = [chr(c) for c in (*range(9, 14), *range(32, 127), *range(0xA1, 0x250), *range(0x2010, 0x2028))]

    def __init__(self, file: str, memo_units: int = MEMO_UNITS):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(file)
        self.dtype = np.dtype("<u2" if self.library.get_vocab_size() <= 1 << 16 else "<u4")
        letters = _ranges([c for c in self.PLAIN if unicodedata.category(c)[0] == "L"])
        numbers = _ranges([c for c in self.PLAIN if unicodedata.category(c)[0] == "N"])
        space = r"\t-\r "
        self.unit = re.compile(
            rf"'(?:[stmd]|re|ve|ll)| ?(?:[{letters}]+|[{numbers}]+|[^{space}{letters}{numbers}]+)|[{space}]+(?![^{space}])|[{space}]+"
        )
        # The byte-level alphabet: printable Latin-1 bytes stand for themselves, the others follow from U+0100 on.
        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
        others = [b for b in range(256) if b not in plain]
        self.alphabet = {b: chr(b) for b in plain} | {b: chr(256 + k) for k, b in enumerate(others)}
        self.odd = re.compile(f"[^{_ranges(self.PLAIN)}]")
        self.added = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.memo = UnitMemo(memo_units)
        self.cut_known = self._as_assumed()

    def _as_assumed(self) -> bool:
        made = json.loads(self.library.to_str())
        pre, model = made.get("pre_tokenizer") or {}, made["model"]
        cut = pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True)
        plain = not any(made.get(k) for k in ("normalizer", "truncation", "padding"))
        merges = model.get("type") == "BPE" and not any(model.get(k) for k in ("dropout", "continuing_subword_prefix", "end_of_word_suffix"))
        return bool(cut and plain and merges)

    def _whole(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, self.dtype).tobytes()

    def _encode_units(self, fresh: list[str]) -> dict[str, bytes]:
        """By the library's own merge model. Units are already cut, so only its byte alphabet is left to apply."""
        merge, alphabet = self.library.model.tokenize, self.alphabet
        shown = [u.replace(" ", "\u0120") if u.isascii() and u.isprintable() else u.encode().decode("latin-1").translate(alphabet) for u in fresh]
        code = "H" if self.dtype.itemsize == 2 else "I"
        return {u: array(code, [t.id for t in merge(x)]).tobytes() for u, x in zip(fresh, shown)}

    def encode(self, texts: list[str]) -> list[bytes]:
        """Per text its ids as little-endian bytes of ``dtype``."""
        odd = [not self.cut_known or bool(self.odd.search(t)) or any(a in t for a in self.added) for t in texts]
        shown = [t for t, o in zip(texts, odd) if not o]
        cuts = [self.unit.findall(t) for t in shown]
        known = self.memo.known
        trial = next((i for i, units in enumerate(cuts) if not all(u in known for u in units)), None)
        codes = self.memo.join(cuts, self._encode_units)
        if trial is not None:
            if self._whole(shown[trial]) != codes[trial]:
                raise RuntimeError(f"the cut into units disagrees with the tokenizer file on a text that begins {shown[trial][:40]!r}")
        plain = iter(codes)
        return [self._whole(t) if o else next(plain) for t, o in zip(texts, odd)]


@lru_cache(maxsize=2)
def byte_bpe(file: str) -> ByteBpe:
    return ByteBpe(file)


def write_records(docs: DataFrame, folder: str, tokenizer_file: str, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode whole texts and write them in ascending id order.

    Returns the manifest, one row per file: part, path, bytes per id, records, tokens.
    """

    def run(batches):
        from pyspark import TaskContext

        ctx = TaskContext.get()
        part = ctx.partitionId()
        enc = byte_bpe(tokenizer_file)
        tail = np.array([end_id], enc.dtype).tobytes()
        store, base = store_of(folder)
        name = f"{base}/part-{part:06d}"
        attempt = f"{name}.{ctx.taskAttemptId()}-{uuid.uuid4().hex}"
        out, at, tokens = None, 0, 0
        offsets, ids = [], []
        gc.disable()  # millions of strings and no cycles among them: collections only walk them
        try:
            for batch in batches:
                for piece in slices(batch, text_col):
                    if out is None:
                        store.create_dir(base, recursive=True)
                        out = store.open_output_stream(f"{attempt}.rec")
                    for i, raw in zip(piece.column(id_col).to_pylist(), enc.encode(texts_of(piece, text_col))):
                        record = frame(raw + tail)
                        out.write(record)
                        offsets.append(at)
                        ids.append(NULL_ID if i is None else i)
                        at += len(record)
                        tokens += len(raw) // enc.dtype.itemsize + 1
        finally:
            gc.enable()
        if out is None:
            return
        out.close()
        with store.open_output_stream(f"{attempt}.idx") as index:
            index.write(MAGIC + struct.pack("<BQ", enc.dtype.itemsize, len(ids)))
            index.write(np.array(offsets, "<u8").tobytes() + np.array(ids, "<i8").tobytes())
        for kind in ("rec", "idx"):
            store.move(f"{attempt}.{kind}", f"{name}.{kind}")
        yield pa.RecordBatch.from_pydict({"part": [part], "path": [f"{folder}/part-{part:06d}"], "records": [len(ids)], "tokens": [tokens]})

    # rows without an id, or of one id, are spread by their texts' lengths
    dealt = docs.select(id_col, text_col).repartitionByRange(id_col, F.octet_length(text_col))
    ordered = dealt.sortWithinPartitions(id_col, F.octet_length(text_col), text_col)
    return materialize(ordered.mapInArrow(run, "part bigint, path string, records bigint, tokens bigint"), "manifest")


def read_index(path: str) -> tuple[np.dtype, np.ndarray, np.ndarray]:
    """(id type, offsets, document ids) of one file."""
    store, base = store_of(path)
    with store.open_input_stream(f"{base}.idx") as f:
        raw = f.read()
    if raw[:5] != MAGIC:
        raise ValueError(f"{path}: no index")
    width, n = struct.unpack("<BQ", raw[5:14])
    if len(raw) != 14 + 16 * n:
        raise ValueError(f"{path}: damaged index")
    return np.dtype(f"<u{width}"), np.frombuffer(raw, "<u8", n, 14), np.frombuffer(raw, "<i8", n, 14 + 8 * n)


def read_file(path: str, order: np.ndarray | None = None) -> Iterator[tuple[int | None, np.ndarray]]:
    """(document id, token ids) of a file's records, in file order or in the given order of records."""
    dtype, offsets, ids = read_index(path)
    store, base = store_of(path)
    if order is None:
        with store.open_input_stream(f"{base}.rec", buffer_size=1 << 20) as f:
            for i in ids.tolist():
                payload = unframe(f.read, path)
                if payload is None:
                    raise ValueError(f"{path}: {len(ids)} records expected")
                yield None if i == NULL_ID else i, np.frombuffer(payload, dtype)
            if f.read(1):
                raise ValueError(f"{path}: bytes beyond the last record")
    else:
        with store.open_input_file(f"{base}.rec") as f:
            for k in order.tolist():
                f.seek(int(offsets[k]))
                i = int(ids[k])
                yield None if i == NULL_ID else i, np.frombuffer(unframe(f.read, path), dtype)


def read_records(manifest: DataFrame, id_col: str = "doc_id", shuffle_seed: int | None = None, tokens: bool = True) -> DataFrame:
    """Rows read back from the files: id, start (ids of all documents before it), n_tokens, ids_crc32 and,
    if asked, the token ids. With a seed each file is read in a random order through its index."""
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row per file
    files = manifest.select("part", "path", F.coalesce(F.sum("tokens").over(before), F.lit(0)).alias("base"))
    files = materialize(files, "files")
    n = max(1, files.count())
    names = [id_col, "start", "n_tokens", "ids_crc32", *["ids"] * tokens]

    def flush(rows):
        return pa.RecordBatch.from_arrays(
            [pa.array(c, t) for c, t in zip(zip(*rows), [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())])],
            names=names,
        )

    def run(batches):
        for batch in batches:
            for part, path, base in zip(*(batch.column(c).to_pylist() for c in ("part", "path", "base"))):
                order = starts = None
                if shuffle_seed is not None:
                    dtype, offsets, _ = read_index(path)
                    order = np.random.default_rng([shuffle_seed, part]).permutation(len(offsets))
                    starts = (offsets - 16 * np.arange(len(offsets), dtype=np.uint64)) // np.uint64(dtype.itemsize)
                at, rows, held = base, [], 0
                for k, (i, ids) in enumerate(read_file(path, order)):
                    start = at if order is None else base + int(starts[order[k]])
                    row = (i, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()))
                    rows.append((*row, ids.astype(np.int32)) if tokens else row)
                    at += len(ids)
                    held += len(ids) if tokens else 1
                    if held >= 1 << 18:
                        yield flush(rows)
                        rows, held = [], 0
                if rows:
                    yield flush(rows)

    schema = f"`{id_col}` bigint, start bigint, n_tokens bigint, ids_crc32 bigint" + (", ids array<int>" if tokens else "")
    return files.repartition(n).mapInArrow(run, schema)


def records_round_trip(docs: DataFrame, tokenizer_file: str, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write to a fresh folder of the shared store, and the digests read back from there."""
    folder = fresh_path(docs.sparkSession, "records")
    return read_records(write_records(docs, folder, tokenizer_file, end_id, id_col, text_col), id_col, tokens=False)
