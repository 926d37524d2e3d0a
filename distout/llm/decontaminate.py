"""Benchmark decontamination by a stored positional inverted index.

``build_index`` writes the index: the training documents are dealt into shards of ``SHARD_BYTES`` of text
(whole documents), and a shard's row holds its documents, its terms, and per term the sorted positions
in the shard's word stream (documents are parted by gaps, so no match spans two). A term's postings are
therefore spread over all shards that hold it: no term, however frequent, is gathered in one task, nothing
is shuffled, and memory follows the shard. ``postings`` shows the stored lists by term and document.

The test side is cut into blocks of ``BLOCK_BYTES`` of text, which tasks (never the driver) turn into files of the shared
folder: vocabulary, token numbers, windows. Repeated windows are one. A first pass over the stored terms counts
the vocabulary in the whole index, and each window is filed under its rarest term. A second pass answers: the
shard's terms pick the windows filed under them; a window that lacks a term there is out; the others
begin with the posting list of the term rarest in the shard, and the lists of the other terms, shifted by
their offsets, are intersected with it in order of their lengths, by binary search. A worker holds one shard
and one block at a time; per shard the work is that of the windows whose rarest term it has.

Words: A-Z lowered, runs of ASCII letters and digits and of all characters beyond ASCII. A window is
``window`` consecutive words of an item; an item with fewer words, but not none, is one window.

Edges: null texts have no words; items without words match nothing; repeated items and rows count as
one item and as separate rows; a null item id is the empty string; very long texts are matched whole (a shard
of their own); an empty table on either side gives no hits; only ids and texts are read.
"""

from __future__ import annotations

import io
import json
import string
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, LongType, StructField, StructType

from ..sources.shared import drop_made, latest, made
from .common import fresh_path, get_file, materialize, put_file, slices, texts_of

WINDOW = 13
SHARD_BYTES = 4 << 20
BLOCK_BYTES = 8 << 20
#: Posting entries that are expanded at once.
EXPAND = 1 << 20
#: Digests of contaminated texts that may be broadcast; more are joined by a shuffle.
BROADCAST_ROWS = 500_000
#: Shard rows per Parquet row group follow from this, and with them what a reading task holds.
ROW_GROUP_BYTES = 32 << 20

_KEEP = string.ascii_lowercase.encode() + string.digits.encode()
_TABLE = bytes(c if c in _KEEP or c > 0x7F else ord(chr(c).lower()) if chr(c) in string.ascii_uppercase else 32 for c in range(256))


#: Stands behind every text of a row of texts; no text has it once translated.
_GAP = b" \x01 "


def words(text: str | None) -> list[bytes]:
    return text.encode().translate(_TABLE).split() if text else []


def split_words(line: bytes) -> pa.Array:
    """The words of a translated text as an Arrow column."""
    line = line.strip()
    return pc.ascii_split_whitespace(pa.array([line], pa.large_string())).values if line else pa.array([], pa.large_string())


def numbered(texts: list[str]) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(words per text, term numbers in a row with a -1 behind each text, terms)."""
    coded = split_words(b"".join(t.encode().translate(_TABLE) + _GAP for t in texts)).dictionary_encode()
    number, terms = coded.indices.to_numpy(zero_copy_only=False), coded.dictionary
    if not len(terms):
        return np.zeros(0, np.int64), number, terms
    gap = terms.index(_GAP.strip().decode()).as_py()
    ends = np.flatnonzero(number == gap)
    number = np.where(number == gap, -1, number - (number > gap))
    return np.diff(ends, prepend=-1) - 1, number, pa.concat_arrays([terms[:gap], terms[gap + 1 :]])


def joined(terms: pa.Array) -> bytes:
    return " ".join(terms.to_pylist()).encode()


# The stored index ---------------------------------------------------------------


@dataclass
class Shard:
    """Posting lists of one shard: ``positions`` of term t are those of ``start[t]:start[t + 1]``, ascending."""

    n_words: np.ndarray
    terms: pa.Array
    start: np.ndarray
    positions: np.ndarray

    def __post_init__(self):
        self.first = np.concatenate([[0], np.cumsum(self.n_words + 1)])  # of each document; a gap behind it
        self.length = int(self.first[-1])
        self.df = np.diff(self.start)
        #: term and position in one number: ascending over all lists
        self.keys = np.repeat(np.arange(len(self.df), dtype=np.int64) * self.length, self.df) + self.positions

    def listed(self, which: np.ndarray, lists: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(``which`` repeated, positions) of the posting lists of terms ``lists``."""
        counts = self.df[lists]
        ends = np.cumsum(counts)
        inside = np.arange(int(counts.sum())) - np.repeat(ends - counts, counts)
        return np.repeat(which, counts), self.positions[np.repeat(self.start[lists], counts) + inside]

    def holds(self, term: np.ndarray, position: np.ndarray) -> np.ndarray:
        """Whether each position is on its term's list."""
        want = term.astype(np.int64) * self.length + position
        at = np.searchsorted(self.keys, want)
        at[at == len(self.keys)] = 0
        return (position >= 0) & (position < self.length) & (self.keys[at] == want)

    def phrases(self, terms: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, position of its first word) of every occurrence of the rows of ``terms`` (terms of this shard;
        row i has ``size[i]`` of them)."""
        rows, places = [], []
        df = np.where(np.arange(terms.shape[1]) < size[:, None], self.df[terms], np.iinfo(np.int64).max)
        order = np.argsort(df, axis=1, kind="stable")
        least = df[np.arange(len(df)), order[:, 0]]
        batch = np.cumsum(least) // EXPAND
        for b in np.unique(batch):
            mine = np.flatnonzero(batch == b)
            row, at = self.listed(mine, terms[mine, order[mine, 0]])
            at = at - order[row, 0]
            for k in range(1, terms.shape[1]):
                if not len(row):
                    break
                offset = order[row, k]
                same = (k >= size[row]) | self.holds(terms[row, offset], at + offset)
                row, at = row[same], at[same]
            rows.append(row)
            places.append(at)
        if not rows:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate(rows), np.concatenate(places)

    def near(self, terms: np.ndarray, span: int) -> np.ndarray:
        """Positions of the rarest of ``terms`` around which all of them stand within ``span`` words of one
        document, in any order."""
        lists = sorted((self.positions[self.start[t] : self.start[t + 1]] for t in np.unique(terms)), key=len)
        found = []
        for p in lists[0].tolist():
            d = int(np.searchsorted(self.first, p, "right")) - 1
            begin, end = int(self.first[d]), int(self.first[d + 1])
            for lo in range(max(begin, p - span + 1), p + 1):
                if all(np.searchsorted(x, lo) < np.searchsorted(x, min(end, lo + span)) for x in lists):
                    found.append(p)
                    break
        return np.array(found, np.int64)

    def document(self, position: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.first, position, "right") - 1


def _index_schema(id_field: StructField) -> StructType:
    return StructType(
        [
            StructField("ids", ArrayType(id_field.dataType)),
            StructField("n_words", ArrayType(LongType())),
            StructField("terms", BinaryType()),  # joined by spaces, which no term holds
            StructField("lengths", BinaryType()),  # of the posting lists, int32
            StructField("positions", BinaryType()),  # of all lists, int32
        ]
    )


def shard_of(texts: list[str]) -> tuple[list[int], bytes, bytes, bytes]:
    """The stored form of one shard: words per document, terms, list lengths, positions."""
    n, number, terms = numbered(texts)
    keys = number.astype(np.int64) << 32 | np.arange(len(number))
    keys = np.sort(keys[number >= 0])
    lengths = np.bincount(keys >> 32, minlength=len(terms)).astype("<i4")
    return n.tolist(), joined(terms), lengths.tobytes(), (keys & 0xFFFFFFFF).astype("<i4").tobytes()


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """The stored index of ``docs``, a row per shard."""
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = _index_schema(docs.schema[id_col])
    arrow = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for part in slices(batch, text_col, shard_bytes):
                ids = part.column(id_col).cast(arrow.field("ids").type.value_type)
                made = zip(shard_of(texts_of(part, text_col)))
                listed = pa.ListArray.from_arrays(pa.array([0, len(ids)], pa.int32()), ids)
                columns = [listed, *[pa.array(c, f.type) for c, f in zip(made, list(arrow)[1:])]]
                yield pa.RecordBatch.from_arrays(columns, schema=arrow)

    # one Arrow batch may hold many documents; the rows made from it are shards
    return materialize(docs.select(id_col, text_col).mapInArrow(run, schema), "index", **{"parquet.block.size": ROW_GROUP_BYTES})


def _shards(batch: pa.RecordBatch) -> Iterator[tuple[pa.Array, Shard]]:
    for k in range(batch.num_rows):
        terms, lengths, positions = (batch.column(c)[k].as_py() for c in ("terms", "lengths", "positions"))
        n_words = np.array(batch.column("n_words")[k].as_py(), np.int64)
        start = np.concatenate([[0], np.cumsum(np.frombuffer(lengths, "<i4"), dtype=np.int64)])
        yield batch.column("ids")[k].values, Shard(n_words, split_words(terms), start, np.frombuffer(positions, "<i4"))


def postings(index: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The stored lists as ``term, id_col, positions`` (word positions of the term in the document)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    id_type = index.schema["ids"].dataType.elementType
    schema = StructType().add("term", "string").add(id_col, id_type).add("positions", ArrayType(LongType()))
    arrow = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for ids, s in _shards(batch):
                term = np.repeat(np.arange(len(s.df)), s.df)
                doc = s.document(s.positions)
                new = np.ones(len(term), bool)
                new[1:] = (term[1:] != term[:-1]) | (doc[1:] != doc[:-1])
                at = np.flatnonzero(new)
                inside = pa.array((s.positions - s.first[doc]).astype(np.int64))
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([at, [len(term)]]).astype(np.int32)), inside)
                yield pa.RecordBatch.from_arrays([s.terms.take(pa.array(term[at])).cast(pa.string()), ids.take(pa.array(doc[at])), lists], schema=arrow)

    return index.mapInArrow(run, schema)


def search(index: DataFrame, query: str, id_col: str = "doc_id", span: int | None = None) -> DataFrame:
    """``id_col, positions`` of the index's documents that hold the query's words: as an exact phrase, or, with
    ``span``, all within that many words in any order (the positions of the query's rarest word)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    asked = words(query)
    if not asked:
        raise ValueError("the query has no word")
    schema = StructType().add(id_col, index.schema["ids"].dataType.elementType).add("positions", ArrayType(LongType()))
    arrow = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for ids, s in _shards(batch):
                found = pc.index_in(pa.array(asked, pa.large_string()), s.terms)
                if found.null_count:
                    continue
                terms = found.to_numpy().astype(np.int64)
                at = s.phrases(terms[None], np.array([len(terms)]))[1] if span is None else s.near(terms, span)
                at = np.sort(at)
                doc = s.document(at)
                docs, begin = np.unique(doc, return_index=True)
                lists = pa.ListArray.from_arrays(pa.array([*begin.tolist(), len(at)], pa.int32()), pa.array(at - s.first[doc], pa.int64()))
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(docs)), lists], schema=arrow)

    return index.mapInArrow(run, schema)


# The test side ------------------------------------------------------------------


class TestBlock:
    """Vocabulary and distinct windows of a block of test items.

    Window w is ``tokens[begin[w] : begin[w] + size[w]]``; the items that hold it are
    ``item_ids[owners[owner_start[w] : owner_start[w + 1]]]``.
    """

    __test__ = False
    ARRAYS = ("tokens", "begin", "size", "owner_start", "owners")

    def __init__(self, terms: pa.Array, item_ids: list[str], **arrays: np.ndarray):
        self.terms = terms
        self.item_ids = item_ids
        self.tokens, self.begin, self.size, self.owner_start, self.owners = (arrays[a] for a in self.ARRAYS)

    @classmethod
    def of(cls, rows: list[tuple[str, str]], window: int = WINDOW) -> TestBlock:
        item_ids = sorted({i for i, _ in rows})
        place = {i: k for k, i in enumerate(item_ids)}
        item = np.array([place[i] for i, _ in rows], np.int32)
        n, number, terms = numbered([t for _, t in rows])
        tokens = number[number >= 0].astype(np.int32)
        count = np.where(n, np.maximum(1, n - window + 1), 0)
        row = np.repeat(np.arange(len(n)), count)
        begin = np.repeat(np.cumsum(n) - n, count) + np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        size = np.minimum(n, window)[row]
        return cls(terms, item_ids, tokens=tokens, **_distinct(tokens, begin, size, item[row]))

    def window_terms(self, which: np.ndarray) -> np.ndarray:
        """Token numbers of windows, a row each; beyond a window's size its first token stands."""
        k = np.arange(int(self.size[which].max(initial=1)))
        return self.tokens[self.begin[which][:, None] + np.where(k < self.size[which][:, None], k, 0)]

    def file_under(self, df: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(start, windows): the windows by their rarest term, given the terms' counts in the whole index."""
        rarest = np.empty(len(self.begin), np.int32)
        for a in range(0, len(rarest), 1 << 16):
            terms = self.window_terms(np.arange(a, min(a + (1 << 16), len(rarest))))
            rarest[a : a + len(terms)] = terms[np.arange(len(terms)), df[terms].argmin(axis=1)]
        order = np.argsort(rarest, kind="stable")
        return np.concatenate([[0], np.cumsum(np.bincount(rarest, minlength=len(self.terms)))]), order

    def pack(self) -> bytes:
        out = io.BytesIO()
        arrays = {a: getattr(self, a) for a in self.ARRAYS}
        np.savez(out, terms=np.frombuffer(joined(self.terms), np.uint8), items=np.frombuffer(json.dumps(self.item_ids).encode(), np.uint8), **arrays)
        return out.getvalue()

    @classmethod
    def unpack(cls, raw: bytes) -> TestBlock:
        held = np.load(io.BytesIO(raw))
        return cls(split_words(held["terms"].tobytes()), json.loads(held["items"].tobytes()), **{a: held[a] for a in cls.ARRAYS})


def _distinct(tokens: np.ndarray, begin: np.ndarray, size: np.ndarray, item: np.ndarray) -> dict[str, np.ndarray]:
    """Windows of equal tokens become one, which lists its items."""
    h = size.astype(np.uint64)
    most = int(size.max(initial=0))
    for k in range(most):
        inside = k < size
        h[inside] = (h[inside] + tokens[begin[inside] + k].astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    order = np.argsort(h, kind="stable")
    begin, size, item, h = begin[order], size[order], item[order], h[order]
    same = np.zeros(len(h), bool)
    same[1:] = (h[1:] == h[:-1]) & (size[1:] == size[:-1])
    for k in range(most):  # equal hashes prove nothing
        at = np.flatnonzero(same & (k < size))
        same[at] = tokens[begin[at] + k] == tokens[begin[at - 1] + k]
    window = np.cumsum(~same) - 1
    pair = np.unique(window * (int(item.max(initial=0)) + 1) + item)
    owner = pair % (int(item.max(initial=0)) + 1)
    counts = np.bincount(pair // (int(item.max(initial=0)) + 1), minlength=int((~same).sum()))
    return {"begin": begin[~same], "size": size[~same], "owner_start": np.concatenate([[0], np.cumsum(counts)]), "owners": owner.astype(np.int32)}


def _write_blocks(test: DataFrame, item_col: str, text_col: str, folder: str, window: int, block_bytes: int) -> list[str]:
    """Files of the test side's blocks, written by tasks; the driver gets their names."""
    from pyspark import TaskContext

    rows = test.select(F.coalesce(F.col(item_col).cast("string"), F.lit("")).alias("item"), F.coalesce(text_col, F.lit("")).alias("text"))
    size = rows.agg(F.sum(F.octet_length("text") + F.octet_length("item"))).first()[0] or 0

    def run(batches):
        part, held, n = TaskContext.get().partitionId(), [], 0

        def flush():
            path = f"{folder}/block-{part:05d}-{n:05d}"
            put_file(path, TestBlock.of([x for b in held for x in zip(*(b.column(c).to_pylist() for c in ("item", "text")))], window).pack())
            return pa.RecordBatch.from_pydict({"path": [path]})

        for batch in batches:
            for piece in slices(batch, "text", block_bytes):
                if held and sum(b.nbytes for b in held) + piece.nbytes > block_bytes:
                    yield flush()
                    held, n = [], n + 1
                held.append(piece)
        if held:
            yield flush()

    spread = rows.coalesce(max(1, -(-size // block_bytes)))
    return sorted(r["path"] for r in spread.mapInArrow(run, "path string").collect())


def _file_blocks(index: DataFrame, blocks: list[str]) -> None:
    """Count every block's terms in the index, and file the windows under their rarest terms."""
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = StructType.fromDDL("block int, term int, n bigint")
    arrow = to_arrow_schema(schema)

    def count(batches):
        for batch in batches:
            for b, path in enumerate(blocks):
                block = _loaded(path)
                total = np.zeros(len(block.terms), np.int64)
                for k in range(batch.num_rows):
                    number = pc.index_in(split_words(batch.column("terms")[k].as_py()), block.terms)
                    known = np.flatnonzero(number.is_valid())
                    n = np.frombuffer(batch.column("lengths")[k].as_py(), "<i4")
                    total[number.take(pa.array(known)).to_numpy()] += n[known]
                at = np.flatnonzero(total)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), b), pa.int32()), pa.array(at, pa.int32()), pa.array(total[at])], schema=arrow)

    counted = index.select("terms", "lengths").mapInArrow(count, schema).groupBy("block", "term").agg(F.sum("n").alias("n"))

    def file(table: pa.Table) -> pa.Table:
        b = table.column("block")[0].as_py()
        block = _loaded(blocks[b])
        df = np.zeros(len(block.terms), np.int64)
        df[table.column("term").to_numpy()] = table.column("n").to_numpy()
        out = io.BytesIO()
        start, order = block.file_under(df)
        np.savez(out, start=start, order=order.astype(np.int32))
        put_file(f"{blocks[b]}.filed", out.getvalue())
        return pa.table({"block": pa.array([b], pa.int32())})

    # blocks without a counted term get no file: nothing of them can match
    counted.groupBy("block").applyInArrow(file, "block int").count()


_held: dict[str, object] = {}


def _loaded(path: str) -> TestBlock:
    """The block of a file; a worker keeps one."""
    if path not in _held:
        _held.clear()
        _held[path] = TestBlock.unpack(get_file(path))
    return _held[path]


def _filed(path: str) -> tuple[np.ndarray, np.ndarray]:
    if f"{path}.filed" not in _held:
        found = np.load(io.BytesIO(get_file(f"{path}.filed")))
        _held[f"{path}.filed"] = (found["start"], found["order"])
    return _held[f"{path}.filed"]


def block_matches(shard: Shard, block: TestBlock, start: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(window, position of its first word) of all occurrences of the block's windows in the shard."""
    number = pc.index_in(shard.terms, block.terms)
    known = np.flatnonzero(number.is_valid())
    own = np.full(len(block.terms), -1, np.int64)  # vocabulary number -> term of the shard
    vocabulary = number.take(pa.array(known)).to_numpy()
    own[vocabulary] = known
    n = start[vocabulary + 1] - start[vocabulary]
    ends = np.cumsum(n)
    which = order[np.repeat(start[vocabulary], n) + np.arange(int(n.sum())) - np.repeat(ends - n, n)]
    out_window, out_at = [], []
    for a in range(0, len(which), 1 << 16):
        some = which[a : a + (1 << 16)]
        terms = own[block.window_terms(some)]
        live = (terms >= 0).all(axis=1)
        some, terms = some[live], terms[live]
        if len(some):
            row, at = shard.phrases(terms, block.size[some])
            out_window.append(some[row])
            out_at.append(at)
    if not out_window:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(out_window), np.concatenate(out_at)


def contamination(index: DataFrame, test: DataFrame, id_col: str = "doc_id", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Per document of the index: id, n_words, n_hit (words inside an occurrence of a window), the items that occur,
    and the hit runs as word positions [start, end)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    folder = fresh_path(index.sparkSession, "test-blocks")
    blocks = _write_blocks(test, item_col, item_text_col, folder, window, block_bytes)
    _file_blocks(index, blocks)
    schema = StructType().add(id_col, index.schema["ids"].dataType.elementType)
    for f in StructType.fromDDL("n_words bigint, n_hit bigint, items array<string>, hit_runs array<struct<start:bigint,end:bigint>>"):
        schema = schema.add(f)
    arrow = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            shards = list(_shards(batch))
            edges = [np.zeros(s.length + 1, np.int32) for _, s in shards]
            items: list[list[set[str]]] = [[set() for _ in s.n_words] for _, s in shards]
            for path in blocks:
                block = _loaded(path)
                try:
                    start, order = _filed(path)
                except FileNotFoundError:
                    continue
                for (_, s), edge, named in zip(shards, edges, items):
                    win, at = block_matches(s, block, start, order)
                    np.add.at(edge, at, 1)
                    np.add.at(edge, at + block.size[win], -1)
                    for d, w in set(zip(s.document(at).tolist(), win.tolist())):
                        named[d].update(block.item_ids[i] for i in block.owners[block.owner_start[w] : block.owner_start[w + 1]].tolist())
            for (ids, s), edge, named in zip(shards, edges, items):
                inside = np.cumsum(edge) > 0
                total = np.concatenate([[0], np.cumsum(inside)])
                n_hit = total[s.first[1:]] - total[s.first[:-1]]
                turn = np.diff(np.concatenate([[0], inside.view(np.int8), [0]]))
                begins, ends = np.flatnonzero(turn == 1), np.flatnonzero(turn == -1)
                doc = s.document(begins)
                runs: list[list[dict]] = [[] for _ in named]
                for d, a, b in zip(doc.tolist(), (begins - s.first[doc]).tolist(), (ends - s.first[doc]).tolist()):
                    runs[d].append({"start": a, "end": b})
                columns = [ids, pa.array(s.n_words), pa.array(n_hit), [sorted(x) for x in named], runs]
                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, f.type) for c, f in zip(columns, arrow)], schema=arrow)

    return index.mapInArrow(run, schema)


def is_contaminated(n_hit, n_words):
    """At least one word in twenty is hit."""
    return (F.col(n_hit) > 0) & (F.col(n_hit) * 20 >= F.col(n_words))


def keep_clean(docs: DataFrame, test: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` without contaminated rows. Same columns.

    Whether a row goes depends on its text alone, so the index is keyed by the text's digest: ids may be null or stand on many rows.
    """
    spark, names = docs.sparkSession, docs.columns
    neutral = docs.toDF(*[f"_k{i}" for i in range(len(names))])
    digest = F.unhex(F.sha2(F.coalesce(F.col(f"_k{names.index(text_col)}"), F.lit("")), 256))
    keyed = neutral.select(digest.alias("_digest"), F.col(f"_k{names.index(text_col)}").alias("_text"))
    mark = made()
    found = contamination(build_index(keyed, "_digest", "_text"), test, "_digest")
    bad = materialize(found.filter(is_contaminated("n_hit", "n_words")).select("_digest").distinct(), "contaminated")
    drop_made(spark, mark, keep=[latest()])  # the index has answered
    if bad.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        bad = F.broadcast(bad)  # 32 bytes a row
    return neutral.join(bad, digest == F.col("_digest"), "left_anti").toDF(*names)


def contamination_digests(docs: DataFrame, test: DataFrame, window: int = WINDOW) -> DataFrame:
    found = contamination(build_index(docs), test, window=window)
    return found.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        is_contaminated("n_hit", "n_words").alias("contaminated"),
    )
