"""Shared plumbing of the training-data operators: Arrow batches, shared tables, small helpers."""

from __future__ import annotations

import gc
from collections.abc import Callable, Iterator
from contextlib import suppress

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from ..sources.shared import drop_path, fresh_path  # noqa: F401

#: Raw bytes of text that a Python worker decodes at a time; bounds its memory whatever the batch holds.
SLICE_BYTES = 2 << 20


def tables(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def materialize(df: DataFrame, label: str, **options) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage is cut, no executor owns it."""
    spark = df.sparkSession
    path = fresh_path(spark, label)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def store_of(uri: str):
    """(pyarrow file system, path) of a folder of the shared store; any scheme pyarrow can open."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    if uri.startswith("/"):
        return fs.LocalFileSystem(), uri
    return fs.FileSystem.from_uri(uri)


def put_file(uri: str, data: bytes) -> None:
    """Write a file of the shared store whole: under a name of its own, then renamed, so retried and speculative
    tasks leave one whole file."""
    import uuid

    store, path = store_of(uri)
    store.create_dir(path.rpartition("/")[0], recursive=True)
    own = f"{path}.{uuid.uuid4().hex}"
    with store.open_output_stream(own) as f:
        f.write(data)
    try:
        store.move(own, path)
    except OSError:  # a store that doesn't move over the file of another attempt: its content is the same
        store.delete_file(own)
        if not store.get_file_info(path).is_file:
            raise


def get_file(uri: str) -> bytes:
    store, path = store_of(uri)
    with store.open_input_stream(path) as f:
        return f.read()


def slices(batch: pa.RecordBatch, column: str, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows whose ``column`` holds about ``most`` bytes; a longer row stands alone."""
    sizes = pc.binary_length(batch.column(column)).to_pylist()
    start = held = 0
    for i, n in enumerate(sizes):
        if held and held + (n or 0) > most:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n or 0
    if start < batch.num_rows:
        yield batch.slice(start)


def int_lists(rows: list) -> pa.Array:
    """array<int> column from numpy rows, without a Python object per number."""
    import numpy as np

    ends = np.cumsum([0, *map(len, rows)], dtype=np.int32)
    flat = np.concatenate([np.asarray(r, np.int32) for r in rows]) if rows else np.zeros(0, np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))


def texts_of(batch: pa.RecordBatch, column: str = "text") -> list[str]:
    """The column's strings; null counts as the empty text."""
    return [x or "" for x in batch.column(column).to_pylist()]


def per_batch(df: DataFrame, text_col: str, keep: list[str], out_schema: str, fn) -> DataFrame:
    """Map whole texts in bounded slices: ``fn(list[str]) -> list of Arrow-convertible columns``.

    ``keep`` columns (the text may be one) pass through unchanged in front of the computed ones, whose
    names must be new. Only ``keep`` and ``text_col`` are read: other columns never reach Python.
    """
    from pyspark.sql.types import StructType

    source = df.select(*keep, *[text_col] * (text_col not in keep))
    extra = StructType.fromDDL(out_schema)
    clash = {f.name.lower() for f in extra} & {k.lower() for k in keep}
    if clash:
        raise ValueError(f"columns {sorted(clash)} would be computed and kept at once")
    schema = StructType([*source.select(*keep).schema.fields, *extra.fields])
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for part in slices(batch, text_col):
                gc.disable()  # a slice makes millions of strings and no cycles: collections only walk them
                try:
                    columns = fn(texts_of(part, text_col))
                finally:
                    gc.enable()
                kept = [part.column(c).cast(arrow.field(i).type) for i, c in enumerate(keep)]
                made = [c if isinstance(c, pa.Array) else pa.array(c, type=arrow.field(len(keep) + i).type) for i, c in enumerate(columns)]
                yield pa.RecordBatch.from_arrays([*kept, *made], schema=arrow)

    return source.mapInArrow(run, schema)


def with_computed(df: DataFrame, text_col: str, out_schema: str, fn) -> tuple[DataFrame, list[str]]:
    """All columns of ``df`` under neutral names, and computed ones: no name of ``df`` can clash with them.

    Returns the frame and, for :func:`restore`, the names to go back to.
    """
    names = df.columns
    neutral = [f"_k{i}" for i in range(len(names))]
    return per_batch(df.toDF(*neutral), neutral[names.index(text_col)], neutral, out_schema, fn), names


def restore(df: DataFrame, names: list[str]) -> DataFrame:
    return df.select([f"_k{i}" for i in range(len(names))]).toDF(*names)


class UnitMemo:
    """Bounded memo of encoded text units for one worker process.

    Units asked for a second time are remembered (at most ``most``); units asked for once are on trial, in
    two generations of half as many, so the long tail of rare words doesn't push out the common ones.
    """

    def __init__(self, most: int):
        self.most = most
        self.known: dict[str, bytes] = {}
        self.trial: dict[str, bytes] = {}
        self.before: dict[str, bytes] = {}

    def join(self, cuts: list[list[str]], make: Callable[[list[str]], dict[str, bytes]]) -> list[bytes]:
        """Per list of units their codes in a row; ``make`` encodes units that the memo lacks."""
        get = self.known.get
        out: list[list] = []
        fresh: dict[str, int] = {}
        missing: list[tuple[list, int, str]] = []
        for units in cuts:
            codes = list(map(get, units))
            out.append(codes)
            i = -1
            with suppress(ValueError):  # none is left
                while True:
                    i = codes.index(None, i + 1)
                    missing.append((codes, i, units[i]))
                    fresh[units[i]] = fresh.get(units[i], 0) + 1
        codes_of = self._look_up(fresh, make)
        for codes, i, u in missing:
            codes[i] = codes_of[u]
        return list(map(b"".join, out))

    def _look_up(self, fresh: dict[str, int], make: Callable[[list[str]], dict[str, bytes]]) -> dict[str, bytes]:
        found = {u: self.trial[u] for u in fresh.keys() & self.trial.keys()}
        found |= {u: self.before[u] for u in (fresh.keys() & self.before.keys()) - found.keys()}
        self.known |= found
        made = make([u for u in fresh if u not in found])
        for u, code in made.items():
            (self.known if fresh[u] > 1 else self.trial)[u] = code
        if len(self.trial) > self.most // 2:
            self.trial, self.before = {}, self.trial
        if len(self.known) > self.most:  # on trial again
            self.known, self.before = {}, self.known
        return found | made
