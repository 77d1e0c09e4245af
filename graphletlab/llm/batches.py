"""Arrow batches in, Arrow batches out: the frame in which this subpackage's Python operators run."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from graphletlab.session import ship_package

#: Bytes of input that one call of an operator's function works on, and the documents at most.
SLICE_BYTES, SLICE_ROWS = 4 << 20, 512
_TRIM = getattr(ctypes.CDLL(None), "malloc_trim", None)


def slices(batch: pa.RecordBatch, most_rows: int = SLICE_ROWS, most_bytes: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cuts a batch into runs of rows of bounded size; one row larger than the bound stands alone."""
    n = batch.num_rows
    if n == 0:
        return
    per_row = max(1, batch.nbytes // n)
    step = int(max(1, min(most_rows, most_bytes // per_row)))
    for at in range(0, n, step):
        yield batch.slice(at, step)


def release_memory() -> None:
    """Gives back to the system what Arrow and the C library hold but don't use, so that a worker's size stays that of one slice."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


def struct_of(fields: dict[str, str]) -> T.StructType:
    return T.StructType([T.StructField(name, T._parse_datatype_string(kind)) for name, kind in fields.items()])


def without(columns: list[str], names) -> list[str]:
    """Columns that no name clashes with; Spark's names don't tell case apart."""
    taken = {x.lower() for x in names}
    return [c for c in columns if c.lower() not in taken]


def append_columns(df: DataFrame, make: Callable[[], Callable], inputs: list[str], fields: dict[str, str], keep: list[str] | None = None) -> DataFrame:
    """keep's columns (all, if None) and new ones.

    make() runs once a task and gives a function from the input columns of a slice (as Arrow arrays) to a list
    of Arrow arrays in the order of fields. An input column with the name of a new one is replaced.
    """
    ship_package(df.sparkSession)
    kept = without(df.columns if keep is None else keep, fields)
    used = list(dict.fromkeys([*kept, *inputs]))
    src = df.select(*[df[c] for c in used])
    schema = T.StructType([*(src.schema[c] for c in kept), *struct_of(fields).fields])
    names = [*kept, *fields]
    places = [used.index(c) for c in inputs]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            for part in slices(batch):
                new = work(*[part.column(i) for i in places])
                yield pa.RecordBatch.from_arrays([*(part.column(i) for i in range(len(kept))), *new], names=names)
                del new
        del work
        release_memory()  # a worker outlives its task

    return src.mapInArrow(run, schema)


def emit_rows(df: DataFrame, make: Callable[[], Callable], inputs: list[str], fields: dict[str, str]) -> DataFrame:
    """Any number of rows for each input row: make() gives a function from input arrays to a list of equally long output arrays."""
    ship_package(df.sparkSession)
    used = list(dict.fromkeys(inputs))
    places, names = [used.index(c) for c in inputs], list(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            for part in slices(batch):
                yield pa.RecordBatch.from_arrays(work(*[part.column(i) for i in places]), names=names)
        del work
        release_memory()  # a worker outlives its task

    return df.select(*[df[c] for c in used]).mapInArrow(run, struct_of(fields))


def whole_runs(batches: Iterator[pa.RecordBatch], keys: int, least_rows: int = 4096) -> Iterator[tuple[pa.RecordBatch, list[int]]]:
    """Batches of whole runs of rows with equal first `keys` columns (without nulls), and where runs start, with the end. Runs come together, as in sorted rows."""
    waiting: list[pa.RecordBatch] = []

    def given(parts: list[pa.RecordBatch]) -> tuple[pa.RecordBatch, np.ndarray]:
        whole = pa.concat_batches(parts)
        new = np.zeros(whole.num_rows, bool)
        new[0] = True
        for k in range(keys):
            x = whole.column(k).to_numpy(zero_copy_only=False)
            new[1:] |= x[1:] != x[:-1]
        return whole, np.flatnonzero(new)

    for batch in batches:
        if not batch.num_rows:
            continue
        waiting.append(batch)
        if sum(b.num_rows for b in waiting) < least_rows:
            continue
        whole, starts = given(waiting)
        if len(starts) > 1:  # the last run may go on
            yield whole.slice(0, int(starts[-1])), starts.tolist()
            waiting = [whole.slice(int(starts[-1]))]
        else:
            waiting = [whole]
    if waiting:
        whole, starts = given(waiting)
        yield whole, [*starts.tolist(), whole.num_rows]


def as_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 of each text; null as empty."""
    return [x or b"" for x in column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()]


def as_text(column: pa.Array) -> list[str]:
    return [x or "" for x in column.to_pylist()]


def lists(parts: list[np.ndarray], kind: pa.DataType) -> pa.Array:
    """A list array of numpy arrays."""
    offsets = np.zeros(len(parts) + 1, np.int32)
    np.cumsum([len(p) for p in parts], out=offsets[1:])
    flat = np.concatenate(parts) if parts else np.zeros(0)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat, kind))


class TwoAges(dict):
    """A cache with a bound: fills up to limit, then what was used last lives on for one more age. fill(keys) gives values."""

    def __init__(self, make: Callable, limit: int):
        super().__init__()
        self.make, self.limit, self.old = make, limit, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        if len(self) >= self.limit:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value
