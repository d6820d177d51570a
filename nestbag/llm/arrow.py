"""Small helpers shared by the operators that hand Arrow batches to numpy."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterable, Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark import TaskContext

#: Rows and bytes of a piece that an operator works on at once; Spark's own batches may be larger (64 MB by default).
ROWS_IN_PIECE, BYTES_IN_PIECE = 1000, 8 << 20


#: What this worker process keeps between the tasks of one stage, by stage and name.
_KEPT: dict[tuple[int | None, str], Any] = {}


def _stage() -> int | None:
    task = TaskContext.get()
    return task.stageId() if task else None


def kept(name: str, make: Callable[[], Any]) -> Any:
    """What ``make`` gives, made once for all tasks that this worker runs of a stage."""
    key = _stage(), name
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def give_back() -> None:
    """Drop what tasks of other stages have kept in this worker, and return their memory to the system."""
    now = _stage()
    old = [key for key in _KEPT if key[0] != now]
    if old:
        for key in old:
            del _KEPT[key]
        gc.collect()
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
        if trim:
            trim(0)


def pieces(batches: Iterable[pa.RecordBatch], rows: int = ROWS_IN_PIECE, limit: int = BYTES_IN_PIECE) -> Iterator[pa.RecordBatch]:
    """The batches, sliced without copying to ``rows`` rows and about ``limit`` bytes; a larger row stands alone.

    Every task on Arrow batches starts here, so what earlier stages kept goes now.
    """
    give_back()
    for batch in batches:
        a, n = 0, batch.num_rows
        while a < n:
            size = min(rows, n - a)
            while size > 1 and batch.slice(a, size).nbytes > limit:
                size //= 2
            yield batch.slice(a, size)
            a += size


def own_name(taken: Iterable[str], name: str) -> str:
    """``name`` with underscores behind until no column in ``taken`` is called so (Spark's names ignore case)."""
    lower = {x.lower() for x in taken}
    while name.lower() in lower:
        name += "_"
    return name


def as_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column; nulls become empty."""
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return [b"" if x is None else x for x in column.cast(kind).to_pylist()]


def by_size(texts: list[bytes], limit: int = 8 << 20) -> Iterator[tuple[int, int]]:
    """Slices [a, b) of about ``limit`` bytes; a longer text stands alone."""
    a, size = 0, 0
    for i, x in enumerate(texts):
        if size and size + len(x) > limit:
            yield a, i
            a, size = i, 0
        size += len(x)
    if a < len(texts):
        yield a, len(texts)


def fixed_width(column: pa.Array, width: int) -> np.ndarray:
    """A binary column whose values all have ``width`` bytes, as a (rows, width) array."""
    n = len(column)
    if n == 0:
        return np.empty((0, width), np.uint8)
    _, offsets, data = column.buffers()
    kind = np.int64 if pa.types.is_large_binary(column.type) else np.int32
    first = int(np.frombuffer(offsets, kind)[column.offset])
    return np.frombuffer(data, np.uint8, n * width, first).reshape(n, width)


def to_binary(rows: np.ndarray) -> pa.Array:
    """A (rows, width) byte array as a binary column."""
    n, width = rows.shape
    offsets = np.arange(n + 1, dtype=np.int32) * width
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(np.ascontiguousarray(rows).tobytes())])
