"""What the operators of this subpackage share: joins with hot keys, free column names, views of Arrow text."""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.staging import discard, scratch, staged  # noqa: F401  (shared with the other modules)

SLICE_BYTES = 4 << 20
#: Bounds of keyed_join: keys that are broadcast, and rows of a key from which on it can be one of them.
HOT_KEYS, LEAST_HOT = 100_000, 1000


def fresh(taken: Iterable[str], name: str) -> str:
    """name, with as many underscores before it as it takes to clash with no column (case doesn't count)."""
    low = {c.lower() for c in taken}
    while name.lower() in low:
        name = f"_{name}"
    return name


def keyed_join(rows: DataFrame, table: DataFrame, key: str, total: int, how: str = "inner") -> DataFrame:
    """rows joined with a table of one row a key, in which `_n` is the number of rows that have the key.

    Keys of more than `bound` rows are at most total / bound = HOT_KEYS many, so they are broadcast and their rows stay
    where they are; all other keys shuffle, and none of them brings more than `bound` rows to a task. `table` needs
    another column without nulls besides the two; `how` is inner or left.
    """
    bound = max(LEAST_HOT, total // HOT_KEYS)
    value = next(c for c in table.columns if c not in (key, "_n"))
    hot = table.filter(F.col("_n") > bound).drop("_n")
    both = rows.join(F.broadcast(hot), key, "left")
    rest = both.filter(F.col(value).isNull()).select(*rows.columns)
    far = rest.join(table.filter(F.col("_n") <= bound).drop("_n"), key, how)
    return both.filter(F.col(value).isNotNull()).unionByName(far)


def slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Zero-copy slices of about `limit` text bytes, so memory doesn't follow the batch size; a longer row comes alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0)).astype(np.int64)
        ends = np.cumsum(size)
        start = 0
        while start < batch.num_rows:
            base = ends[start] - size[start]
            stop = max(start + 1, int(np.searchsorted(ends, base + limit, side="right")))
            yield batch.slice(start, stop - start)
            start = stop
    trimmed()


def trimmed() -> None:
    """Gives freed memory back to the system: a worker stays for other tasks, and what it keeps counts there."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not glibc
        ctypes.CDLL(None).malloc_trim(0)


def texts(batch: pa.RecordBatch, column: str) -> list[str]:
    """Its texts as strings; null gives an empty one."""
    return pc.fill_null(batch.column(column), "").to_pylist()


def utf8(batch: pa.RecordBatch, column: str) -> tuple[np.ndarray, np.ndarray]:
    """The texts' bytes in one array, and where each begins and the last ends; null counts as empty."""
    col = pc.fill_null(batch.column(column), "").cast(pa.large_binary())
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    _, offsets, data = col.buffers()
    at = np.frombuffer(offsets, np.int64)[col.offset : col.offset + len(col) + 1]
    if data is None or not len(at):
        return np.zeros(0, np.uint8), np.zeros(len(col) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[at[0] : at[-1]], at - at[0]
