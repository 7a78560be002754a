"""Accessor variety over packed segments: a run of units is one whole number, and no run is a row before it is summed up.

A place's window is the run of most + 1 units that begins there, cut at the segment's end, with the first unit on top. All
shorter runs are beginnings of windows, and a run's neighbours are the runs one longer: those that begin with it, and those
that end with it; what they don't account for stands at an edge, where each occurrence is a neighbour of its own. So windows
are summed up inside each partition, meet by their first two units, and give the runs with their right sides; these meet
once more by their own units, where the left sides are added.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from lexassoc.operators.coded import TooMany, _chunks, _opened, _Sums, _times, units_of

#: Parts that runs are dealt to by their units, and rows of a batch.
_PARTS, _ROWS = 1024, 1 << 16
_ARROW = pa.schema([("part", pa.int32()), ("data", pa.list_(pa.binary()))])
_SCHEMA = "part int, data array<binary>"


def windows(codes: np.ndarray, size: int, bits: int) -> np.ndarray:
    """The window of `size` units at every place; 0 where no unit stands."""
    padded = np.concatenate([codes, np.zeros(size, codes.dtype)]).astype(np.int64)
    out, alive = np.zeros(len(codes), np.int64), np.ones(len(codes), bool)
    for k in range(size):
        unit = padded[k : k + len(codes)] * alive
        alive = unit > 0
        out = out << bits | unit
    return out


def _grouped(keys: np.ndarray, *sums: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct sorted keys with the sums over each."""
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.flatnonzero(np.diff(keys, prepend=-1))
    return keys[first], *(np.add.reduceat(s[order], first) if len(first) else s for s in sums)


def _blobs(part: np.ndarray, *columns: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Columns cut by part, which is sorted."""
    starts = np.flatnonzero(np.diff(part, prepend=-1))
    ends = np.append(starts[1:], len(part))
    for i in range(0, len(starts), 256):
        rows = [[c[a:b].tobytes() for c in columns] for a, b in zip(starts[i : i + 256], ends[i : i + 256], strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(part[starts[i : i + 256]], pa.int32()), pa.array(rows, pa.list_(pa.binary()))], schema=_ARROW)


def _columns(batches: Iterator[pa.RecordBatch], n: int) -> list[np.ndarray]:
    held: list[list[bytes]] = [[] for _ in range(n)]
    for b in batches:
        for row in b.column(1).to_pylist():
            for own, x in zip(held, row, strict=True):
                own.append(x)
    return [np.frombuffer(b"".join(x), np.int64) for x in held]


def runs_of(keys: np.ndarray, n: np.ndarray, size: int, bits: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Of sorted distinct windows with their numbers, the runs of 1, 2, ... size units with theirs."""
    out = []
    for k in range(1, size + 1):
        own = keys >> bits * (size - k)
        there = (own & ((1 << bits) - 1)) > 0
        out.append(_grouped(own[there], n[there]))
    return out


def _sided(runs: list[tuple[np.ndarray, np.ndarray]], bits: int, least: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(run, freq, right, left) to be summed up by run: left has the left neighbours' number less what they account for."""
    for k, (own, freq) in enumerate(runs, 1):
        zero = np.zeros(len(own), np.int64)
        if k < len(runs):
            longer, theirs = runs[k]
            at = np.searchsorted(own, longer >> bits)
            right = freq + np.bincount(at, minlength=len(own)).astype(np.int64) - np.rint(np.bincount(at, theirs, len(own))).astype(np.int64)
            kept = (right >= least) | (k == 1)  # a single unit's right side is in several parts
            yield own[kept], freq[kept], right[kept], zero[kept]
        if k > 1:
            tail, count, inner = _grouped(own & ((1 << bits * (k - 1)) - 1), zero + 1, freq)
            yield tail, np.zeros(len(tail), np.int64), np.zeros(len(tail), np.int64), count - inner


def accessor_variety(chunks: DataFrame, most: int, min_av: int, side: str, prune: bool) -> DataFrame:
    """(surface, av, freq) of runs of at most `most` one-letter units of packed segments; TooMany if a window is no whole number.

    prune leaves runs out, before their left sides are known, whose right side is too small.
    """
    names = units_of(chunks)
    size, bits = most + 1, max(1, len(names).bit_length())
    if bits * size > 63 or (pc.max(pc.utf8_length(names)).as_py() or 1) > 1:
        raise TooMany("units")
    least = min_av if prune and side != "left" else 0
    shared = chunks.sparkSession.sparkContext.broadcast(names)

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = _Sums()
        for row in _chunks(batches):
            codes, mults = _opened(row, shared.value)
            own, here = windows(codes, size, bits), codes > 0
            sums.put(*_grouped(own[here], _times(codes, mults)[here]))
        sums.merge()
        yield from _blobs(sums.keys >> bits * (size - 2), sums.keys, sums.sums)

    def sided(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        runs = runs_of(*_grouped(*_columns(batches, 2)), size, bits)
        found = [np.concatenate(x) for x in zip(*_sided(runs, bits, least), strict=True)]
        part = _part(found[0])
        order = np.argsort(part, kind="stable")
        yield from _blobs(part[order], *(x[order] for x in found))

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, freq, right, left = _grouped(*_columns(batches, 4))
        av = {"left": freq + left, "right": right, "min": np.minimum(freq + left, right)}[side]
        kept = (freq > 0) & (av >= min_av)
        keys, freq, av = keys[kept], freq[kept], av[kept]
        for i in range(0, len(keys), _ROWS):
            k = keys[i : i + _ROWS]
            surface = pa.array([""] * len(k), pa.string())
            for place in range(most - 1, -1, -1):
                code = (k >> bits * place) & ((1 << bits) - 1)
                letter = pc.fill_null(shared.value.take(pa.array(code - 1, pa.int64(), mask=code == 0)), "")
                surface = pc.binary_join_element_wise(surface, letter, "")
            yield pa.RecordBatch.from_arrays([surface, pa.array(av[i : i + _ROWS]), pa.array(freq[i : i + _ROWS])], ["surface", "av", "freq"])

    by_start = chunks.filter("kind = 0").mapInArrow(placed, _SCHEMA).repartition("part")
    by_run = by_start.mapInArrow(sided, _SCHEMA).repartition("part")
    return by_run.mapInArrow(joined, "surface string, av long, freq long")


def _part(keys: np.ndarray) -> np.ndarray:
    mixed = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return (mixed >> np.uint64(40)).astype(np.int64) % _PARTS
