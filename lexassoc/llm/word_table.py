"""A bounded table from short byte strings to lists of ids, in flat arrays: whole columns are looked up and added at once.

A string is known by two 64-bit hashes, so a wrong match has a chance of about 2^-128 an entry. A cell is a slot of an
open-addressed array, found by linear probing; ids lie end to end in one array.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_rng = np.random.default_rng(20250301)
_BYTES = _rng.integers(0, 1 << 64, (2, 256), np.uint64)
_BASES = [int(x) | 1 for x in _rng.integers(0, 1 << 63, 2, np.uint64)]
_LEAST_BITS = 12


def hashes(strings: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Two hashes and the size in bytes of each string of an array without nulls; the first hash is never 0."""
    _, offsets, data = strings.buffers()
    ends = np.frombuffer(offsets, np.int64 if pa.types.is_large_string(strings.type) else np.int32)[strings.offset : strings.offset + len(strings) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]] if data is not None else np.zeros(0, np.uint8)
    ends = ends - ends[0]
    size = np.diff(ends)
    out = []
    for byte, base in zip(_BYTES, _BASES, strict=True):
        up = np.full(len(raw) + 1, base, np.uint64)
        up[0] = 1
        np.multiply.accumulate(up, out=up)
        sums = np.zeros(len(raw) + 1, np.uint64)
        np.cumsum(byte[raw] * up[:-1], out=sums[1:])
        down = np.full(len(raw) + 1, pow(base, -1, 1 << 64), np.uint64)
        down[0] = 1
        np.multiply.accumulate(down, out=down)
        h = (sums[ends[1:]] - sums[ends[:-1]]) * down[ends[:-1]] + size.astype(np.uint64) * byte[0]
        h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        out.append(h ^ (h >> np.uint64(31)))
    out[0][out[0] == 0] = 1
    return out[0], out[1], size


class WordTable:
    """Entries (first hash, second hash) -> (start, size) in `ids`."""

    def __init__(self) -> None:
        self.count, self.used = 0, 0
        self.ids = np.empty(1 << 14, np.uint32)
        self._slots(_LEAST_BITS)

    def _slots(self, bits: int) -> None:
        self.mask = (1 << bits) - 1
        self.first, self.second = np.zeros(1 << bits, np.uint64), np.zeros(1 << bits, np.uint64)
        self.start, self.size = np.zeros(1 << bits, np.int32), np.zeros(1 << bits, np.uint16)

    def find(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The slot of each entry, or -1."""
        out = np.full(len(a), -1, np.int64)
        live = np.arange(len(a))
        at = (a & np.uint64(self.mask)).astype(np.int64)
        while len(live):
            seen = self.first[at]
            same = (seen == a[live]) & (self.second[at] == b[live])
            out[live[same]] = at[same]
            go = ~same & (seen != 0)
            live, at = live[go], (at[go] + 1) & self.mask
        return out

    def put(self, flat: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Lists of ids at the end of `ids`; where each begins."""
        need = self.used + len(flat)
        if need > len(self.ids):
            grown = np.empty(max(need, 2 * len(self.ids)), np.uint32)
            grown[: self.used] = self.ids[: self.used]
            self.ids = grown
        self.ids[self.used : need] = flat
        start = self.used + np.cumsum(size) - size
        self.used = need
        return start

    def add(self, a: np.ndarray, b: np.ndarray, start: np.ndarray, size: np.ndarray) -> None:
        """Distinct entries that aren't there yet, of fewer than 2^16 ids; at most three quarters of the slots are in use."""
        if 4 * (self.count + len(a)) > 3 * self.mask:
            held = np.flatnonzero(self.first)
            old = [x[held] for x in (self.first, self.second, self.start, self.size)]
            self._slots(max(_LEAST_BITS, (4 * (self.count + len(a)) // 3 + 1).bit_length()))
            self._place(*old)
        self._place(a, b, start, size)
        self.count += len(a)

    def _place(self, a: np.ndarray, b: np.ndarray, start: np.ndarray, size: np.ndarray) -> None:
        live = np.arange(len(a))
        at = (a & np.uint64(self.mask)).astype(np.int64)
        owner = np.empty(self.mask + 1, np.int32)
        while len(live):
            free = self.first[at] == 0
            owner[at[free]] = live[free]  # of several for one slot the last stays
            won = free & (owner[at] == live)
            mine, slot = live[won], at[won]
            self.first[slot], self.second[slot], self.start[slot], self.size[slot] = a[mine], b[mine], start[mine], size[mine]
            live, at = live[~won], at[~won]
            at = np.where(self.first[at] == 0, at, (at + 1) & self.mask)
