"""Sets of word shingles as sorted 64-bit hashes, and min-wise signatures of them, for whole batches in numpy.

Words are runs of bytes other than space and 9 to 13, after A-Z is lowered; a shingle is `width` words in a row. A text
with fewer words is one shingle of all of them; one without words has no shingle. Hashes mix a random value per byte
and place, so equal shingles always agree and different ones collide with a chance of about 2^-60.
"""

from __future__ import annotations

import numpy as np

WIDTH = 5

np.seterr(over="ignore")
_rng = np.random.default_rng(20240229)
_BYTE = _rng.integers(0, 1 << 64, 256, np.uint64)
_BYTE[65:91] = _BYTE[97:123]
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_P, _Q = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_P_BACK = np.uint64(pow(int(_P), -1, 1 << 64))


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def words(data: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A hash for each word of texts laid end to end, and the number of words of each; ends has len(texts) + 1 places."""
    n = len(data)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(len(ends) - 1, np.int64)
    inside = ~_SPACE[data]
    edge = np.zeros(n + 1, bool)
    edge[ends] = True
    before = np.concatenate([[False], inside[:-1]])
    after = np.concatenate([inside[1:], [False]])
    start = np.flatnonzero(inside & (~before | edge[:n]))
    stop = np.flatnonzero(inside & (~after | edge[1:])) + 1
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTE[data] * _powers(_P, n))])
    h = (sums[stop] - sums[start]) * _powers(_P_BACK, n)[start]
    h = mixed(h + (stop - start).astype(np.uint64) * _Q)
    return h, np.diff(np.searchsorted(start, ends))


def sets(data: np.ndarray, ends: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, ascending within it, laid end to end; and where each text's begin and end."""
    h, n = words(data, ends)
    first = np.concatenate([[0], np.cumsum(n)])
    full = np.zeros(max(0, len(h) - width + 1), np.uint64)
    for k in range(width):
        full = full * _Q + h[k : k + len(full)]
    full = mixed(full)
    sizes = np.where(n >= width, n - width + 1, np.minimum(n, 1))
    at = np.concatenate([[0], np.cumsum(sizes)])
    out = np.empty(at[-1], np.uint64)
    bounds = at.tolist()
    for i, (a, b, s, k) in enumerate(zip(bounds, bounds[1:], first.tolist(), n.tolist(), strict=False)):
        if k >= width:
            out[a:b] = full[s : s + b - a]
            out[a:b].sort()
        elif k:
            whole = np.uint64(k)
            for x in h[s : s + k]:
                whole = whole * _P + x
            out[a] = mixed(np.array([whole ^ _Q]))[0]
    if not len(out):
        return out, at
    new = np.ones(len(out), bool)
    new[1:] = out[1:] != out[:-1]
    new[at[:-1][sizes > 0]] = True
    return out[new], np.concatenate([[0], np.cumsum(new)])[at]


def signatures(values: np.ndarray, at: np.ndarray, count: int, seed: int = 7) -> np.ndarray:
    """A row of `count` 16-bit min-wise values per text; zeros for texts without shingles."""
    size = np.diff(at)
    out = np.zeros((len(size), count), np.uint16)
    some = size > 0
    if some.any():
        factor = np.random.default_rng(seed).integers(0, 1 << 63, count, np.uint64) * np.uint64(2) + np.uint64(1)
        starts = at[:-1][some]
        for k in range(count):
            least = np.minimum.reduceat(values * factor[k], starts)
            out[some, k] = (least >> np.uint64(20)) & np.uint64(0xFFFF)
    return out


def common(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two ascending sets."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return int(np.count_nonzero(b[at] == a))
