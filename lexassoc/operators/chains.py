"""Gradients of a linear chain over sequences that are cut into blocks, by content, so equal stretches are equal blocks.

A block's factors are multiplied once a step, as a matrix from the tag before it to its last tag; pairs of blocks that
come often are blocks of their own. The sequences are chains of blocks, and what their forward and backward sums say of each
kind of block is added up before it goes back to its places. So the sums are those of the single places, whatever the cuts
are. A pack holds some million places and is the same in all steps.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, fields

import numpy as np
import pyarrow as pa

#: Places of a pack; a block begins where a pair of units hashes to 0 modulo CUT, and after MOST places at the latest.
PACK, CUT, MOST = 1 << 22, 2, 16
#: Rounds in which pairs of blocks are joined, and how often a pair must come for that.
ROUNDS, OFTEN = 12, 4
#: Blocks that a chain advances before it is cut; longer sequences are pieces that are joined by their matrices. So many
#: pieces advance at once.
PIECE, LANES = 512, 4096


@dataclass
class Pack:
    """features (kinds, 5); gold (kinds, tags) and moves (tags, tags) as tagged; sizes and opens (begins a sequence) of the
    kinds of block, the longest first, whose places stand in `places`, all first ones, all second ones and so on; the kinds
    that are a pair of earlier ones, and how many each round made; lengths in blocks of the sequences, and their blocks."""

    features: np.ndarray
    gold: np.ndarray
    moves: np.ndarray
    sizes: np.ndarray
    opens: np.ndarray
    places: np.ndarray
    pairs: np.ndarray
    rounds: np.ndarray
    lengths: np.ndarray
    blocks: np.ndarray


_TYPES = {"features": np.int16, "gold": np.int64, "moves": np.int64, "sizes": np.int8, "opens": np.bool_, "places": np.int32, "pairs": np.int32, "rounds": np.int32, "lengths": np.int32, "blocks": np.int32}
_WIDTH = {"features": 5, "gold": 3, "moves": 3, "pairs": 2}
SCHEMA = ", ".join(f"{f.name} binary" for f in fields(Pack))


def row(p: Pack) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([getattr(p, k).astype(t).tobytes()], pa.binary()) for k, t in _TYPES.items()], list(_TYPES))


def opened(batch: pa.RecordBatch) -> Iterator[Pack]:
    for i in range(batch.num_rows):
        own = {k: np.frombuffer(batch.column(k)[i].as_buffer(), t) for k, t in _TYPES.items()}
        yield Pack(**{k: x.reshape(-1, _WIDTH[k]) if k in _WIDTH else x for k, x in own.items()})


def pack(features: np.ndarray, of: np.ndarray, first: np.ndarray, tags: np.ndarray) -> Pack:
    """Places, at least one, with the kinds of their features, where sequences begin, and tags, as blocks."""
    n, k = len(of), len(features)
    begins = first | (features[of, 3] % CUT == 0)
    since = np.arange(n) - np.maximum.accumulate(np.where(begins, np.arange(n), 0))
    begins |= since % MOST == 0
    starts = np.flatnonzero(begins)
    size = np.diff(starts, append=n)
    at = np.arange(n) - np.repeat(starts, size)
    rng = np.random.default_rng(0)
    while True:
        draw = rng.integers(1 << 63, size=(MOST, k), dtype=np.uint64)
        keys = np.add.reduceat(draw[at, of], starts) + size.astype(np.uint64) * rng.integers(1 << 63, dtype=np.uint64) + first[starts] * rng.integers(1 << 63, dtype=np.uint64)
        _, example, which = np.unique(keys, return_index=True, return_inverse=True)
        like = starts[example][which]
        if (size[example][which] == size).all() and (first[like] == first[starts]).all() and (of[np.repeat(like, size) + at] == of).all():
            break  # no two blocks share a key by chance
    order = np.argsort(-size[example], kind="stable")
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    from_, sizes = starts[example][order], size[example][order]
    places = [of[from_[: _alive(sizes, t)] + t] for t in range(int(sizes[0]))]
    blocks, opens, pairs, rounds = rank[which], first[starts], [np.zeros((0, 2), np.int64)], []
    many = len(sizes)
    for _ in range(ROUNDS):
        left = rng.random(many) < 0.5
        at = np.flatnonzero(left[blocks[:-1]] & ~left[blocks[1:]] & ~opens[1:])
        kinds, which, times = np.unique(blocks[at] * many + blocks[at + 1], return_inverse=True, return_counts=True)
        often = times >= OFTEN
        joined = at[often[which]]
        blocks[joined] = (many + np.cumsum(often) - 1)[which[often[which]]]
        blocks, opens = np.delete(blocks, joined + 1), np.delete(opens, joined + 1)
        pairs.append(np.stack([kinds[often] // many, kinds[often] % many], 1))
        rounds.append(len(pairs[-1]))
        many += rounds[-1]
    inner = np.flatnonzero(~first[1:])
    return Pack(
        features, np.bincount(of * 3 + tags, minlength=3 * k).reshape(-1, 3), np.bincount(tags[inner] * 3 + tags[inner + 1], minlength=9).reshape(3, 3),
        sizes, first[from_], np.concatenate(places), np.concatenate(pairs), np.array(rounds), np.diff(np.flatnonzero(opens), append=len(opens)), blocks)


def _alive(sizes: np.ndarray, t: int) -> int:
    """How many of sizes, in descending order, are over t."""
    return int(np.searchsorted(-sizes.astype(np.int64), -t, side="left"))


def _scaled(x: np.ndarray) -> np.ndarray:
    return x / (x[0] + x[1] + x[2])


def _ends(matrix: np.ndarray, blocks: np.ndarray, begin: np.ndarray, size: np.ndarray, line: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Forward vectors at the beginning and backward ones at the end of each piece, (tags, pieces)."""
    v, b = np.full((3, len(begin)), 1 / 3), np.full((3, len(begin)), 1 / 3)
    long = np.flatnonzero(np.bincount(line)[line] > 1)
    if len(long):
        own = long[np.argsort(-size[long], kind="stable")]
        whole = np.tile(np.eye(3), (len(own), 1, 1))
        for t in range(int(size[own[0]])):
            n = _alive(size[own], t)
            whole[:n] = whole[:n] @ matrix[blocks[begin[own[:n]] + t]]
            whole[:n] /= whole[:n].max((1, 2), keepdims=True)
        place = np.empty(len(begin), np.int64)
        place[own] = np.arange(len(own))
        for p, q in zip(long[:-1], long[1:], strict=True):
            if line[p] == line[q]:
                v[:, q] = _scaled(v[:, p] @ whole[place[p]])
        for p, q in zip(long[-2::-1], long[:0:-1], strict=True):
            if line[p] == line[q]:
                b[:, p] = _scaled(whole[place[q]] @ b[:, q])
    return v, b


def _weights(p: Pack, matrix: np.ndarray) -> np.ndarray:
    """Of each kind of block, the sums of forward times backward vectors over the likelihoods, (kinds of block, tags, tags)."""
    lengths = p.lengths.astype(np.int64)
    many = -(-lengths // PIECE)
    line = np.repeat(np.arange(len(lengths)), many)
    skip = (np.arange(len(line)) - np.repeat(np.cumsum(many) - many, many)) * PIECE
    begin, size = (np.cumsum(lengths) - lengths)[line] + skip, np.minimum(PIECE, lengths[line] - skip)
    v, b = _ends(matrix, p.blocks, begin, size, line)
    out = np.zeros((9, len(matrix)))
    order = np.argsort(-size, kind="stable")
    cells = np.ascontiguousarray(matrix.reshape(-1, 9).T)
    for a in range(0, len(order), LANES):
        own = order[a : a + LANES]
        _swept(cells, p.blocks, begin[own], size[own], v[:, own], b[:, own], out)
    return out.T.reshape(-1, 3, 3)


def _swept(cells: np.ndarray, blocks: np.ndarray, begin: np.ndarray, size: np.ndarray, v: np.ndarray, b: np.ndarray, out: np.ndarray) -> None:
    """Pieces side by side, the longest first: forward vectors, then backward ones and the sums of both."""
    seen, steps = [], [_alive(size, t) for t in range(int(size[0]))]
    for t, n in enumerate(steps):
        v, which = v[:, :n], blocks[begin[:n] + t]
        m = cells.take(which, axis=1)
        seen.append((v, which, m))
        v = _scaled(v[0] * m[:3] + v[1] * m[3:6] + v[2] * m[6:])
    held, size = [], 0
    for t in range(len(steps) - 1, -1, -1):
        own, which, m = seen.pop()
        n = steps[t]
        after = b[:, :n]
        back = m[::3] * after[0] + m[1::3] * after[1] + m[2::3] * after[2]
        own = own / (own[0] * back[0] + own[1] * back[1] + own[2] * back[2])
        held.append((which, (own[:, None] * after[None]).reshape(9, n)))
        size += n
        if t == 0 or size > out.shape[1]:
            at, by = (np.concatenate(x, axis=-1) for x in zip(*held, strict=True))
            for c in range(9):
                out[c] += np.bincount(at, by[c], out.shape[1])
            held, size = [], 0
        b[:, :n] = _scaled(back)


def gradient(p: Pack, emit: np.ndarray, move: np.ndarray, g_emit: np.ndarray, g_move: np.ndarray) -> None:
    """Adds a pack's gradient of the log-likelihood to g_emit (features, tags) and g_move (tags, tags)."""
    own = sum(emit[p.features[:, c]] for c in range(p.features.shape[1]))
    factor, step = np.exp(own - own.max(1, keepdims=True)), np.exp(move - move.max())
    ends = np.cumsum([0, *(_alive(p.sizes, t) for t in range(int(p.sizes[0])))])
    kinds = [p.places[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
    so_far = [np.where(p.opens[:, None, None], 1.0, step) * factor[kinds[0]][:, None]]
    matrix = so_far[0].copy()
    for at in kinds[1:]:
        n = len(at)
        so_far.append((so_far[-1][:n].reshape(-1, 3) @ step).reshape(n, 3, 3) * factor[at][:, None])
        matrix[:n] = so_far[-1]
    scales = [matrix.max((1, 2), keepdims=True)]
    levels = [matrix / scales[0]]
    ends = np.cumsum([0, *p.rounds])
    for a, b in zip(ends[:-1], ends[1:], strict=True):
        known = np.concatenate(levels)
        joined = known[p.pairs[a:b, 0]] @ known[p.pairs[a:b, 1]]
        scales.append(joined.max((1, 2), keepdims=True))
        levels.append(joined / scales[-1])
    known = np.concatenate(levels)
    back = _weights(p, known)
    for k in range(len(p.rounds), 0, -1):
        many = len(back) - p.rounds[k - 1]
        left, right = p.pairs[ends[k - 1] : ends[k]].T
        back, own = back[:many], back[many:] / scales[k]
        for at, by in ((left, own @ known[right].swapaxes(1, 2)), (right, known[left].swapaxes(1, 2) @ own)):
            for i in range(3):
                for j in range(3):
                    back[:, i, j] += np.bincount(at, by[:, i, j], many)
    back = back / scales[0]
    expected, moved = np.zeros_like(factor), np.zeros((3, 3))
    for t in range(len(kinds) - 1, -1, -1):
        at, n = kinds[t], len(kinds[t])
        count = (back[:n] * so_far[t]).sum(1)
        for tag in range(3):
            expected[:, tag] += np.bincount(at, count[:, tag], len(factor))
        before = back[:n] * factor[at][:, None]
        if t:
            moved += so_far[t - 1][:n].reshape(-1, 3).T @ before.reshape(-1, 3)
            back[:n] = (before.reshape(-1, 3) @ step.T).reshape(n, 3, 3)
        else:
            moved += before[~p.opens].sum(0)
    by = p.gold - expected
    for c in range(p.features.shape[1]):
        for tag in range(3):
            g_emit[:, tag] += np.bincount(p.features[:, c], by[:, tag], len(g_emit))
    g_move += p.moves - step * moved
