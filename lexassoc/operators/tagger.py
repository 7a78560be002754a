"""Sequence taggers over (previous, current, next) glyphs: linear-chain CRF, averaged perceptron, rules.

The model is one weight a feature and tag and one a pair of tags. Gradients are sums over sequences, so each partition
gives its own and the driver adds a bounded number of arrays a step; weights are bounded by the feature hash.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.operators import chains
from lexassoc.staging import staged

TAGS = ["O", "B", "I"]
FEATURES = 1 << 14
#: Places that are worked on at once.
BLOCK = 1 << 18
#: Arrays of this many partitions are added up in executors first.
MOST_ARRAYS = 64


@dataclass
class Model:
    """emit: (features, tags); move: (tags, tags); rules: units that are tagged B when kind is 'rules'."""

    kind: str
    emit: np.ndarray
    move: np.ndarray
    rules: frozenset[str] = frozenset()


def kinds_of(own: np.ndarray, names: list[str], size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of sequences of places in names, laid end to end, and their sizes: hashed features of each kind of place (the unit, its neighbours, the pairs with them), and each place's kind."""
    names, n = [*names, "<", ">"], len(names) + 2
    first, last = _firsts(size), np.cumsum(size[size > 0]) - 1
    before, after = np.roll(own, 1), np.roll(own, -1)
    before[first], after[last] = n - 2, n - 1
    kinds, of = _distinct((before * n + own) * n + after, n**3)
    table = np.empty((len(kinds), 5), np.int16)
    for row, kind in zip(table, kinds.tolist(), strict=True):
        a, b, c = names[kind // n // n], names[kind // n % n], names[kind % n]
        row[:] = [zlib.crc32(x.encode()) % FEATURES for x in (f"0{b}", f"-{a}", f"+{c}", f"p{a}{b}", f"n{b}{c}")]
    return table, of


def _of_lists(col: pa.Array) -> tuple[np.ndarray, list[str], np.ndarray]:
    size = np.asarray(pc.fill_null(pc.list_value_length(col), 0)).astype(np.int64)
    flat = pc.fill_null(col.flatten(), "").dictionary_encode()
    return np.asarray(flat.indices).astype(np.int64), flat.dictionary.to_pylist(), size


def _of_texts(col: pa.Array) -> tuple[np.ndarray, list[str], np.ndarray]:
    """Texts as their letters."""
    letters = np.frombuffer("".join(col.to_pylist()).encode("utf-32-le"), np.uint32)
    kinds, own = _distinct(letters, 0x110000)
    return own.astype(np.int64), [chr(k) for k in kinds.tolist()], np.asarray(pc.utf8_length(col)).astype(np.int64)


def encoded(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The hashed features of each place, and the lists' sizes."""
    own, names, size = _of_lists(col)
    table, of = kinds_of(own, names, size)
    return table[of], size


def _distinct(keys: np.ndarray, bound: int) -> tuple[np.ndarray, np.ndarray]:
    """The sorted distinct whole numbers below a bound, and which of them stands at each place."""
    if bound > 1 << 24:
        return np.unique(keys, return_inverse=True)
    there = np.zeros(bound, bool)
    there[keys] = True
    return np.flatnonzero(there), (np.cumsum(there, dtype=np.int32) - 1)[keys]




def _firsts(size: np.ndarray) -> np.ndarray:
    """Which places begin a sequence, of sequences laid end to end."""
    first = np.zeros(int(size.sum()), bool)
    first[(np.cumsum(size) - size)[size > 0]] = True
    return first


def _runs(size: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of rows with about BLOCK places; a longer row comes alone."""
    ends, start = np.cumsum(size), 0
    while start < len(size):
        stop = max(start + 1, int(np.searchsorted(ends, ends[start] - size[start] + BLOCK, side="right")))
        yield start, stop
        start = stop


def _dealt(emit: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A block as (step, chunk, tag) and (step, chunk, 1): one chain in equal chunks, filled up with one-place sequences."""
    steps = min(128, int(len(emit) ** 0.5) + 1)
    extra = -len(emit) % steps
    emit, first = np.pad(emit, ((0, extra), (0, 0))), np.pad(first, (0, extra), constant_values=True)
    return np.ascontiguousarray(emit.reshape(-1, steps, 3).swapaxes(0, 1)), np.ascontiguousarray(first.reshape(-1, steps).T)[..., None]


def _joined(x: np.ndarray) -> np.ndarray:
    return x.swapaxes(0, 1).reshape(x.shape[0] * x.shape[1], *x.shape[2:])


def _sums(e: np.ndarray, first: np.ndarray, move: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Forward vectors before and after each place's own factor, of sum one, and the scales taken out.

    Sequences of a block are one chain that forgets its state at each first place, so neither many short sequences nor
    one long one are slow: chunks advance side by side, once for their transfer matrices and once from their true starts.
    """
    through = np.tile(np.eye(3), (e.shape[1], 1, 1))
    for own, new in zip(e, first, strict=True):
        through = np.where(new[:, None], through.sum(-1, keepdims=True), (through.reshape(-1, 3) @ move).reshape(through.shape)) * own[:, None]
        through /= through.max((1, 2), keepdims=True)
    a, v = np.empty(e.shape[1:]), np.full(3, 1 / 3)
    for c, t in enumerate(through):
        a[c] = v
        v = v @ t
        v /= v.sum()
    before, after, scale = np.empty_like(e), np.empty_like(e), np.empty(first.shape)
    for t, (own, new) in enumerate(zip(e, first, strict=True)):
        before[t] = np.where(new, 1.0, a @ move)
        a = before[t] * own
        scale[t] = a.sum(1, keepdims=True)
        a = after[t] = a / scale[t]
    return _joined(before), _joined(after), _joined(scale)[:, 0]


def gradient(f: np.ndarray, tags: np.ndarray, first: np.ndarray, m: Model, g_emit: np.ndarray, g_move: np.ndarray) -> float:
    """Adds a block's gradient of the log-likelihood and returns that likelihood, by forward and backward sums."""
    n = len(f)
    emit = sum(m.emit[f[:, k]] for k in range(5))
    top, most = emit.max(1, keepdims=True), m.move.max()
    move = np.exp(m.move - most)
    e, new = _dealt(emit - top, first)
    e = np.exp(e)
    before, after, scale = _sums(e, new, move)
    ends = np.append(_joined(new)[1:, 0], True)
    _, behind, _ = _sums(*_dealt_back(e, ends), move.T)
    behind = behind[::-1]
    p = (before * behind)[:n]
    seen = -p / p.sum(1, keepdims=True)
    seen[np.arange(n), tags] += 1
    _add(g_emit, f, seen)
    inner = np.flatnonzero(~first[1:])
    w, g = after[inner], behind[inner + 1]
    g_move -= move * ((w / ((w @ move) * g).sum(1, keepdims=True)).T @ g)
    g_move += np.bincount(tags[inner] * 3 + tags[inner + 1], minlength=9).reshape(3, 3)
    gold = emit[np.arange(n), tags].sum() + m.move[tags[inner], tags[inner + 1]].sum()
    return float(gold - np.log(scale[:n]).sum() - top.sum() - most * len(inner))


def _dealt_back(e: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return e[::-1, ::-1], ends[::-1].reshape(e.shape[1], -1).T[..., None]


def _add(g_emit: np.ndarray, f: np.ndarray, by: np.ndarray) -> None:
    for k in range(5):
        for tag in range(3):
            g_emit[:, tag] += np.bincount(f[:, k], by[:, tag], FEATURES)


def _best(f: np.ndarray, first: np.ndarray, m: Model) -> np.ndarray:
    """The best tags of each sequence of a block; the chunks advance as in _sums, and so do the ways back."""
    e, new = _dealt(sum(m.emit[f[:, k]] for k in range(5)), first)
    chunks = np.arange(e.shape[1])
    through = np.tile(np.where(np.eye(3) > 0, 0.0, -np.inf), (len(chunks), 1, 1))
    for own, start in zip(e, new, strict=True):
        moved = (through[..., None] + np.where(start[..., None], 0.0, m.move)[:, None]).max(2)
        through = moved + own[:, None]
        through -= through.max((1, 2), keepdims=True)
    a, v = np.empty(e.shape[1:]), np.zeros(3)
    for c, t in enumerate(through):
        a[c] = v
        v = (v[:, None] + t).max(0)
        v -= v.max()
    back = np.empty(e.shape, np.int8)
    for t, (own, start) in enumerate(zip(e, new, strict=True)):
        both = a[:, :, None] + np.where(start[..., None], 0.0, m.move)
        back[t] = both.argmax(1)
        a = both.max(1) + own
        a -= a.max(1, keepdims=True)
    way = np.tile(np.arange(3), (len(chunks), 1))
    for b in back[::-1]:
        way = np.take_along_axis(b, way, 1)
    state, last = int(a[-1].argmax()), np.empty(len(chunks), np.int64)
    for c in chunks[::-1]:
        last[c] = state
        state = int(way[c, state])
    out = np.empty(e.shape[:2], np.int64)
    for t in range(len(e) - 1, -1, -1):
        out[t] = last
        last = back[t][chunks, last]
    return _joined(out)[: len(f)]


def _read(batch: pa.RecordBatch) -> tuple[tuple[np.ndarray, list[str], np.ndarray], np.ndarray]:
    """Sequences of a batch and numbers of their tags: of rows (units, tags), or (text, begin, size) with one span or, below 0, none."""
    if "units" in batch.schema.names:
        return _of_lists(batch.column("units")), np.asarray(pc.index_in(batch.column("tags").flatten(), pa.array(TAGS))).astype(np.int8)
    seqs = _of_texts(batch.column("text"))
    tags, (begin, size) = np.zeros(len(seqs[0]), np.int8), (np.asarray(batch.column(c)).astype(np.int64) for c in ("begin", "size"))
    own = np.flatnonzero(begin >= 0)
    at, size = (np.cumsum(seqs[2]) - seqs[2] + begin)[own], size[own]
    tags[np.repeat(at - np.cumsum(size) + size, size) + np.arange(size.sum())] = 2
    tags[at] = 1
    return seqs, tags


def _numbers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches as features of kinds of place, each place's kind, sizes and numbers of tags, packed once for all steps."""
    for batch in batches:
        (own, names, size), tags = _read(batch)
        if len(tags):
            table, of = kinds_of(own, names, size)
            values = (table, of.astype(np.int32), size.astype(np.int32), tags)
            yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in values], ["table", "kinds", "size", "t"])


def _packs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows as packs of chains, some batches in one."""

    def close(held: list[tuple]) -> pa.RecordBatch:
        names = sorted({x for (_, own, _), _ in held for x in own})
        code = {x: i for i, x in enumerate(names)}
        own = np.concatenate([np.array([code[x] for x in of], np.int64)[at] for (at, of, _), _ in held])
        size = np.concatenate([s for (_, _, s), _ in held])
        return chains.row(chains.pack(*kinds_of(own, names, size), _firsts(size), np.concatenate([t for _, t in held])))

    held, places = [], 0
    for batch in batches:
        for i in range(0, batch.num_rows, 1 << 10):
            seqs, tags = _read(batch.slice(i, 1 << 10))
            if len(tags):
                held.append((seqs, tags))
                places += len(tags)
            if places >= chains.PACK:
                yield close(held)
                held, places = [], 0
    if held:
        yield close(held)


def _pass(m: Model, kind: str):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g_emit, g_move = np.zeros_like(m.emit), np.zeros_like(m.move)
        for batch in batches:
            if kind == "crf":
                for p in chains.opened(batch):
                    chains.gradient(p, m.emit, m.move, g_emit, g_move)
                continue
            for i in range(batch.num_rows):
                table, of, size, own = (np.frombuffer(batch.column(c)[i].as_buffer(), t) for c, t in (("table", np.int16), ("kinds", np.int32), ("size", np.int32), ("t", np.int8)))
                table, size, own = table.reshape(-1, 5), size.astype(np.int64), own.astype(np.int64)
                guess, inner = _best_lines(table, of, size, m), np.flatnonzero(~_firsts(size)[1:])
                for seq, sign in ((own, 1), (guess, -1)):
                    _add(g_emit, table, sign * np.bincount(of * 3 + seq, minlength=3 * len(table)).reshape(-1, 3))
                    g_move += sign * np.bincount(seq[inner] * 3 + seq[inner + 1], minlength=9).reshape(3, 3)
        yield pa.RecordBatch.from_arrays([pa.array([np.concatenate([g_emit.ravel(), g_move.ravel()]).tobytes()])], ["grad"])

    return rows


def _added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(FEATURES * 3 + 9)
    for batch in batches:
        for g in batch.column("grad"):
            total += np.frombuffer(g.as_buffer(), np.float64)
    yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()])], ["grad"])


def fit(df: DataFrame, kind: str = "crf", steps: int = 20, rate: float = 0.5, rules: frozenset[str] = frozenset()) -> Model:
    """A model of (units, tags) or (text, begin, size) rows. Each step is one pass in the executors, over all rows whatever their length."""
    m = Model(kind, np.zeros((FEATURES, 3)), np.zeros((3, 3)), rules)
    if kind == "rules":
        return m
    rows = df.select(*(("units", "tags") if "units" in df.columns else ("text", "begin", "size")))
    own = staged(rows.mapInArrow(_packs, chains.SCHEMA) if kind == "crf" else rows.mapInArrow(_numbers, "table binary, kinds binary, size binary, t binary"), "tagger")
    many = own.rdd.getNumPartitions() > MOST_ARRAYS
    squares, sums, n = np.full(FEATURES * 3 + 9, 1e-8), np.zeros(FEATURES * 3 + 9), 0
    for _ in range(steps):
        parts = own.mapInArrow(_pass(m, kind), "grad binary")
        parts = parts.repartition(MOST_ARRAYS // 4).mapInArrow(_added, "grad binary") if many else parts
        total = np.zeros(FEATURES * 3 + 9)
        for row in parts.collect():
            total += np.frombuffer(row["grad"], np.float64)
        squares += total**2
        flat = np.concatenate([m.emit.ravel(), m.move.ravel()]) + rate * total / np.sqrt(squares)
        m = Model(kind, flat[:-9].reshape(-1, 3), flat[-9:].reshape(3, 3), rules)
        sums, n = sums + flat, n + 1
    if kind == "perceptron":  # the averaged weights
        mean = sums / max(1, n)
        m = Model(kind, mean[:-9].reshape(-1, 3), mean[-9:].reshape(3, 3), rules)
    return m


def decode(units: list[str], m: Model) -> list[str]:
    if not units:
        return []
    if m.kind == "rules":
        return ["B" if u in m.rules else "O" for u in units]
    f, size = encoded(pa.array([units], pa.list_(pa.string())))
    return [TAGS[k] for k in _best(f, _firsts(size), m)]


def tag(df: DataFrame, m: Model) -> DataFrame:
    """df (id, units) with the predicted tags."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = batch.column("units")
            if m.kind == "rules":
                tags = pa.array([decode(u or [], m) for u in col.to_pylist()], pa.list_(pa.string()))
            else:
                f, size = encoded(col)
                ends = np.concatenate([[0], np.cumsum(size)])
                best = [_best(f[ends[a] : ends[b]], _firsts(size[a:b]), m) for a, b in _runs(size) if ends[b] > ends[a]]
                flat = pa.array(TAGS).take(pa.array(np.concatenate([np.zeros(0, np.int64), *best])))
                tags = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat)
            yield pa.RecordBatch.from_arrays([batch.column("id"), col, tags], ["id", "units", "tags"])

    return df.select(F.col("id").cast("long").alias("id"), "units").mapInArrow(rows, "id long, units array<string>, tags array<string>")


#: Sequences that are decoded side by side, and places beyond which one is decoded alone.
LANES, LONG = 4096, 2048


def _best_lines(table: np.ndarray, of: np.ndarray, size: np.ndarray, m: Model) -> np.ndarray:
    """_best of places with kinds of features: sequences side by side, each from its first place to its last, those of
    about the same size together; long ones as in _best."""
    emit = np.ascontiguousarray(sum(m.emit[table[:, k]] for k in range(5)).T)
    out, start = np.empty(len(of), np.int64), np.cumsum(size) - size
    for a, n in zip(start[size > LONG].tolist(), size[size > LONG].tolist(), strict=True):
        out[a : a + n] = _best(table[of[a : a + n]], _firsts(np.array([n])), m)
    order = np.argsort(-size, kind="stable")[np.count_nonzero(size > LONG) :]
    for i in range(0, len(order), LANES):
        own = order[i : i + LANES]
        begin, left = start[own], -size[own]
        steps = [int(np.searchsorted(left, -t, side="left")) for t in range(int(-left[0]))]
        a, back = np.zeros((3, len(own))), []
        for t, n in enumerate(steps):
            a = a[:, :n]
            if t:
                one, two, three = (a[k] + m.move[k][:, None] for k in range(3))
                top = np.maximum(one, two)
                back.append((two > one).astype(np.int8))
                back[-1][three > top] = 2
                a = np.maximum(top, three)
            a = a + emit.take(of[begin[:n] + t], axis=1)
            a -= a.max(0)
            if t + 1 == len(steps) or steps[t + 1] < n:
                rest = steps[t + 1] if t + 1 < len(steps) else 0
                out[begin[rest:n] + t] = a[:, rest:].argmax(0)
        for t in range(len(steps) - 1, 0, -1):
            n = steps[t]
            out[begin[:n] + t - 1] = back[t - 1][out[begin[:n] + t], np.arange(n)]
    return out


def _tags_of(col: pa.Array, m: Model) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of texts laid end to end: numbers of the predicted tags, the letters, and the texts' sizes."""
    own, names, size = _of_texts(col)
    if m.kind == "rules":
        tags = np.array([x in m.rules for x in names], np.int64)[own]
    else:
        table, of = kinds_of(own, names, size)
        tags = _best_lines(table, of, size, m)
    return tags, np.array([ord(x) for x in names], np.int64)[own], size


def _opening(tags: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Where a unit begins once each B, I, I... run is one: an I without a B before it begins a span."""
    return (tags != 2) | _firsts(size) | (np.roll(tags, 1) == 0)


def merged(df: DataFrame, m: Model) -> DataFrame:
    """(id, units) of df (id, text): letters, with each predicted span one unit, as morphs.merge_spans has them."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            tags, letters, size = _tags_of(batch.column("text"), m)
            at = np.flatnonzero(_opening(tags, size))
            width = 1 + (letters > 0x7F) + (letters > 0x7FF) + (letters > 0xFFFF)
            cut = np.append(np.cumsum(width) - width, width.sum())[np.append(at, len(tags))].astype(np.int32)
            units = pa.StringArray.from_buffers(len(at), pa.py_buffer(cut), pa.py_buffer("".join(batch.column("text").to_pylist()).encode()))
            ends = np.searchsorted(at, np.concatenate([[0], np.cumsum(size)])).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.ListArray.from_arrays(pa.array(ends), units)], ["id", "units"])

    return df.select("id", "text").mapInArrow(rows, "id long, units array<string>")


def spans(df: DataFrame, m: Model) -> DataFrame:
    """(id, begin, finish) of the predicted spans of df (id, text), as morphs.tag_spans has them."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            tags, _, size = _tags_of(batch.column("text"), m)
            opening, skip = np.flatnonzero(_opening(tags, size)), np.cumsum(size) - size
            finish = np.append(opening[1:], len(tags))
            own = tags[opening] > 0
            line = np.repeat(np.arange(len(size)), size)[opening[own]]
            out = [batch.column("id").take(pa.array(line)), *(pa.array((x[own] - skip[line]).astype(np.int32)) for x in (opening, finish))]
            yield pa.RecordBatch.from_arrays(out, ["id", "begin", "finish"])

    return df.select("id", "text").mapInArrow(rows, "id long, begin int, finish int")


def span_prf(predicted: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision, recall and F1 of spans (id, begin, finish) that agree exactly."""
    a, b = predicted.distinct().withColumn("p", F.lit(1)), truth.distinct().withColumn("t", F.lit(1))
    both = a.join(b, ["id", "begin", "finish"], "full_outer").agg(F.count("p").alias("predicted"), F.count("t").alias("truth"), F.count(F.when(F.col("p").isNotNull() & F.col("t").isNotNull(), 1)).alias("right"))
    p, r = F.try_divide("right", "predicted"), F.try_divide("right", "truth")
    return both.select("*", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(F.try_divide(2 * p * r, p + r), 6).alias("f1"))
