"""The rounds over coded segments: units are whole numbers and many segments stand in one row as bytes.

A round is two steps: couple types are counted inside each partition and summed up, and the eligible ones, with their
scores, are looked up in every chunk of segments, where the path rule runs on the whole chunk at once. So no token is
shuffled and none is a row; what moves are couple types. The vocabulary and the eligible couples of a round are sent to
all workers, so both must fit (`MOST_UNITS`, `MOST_COUPLES`); `TooMany` says that they don't. Only the last round, which
makes no units, has any number of eligible couples: there chunks ask for the scores of their couples (`looked_up`).
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.operators import selection
from lexassoc.staging import discard, drop_shuffles, staged

MOST_UNITS, MOST_COUPLES = 1 << 20, 1 << 22
#: Tokens of a chunk, and distinct units of a chunk up to which its couples are counted in a square table.
_CHUNK, _SQUARE = 1 << 19, 2048
_SLICE = 1 << 16
_FIRST, _LAST = (1 << 31) - 2, (1 << 31) - 1
#: kind 0: a chunk (0 ends each segment, `local` names the units of codes from 1 on until a vocabulary is known);
#: kind 1: how often couples fused; kind 2: how often couples and units (y = 0) occur, and units as a segment's first or
#: last one (y as below), which no couple's right, or left, member is.
_SCHEMA = "kind int, local array<string>, width int, codes binary, mults binary, x array<int>, y array<int>, n array<long>"
_ARROW = pa.schema([
    ("kind", pa.int32()), ("local", pa.list_(pa.string())), ("width", pa.int32()), ("codes", pa.binary()), ("mults", pa.binary()),
    ("x", pa.list_(pa.int32())), ("y", pa.list_(pa.int32())), ("n", pa.list_(pa.int64())),
])
BLOCK = {"parquet.block.size": 16 << 20}


class TooMany(Exception):
    """More units or eligible couples than are sent to every worker."""


def _row(**values: object) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([values.get(f.name)], f.type) for f in _ARROW], schema=_ARROW)


def _chunk(codes: np.ndarray, mults: np.ndarray, local: pa.Array | None = None) -> pa.RecordBatch:
    top = int(codes.max(initial=0))
    kind = np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.int32
    return _row(kind=0, local=local and local.to_pylist(), width=np.dtype(kind).itemsize, codes=codes.astype(kind).tobytes(), mults=mults.astype(np.int64).tobytes())


def _opened(row: dict, vocabulary: pa.Array | None) -> tuple[np.ndarray, np.ndarray]:
    codes = np.frombuffer(row["codes"], {1: np.uint8, 2: np.uint16, 4: np.int32}[row["width"]]).astype(np.int32)
    if row["local"] is not None:
        known = pc.index_in(pa.array(row["local"], pa.string()), vocabulary).to_numpy(zero_copy_only=False)
        codes = np.concatenate([[0], known + 1]).astype(np.int32)[codes]
    return codes, np.frombuffer(row["mults"], np.int64)


def _times(codes: np.ndarray, mults: np.ndarray) -> np.ndarray:
    """The multiplicity of each token's segment."""
    ends = codes == 0
    return np.append(mults, 0)[np.cumsum(ends) - ends]


def couples_of(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Where couples begin, the distinct couples (x, y), and which of these stands at each place."""
    at = np.flatnonzero((codes[:-1] > 0) & (codes[1:] > 0))
    x, y = codes[at], codes[at + 1]
    used = np.flatnonzero(np.bincount(codes))
    n = len(used)
    if n <= _SQUARE:
        small = np.zeros(int(codes.max(initial=0)) + 1, np.int32)
        small[used] = np.arange(n, dtype=np.int32)
        place = small[x] * np.int32(n) + small[y]
        there = np.flatnonzero(np.bincount(place, minlength=1))
        rank = np.zeros(n * n + 1, np.int32)
        rank[there] = np.arange(len(there), dtype=np.int32)
        return at, used[there // n] if n else used, used[there % n] if n else used, rank[place]
    keys, which = np.unique((x.astype(np.int64) << 32) | y, return_inverse=True)
    return at, keys >> 32, keys & 0xFFFFFFFF, which


class _Sums:
    """Numbers summed up by (x, y), sparse, merged whenever they have doubled."""

    def __init__(self) -> None:
        self.keys, self.sums, self.new, self.size, self.bound = np.zeros(0, np.int64), np.zeros(0, np.int64), [], 0, 1 << 20

    def add(self, x: np.ndarray, y: np.ndarray | int, n: np.ndarray) -> None:
        seen = np.flatnonzero(n)
        self.put((np.asarray(x, np.int64) << 32 | y)[seen], np.rint(n[seen]).astype(np.int64))

    def put(self, keys: np.ndarray, n: np.ndarray) -> None:
        self.new.append((keys, n))
        self.size += len(keys)
        if self.size > self.bound:
            self.merge()
            self.bound = max(1 << 20, len(self.keys))

    def merge(self) -> None:
        keys, sums = (np.concatenate([a, *b]) for a, b in zip((self.keys, self.sums), zip(*self.new, strict=True), strict=True)) if self.new else (self.keys, self.sums)
        order = np.argsort(keys, kind="stable")
        keys, sums = keys[order], sums[order]
        first = np.flatnonzero(np.diff(keys, prepend=-1))
        self.keys, self.sums = keys[first], np.add.reduceat(sums, first) if len(first) else sums
        self.new, self.size = [], 0

    def rows(self, kind: int) -> Iterator[pa.RecordBatch]:
        self.merge()
        for i in range(0, len(self.keys), _SLICE):
            k = self.keys[i : i + _SLICE]
            yield _row(kind=kind, x=(k >> 32).astype(np.int32), y=(k & 0xFFFFFFFF).astype(np.int32), n=self.sums[i : i + _SLICE])

    def count(self, codes: np.ndarray, mults: np.ndarray) -> None:
        times = _times(codes, mults)
        at, x, y, which = couples_of(codes)
        self.add(x, y, np.bincount(which, times[at], len(x)))
        units = np.bincount(codes, times)
        units[:1] = 0
        self.add(np.arange(len(units)), 0, units)
        edge = np.append(0, codes)
        for y, here in ((_FIRST, (codes > 0) & (edge[:-1] == 0)), (_LAST, (codes > 0) & (np.append(codes[1:], 0) == 0))):
            units = np.bincount(codes[here], times[here])
            self.add(np.arange(len(units)), y, units)


def packed(segments: DataFrame) -> DataFrame:
    """Segments (units, mult) as chunks, each with codes of its own."""

    def close(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        units = pa.concat_arrays([b.column(0) for b in held])
        sizes = np.asarray(units.value_lengths().fill_null(0))
        own = units.flatten().dictionary_encode()
        codes = np.zeros(len(own) + len(sizes), np.int32)
        codes[np.arange(len(own)) + np.repeat(np.arange(len(sizes)), sizes)] = own.indices.to_numpy() + 1
        return _chunk(codes, np.concatenate([b.column(1).to_numpy() for b in held]), own.dictionary)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in batches:
            step = 1 << 12
            for i in range(0, b.num_rows, step):
                held.append(b.slice(i, step))
                size += len(held[-1].column(0).flatten())
                if size >= _CHUNK:
                    yield close(held)
                    held, size = [], 0
        if held:
            yield close(held)

    return segments.select("units", F.col("mult").cast("long").alias("mult")).mapInArrow(rows, _SCHEMA)


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for b in batches:
        for i in range(b.num_rows):
            yield b.slice(i, 1).to_pylist()[0]


def counted(chunks: DataFrame, vocabulary: pa.Array) -> DataFrame:
    shared = chunks.sparkSession.sparkContext.broadcast(vocabulary)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = _Sums()
        for row in _chunks(batches):
            sums.count(*_opened(row, shared.value))
        yield from sums.rows(2)

    return chunks.filter("kind = 0").mapInArrow(rows, _SCHEMA)


def fused(chunks: DataFrame, vocabulary: pa.Array, x: np.ndarray, y: np.ndarray, score: np.ndarray, made: np.ndarray | None, context: bool, tie: str) -> DataFrame:
    """Chunks after a round, with the couples that fused in it and the counts for the next one; made has the codes of the
    fused couples, or None in the last round, which leaves the couples alone."""
    key = (x.astype(np.int64) << 32) | y
    order = np.argsort(key)
    shared = chunks.sparkSession.sparkContext.broadcast((vocabulary, key[order], score[order], None if made is None else made[order].astype(np.int32)))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, known, scores, codes_made = shared.value
        hits, sums = _Sums(), _Sums()
        for row in _chunks(batches):
            codes, mults = _opened(row, words)
            at, ux, uy, which = couples_of(codes)
            own = (ux.astype(np.int64) << 32) | uy
            place = np.minimum(np.searchsorted(known, own), max(len(known) - 1, 0))
            found = known[place] == own if len(known) else np.zeros(len(own), bool)
            rank = np.where(found, scores[place], np.nan) if len(known) else np.full(len(own), np.nan)
            keys = np.full(len(codes), np.nan)
            keys[at] = rank[which]
            picked = selection.chosen_numpy(keys, tie, context)[at]
            here, which = at[picked], which[picked]
            hits.add(ux, uy, np.bincount(which, _times(codes, mults)[here], len(ux)))
            if codes_made is not None:
                stays = np.ones(len(codes), bool)
                stays[here + 1] = False
                codes[here] = codes_made[place[which]]
                codes = codes[stays]
                sums.count(codes, mults)
                yield _chunk(codes, mults)
        yield from hits.rows(1)
        yield from sums.rows(2)

    return chunks.filter("kind = 0").mapInArrow(rows, _SCHEMA)


def _planes(values: np.ndarray) -> bytes:
    """Numbers as all their first bytes, all their second ones and so on, which Spark's compression makes small."""
    return values.view(np.uint8).reshape(len(values), values.itemsize).T.tobytes()


def _numbers(planes: bytes, kind: type) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(planes, np.uint8).reshape(size, -1).T).view(kind).reshape(-1)


def _ascending(keys: np.ndarray) -> bytes:
    return _planes(np.diff(keys, prepend=np.int64(0)))


def _keys(x: np.ndarray, y: np.ndarray, n_units: int) -> np.ndarray:
    """One number a couple, as dense as can be."""
    return x.astype(np.int64) * (n_units + 1) + y


#: Numbers are _planes, keys their differences. place -1: a chunk's codes and multiplicities; else keys of couples that a chunk asks for, and their scores (nan: not
#: eligible) once answered; chunk '' is the table of eligible couples itself.
_ASKED = "place int, chunk string, a binary, b binary"


def _asked_rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int32(), pa.string(), pa.binary(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], ["place", "chunk", "a", "b"])


def _dealt(keys: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The order of keys by which of n places answers for them, and where each place begins in it."""
    place = ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64) % n
    order = np.argsort(place, kind="stable")
    return order, np.searchsorted(place[order], np.arange(n + 1))


def _ask(chunks: DataFrame, vocabulary: pa.Array, n: int) -> DataFrame:
    shared = chunks.sparkSession.sparkContext.broadcast(vocabulary)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _chunks(batches):
            codes, mults = _opened(row, shared.value)
            _, x, y, _ = couples_of(codes)
            keys = _keys(x, y, len(shared.value))
            order, ends = _dealt(keys, n)
            keys, name = keys[order], uuid.uuid4().hex
            asked = [(k, name, _ascending(keys[ends[k] : ends[k + 1]]), None) for k in range(n) if ends[k] < ends[k + 1]]
            yield _asked_rows([(-1, name, _planes(codes), _planes(mults)), *asked])

    return chunks.filter("kind = 0").mapInArrow(rows, _ASKED)


def _table(eligible: DataFrame, n_units: int, n: int) -> DataFrame:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [[b.column(i).to_numpy() for i in range(3)] for b in batches]
        if held:
            x, y, score = (np.concatenate(c) for c in zip(*held, strict=True))
            keys = _keys(x, y, n_units)
            order = np.argsort(keys)
            keys, score = keys[order], score[order]
            order, ends = _dealt(keys, n)
            keys, score = keys[order], score[order]
            yield _asked_rows([(k, "", _ascending(keys[ends[k] : ends[k + 1]]), _planes(score[ends[k] : ends[k + 1]])) for k in range(n) if ends[k] < ends[k + 1]])

    return eligible.select("x", "y", "cmp").mapInArrow(rows, _ASKED)


def _answers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows by place, the table's first: the scores of what chunks ask for."""
    now, held, known = None, [], None
    for b in batches:
        out = []
        for r in b.to_pylist():
            if r["place"] != now:
                now, held, known = r["place"], [], None
            if r["chunk"] == "":
                held.append((np.cumsum(_numbers(r["a"], np.int64)), _numbers(r["b"], np.float64)))
                continue
            if known is None:
                known, scores = (np.concatenate(c) for c in zip(*held, strict=True)) if held else (np.zeros(0, np.int64), np.zeros(0))
                order = np.argsort(known)
                known, scores = np.append(known[order], -1), np.append(scores[order], np.nan)
            asked = np.cumsum(_numbers(r["a"], np.int64))
            at = np.searchsorted(known[:-1], asked)
            out.append((now, r["chunk"], None, _planes(np.where(known[at] == asked, scores[at], np.nan))))
        if out:
            yield _asked_rows(out)


def _summed_hits(held: list[tuple]) -> tuple[np.ndarray, ...]:
    keys, n, scores = (np.concatenate(c) for c in zip(*held, strict=True))
    order = np.argsort(keys, kind="stable")
    first = np.flatnonzero(np.diff(keys[order], prepend=-1))
    return keys[order][first], np.add.reduceat(n[order], first) if len(first) else n, scores[order][first]


def looked_up(chunks: DataFrame, vocabulary: pa.Array, eligible: DataFrame, n: int, context: bool, tie: str) -> DataFrame:
    """(x, y, n, score) of the couples that fuse in a last round. The eligible couples (x, y, cmp) lie in n places; each
    chunk asks them for its own couples, and what moves are arrays of keys and scores."""
    n_units = len(vocabulary)
    asked = staged(_ask(chunks, vocabulary, n), "asked", **BLOCK)
    asks = asked.filter("place >= 0").unionByName(_table(eligible, n_units, n)).repartition(n, "place").sortWithinPartitions("place", "chunk")
    answered = staged(asks.mapInArrow(_answers, _ASKED), "answered", **BLOCK)
    whole = asked.filter("place = -1").unionByName(answered).repartition("chunk").sortWithinPartitions("chunk", "place")

    def fuse(codes: np.ndarray, mults: np.ndarray, scores: list[np.ndarray]) -> tuple[np.ndarray, ...]:
        at, x, y, which = couples_of(codes)
        own = (x.astype(np.int64) << 32) | y
        rank = np.full(len(own), np.nan)
        rank[_dealt(_keys(x, y, n_units), n)[0]] = np.concatenate([np.zeros(0), *scores])
        keys = np.full(len(codes), np.nan)
        keys[at] = rank[which]
        picked = selection.chosen_numpy(keys, tie, context)[at]
        times = np.rint(np.bincount(which[picked], _times(codes, mults)[at[picked]], len(own))).astype(np.int64)
        seen = np.flatnonzero(times)
        return own[seen], times[seen], rank[seen]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, bound, chunk = [], 0, 1 << 20, None

        def close() -> None:
            nonlocal held, size, bound
            held.append(fuse(*chunk))
            size += len(held[-1][0])
            if size > bound:
                held = [_summed_hits(held)]
                size = len(held[0][0])
                bound = max(1 << 20, 2 * size)

        for b in batches:
            for r in b.to_pylist():
                if r["place"] >= 0:
                    chunk[2].append(_numbers(r["b"], np.float64))
                    continue
                if chunk:
                    close()
                chunk = (_numbers(r["a"], np.int32), _numbers(r["b"], np.int64), [])
        if chunk:
            close()
        if held:
            keys, times, scores = _summed_hits(held)
            for i in range(0, len(keys), _SLICE):
                k = keys[i : i + _SLICE]
                yield pa.RecordBatch.from_arrays([pa.array((k >> 32).astype(np.int32)), pa.array((k & 0xFFFFFFFF).astype(np.int32)), pa.array(times[i : i + _SLICE]), pa.array(scores[i : i + _SLICE])], ["x", "y", "n", "score"])

    hits = staged(whole.mapInArrow(rows, "x int, y int, n bigint, score double"), "hits")
    discard(asked, answered)
    return hits


def _spelt(found: DataFrame, vocabulary: pa.Array, step: int) -> DataFrame:
    """(step, x, y, luc, assoc, score) of coded couples (x, y, n, score)."""
    shared = found.sparkSession.sparkContext.broadcast(vocabulary)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            names = [shared.value.take(pa.array(b.column(i).to_numpy() - 1)) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(b.num_rows, step, np.int32)), *names, pc.binary_join_element_wise(*names, ""), b.column(2), b.column(3)], ["step", "x", "y", "luc", "assoc", "score"])

    return found.select("x", "y", "n", "score").mapInArrow(rows, "step int, x string, y string, luc string, assoc bigint, score double")


def _listed(table: DataFrame, kind: int) -> DataFrame:
    """(x, y, n) of a kind of rows."""
    own = table.filter(F.col("kind") == kind).select(F.explode(F.arrays_zip("x", "y", "n")).alias("r")).select("r.x", "r.y", "r.n")
    return own.groupBy("x", "y").agg(F.sum("n").alias("n"))


def _statistics(summed: DataFrame, n_units: int, marginals: str) -> DataFrame:
    """counts.joined() of staged counts: the units' numbers are sent to all workers, so couples are neither shuffled nor
    sorted. A unit is a left member wherever it isn't a segment's last one, and a right member wherever it isn't the first."""
    found = summed.filter((F.col("y") == 0) | (F.col("y") >= _FIRST)).toArrow()
    x, y, n = (found.column(c).to_numpy() for c in ("x", "y", "n"))
    nb, first, last = (np.zeros(n_units + 1, np.int64) for _ in range(3))
    for own, code in ((nb, 0), (first, _FIRST), (last, _LAST)):
        own[x[y == code]] = n[y == code]
    whole = int((nb - last).sum())
    sides = (nb - last, nb - first) if marginals == "positional" else (nb, nb)
    shared = summed.sparkSession.sparkContext.broadcast((*sides, nb))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fx, fy, own = shared.value
        for b in batches:
            left, right = b.column(0).to_numpy(), b.column(1).to_numpy()
            numbers = [pa.array(v) for v in (fx[left], fy[right], own[left], own[right])]
            yield pa.RecordBatch.from_arrays([*b.columns, *numbers], ["x", "y", "fxy", "fx", "fy", "nbx", "nby"])

    couples = summed.filter((F.col("y") > 0) & (F.col("y") < _FIRST)).select("x", "y", F.col("n").alias("fxy"))
    return couples.mapInArrow(rows, "x int, y int, fxy long, fx long, fy long, nbx long, nby long").withColumn("n", F.lit(whole).cast("long"))


def _named(found: DataFrame, vocabulary: pa.Array, x: np.ndarray, y: np.ndarray, score: np.ndarray, step: int) -> DataFrame:
    """(step, x, y, luc, assoc, score) of coded couples (x, y, n), all of them among the scored ones."""
    key = (x.astype(np.int64) << 32) | y
    order = np.argsort(key)
    shared = found.sparkSession.sparkContext.broadcast((vocabulary, key[order], score[order]))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, known, scores = shared.value
        for b in batches:
            left, right = (b.column(i).to_numpy() for i in (0, 1))
            names = [words.take(pa.array(codes - 1)) for codes in (left, right)]
            luc = pc.binary_join_element_wise(*names, "")
            own = scores[np.searchsorted(known, left.astype(np.int64) << 32 | right)]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(b.num_rows, step, np.int32)), *names, luc, b.column(2), pa.array(own)], ["step", "x", "y", "luc", "assoc", "score"])

    return found.select("x", "y", "n").mapInArrow(rows, "step int, x string, y string, luc string, assoc bigint, score double")


def units_of(chunks: DataFrame) -> pa.Array:
    """The sorted units of packed segments, whose codes begin with 1."""
    units = chunks.select(F.explode("local").alias("unit")).distinct()
    names = units.limit(MOST_UNITS + 1).toArrow().column(0).combine_chunks()
    if len(names) > MOST_UNITS:
        raise TooMany("units")
    return names.take(pc.sort_indices(names)).cast(pa.string())


def first_counts(chunks: DataFrame) -> DataFrame:
    """The counts before any round, which are the same for all settings."""
    return _listed(counted(chunks, units_of(chunks)), 2)


def associations(segments: DataFrame, s, first: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:  # noqa: ANN001
    """(step, x, y, luc, assoc, score) of all rounds of the settings `s`; TooMany if what all workers need doesn't fit.

    first has the staged packed() and first_counts() of the segments where several runs share them; they stay.
    """
    spark = segments.sparkSession
    chunks = first[0] if first else staged(packed(segments), "coded0", **BLOCK)
    out, live = [], [] if first else [chunks]
    try:
        names = units_of(chunks)
        table = None if first else counted(chunks, names)
        for step in range(1, s.max_rounds + 1):
            drop_shuffles(spark)
            summed = first[1] if first and step == 1 else staged(_listed(table, 2), f"counts{step}")
            live += [] if first and step == 1 else [summed]
            e = selection.scored(_statistics(summed, len(names), s.marginals), s.selection, s.comparison, s.threshold, s.hapax_rule).filter("eligible")
            e = staged(e.select("x", "y", "cmp"), f"eligible{step}")
            live.append(e)
            if (most := e.count()) > MOST_COUPLES:
                if step < s.max_rounds:
                    raise TooMany("couples")
                n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), most >> 18)
                hits = looked_up(chunks, names, e, n, s.context, s.tie)
                live.append(hits)
                discard(*([] if first and step == 1 else [chunks, summed]), e)
                both = hits.groupBy("x", "y").agg(F.sum("n").alias("n"), F.max("score").alias("score"))
                out.append(staged(_spelt(both, names, step), f"fused{step}"))
                break
            got = e.toArrow()
            x, y, score = (got.column(c).to_numpy() for c in ("x", "y", "cmp"))
            made, after = None, names
            if step < s.max_rounds:
                joined = pc.binary_join_element_wise(names.take(pa.array(x - 1)), names.take(pa.array(y - 1)), "")
                coded = pa.concat_arrays([names, joined.cast(pa.string())]).dictionary_encode()  # names keep their codes
                made, after = coded.indices.to_numpy()[len(names) :] + 1, coded.dictionary
            table = staged(fused(chunks, names, x, y, score, made, s.context, s.tie), f"coded{step}", **BLOCK)
            live.append(table)
            if not first or step > 1:
                discard(chunks)
            out.append(staged(_named(_listed(table, 1), names, x, y, score, step), f"fused{step}"))
            discard(e, *([] if first and step == 1 else [summed]))
            chunks, names = table, after
        empty = spark.createDataFrame([], "step int, x string, y string, luc string, assoc bigint, score double")
        return reduce(DataFrame.unionByName, out, empty)
    except TooMany:
        discard(*out)
        raise
    finally:
        discard(*live)
