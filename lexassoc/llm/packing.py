"""Best-fit packing by minimum bin slack, planned on a histogram of lengths.

Pieces of one length are interchangeable, so the planner needs only how many there are of each: at most `room` counts,
whatever the corpus. Per bin it seeds with the longest piece left and finds the fullest feasible combination by
subset sums over a bitset of reachable totals; the combination is repeated as long as the counts allow and removed.
The plan maps (length, rank) to a bin and an offset; ranks come from counts per partition, so no group of equal
lengths meets in one task. Null and empty texts are one piece of one closing id; long texts are cut into pieces;
repeated rows are packed each; other columns are ignored, so their names can't clash; an empty table gives an empty one.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexassoc.llm import bpe
from lexassoc.llm.common import slices, staged

ROOM = 2048


def fullest(counts: np.ndarray, room: int) -> list[tuple[int, int]]:
    """(length, how many) of a combination whose total, at most `room`, no other exceeds.

    Bit t of a bitset says that total t can be reached. Lengths join from long to short, so long pieces are used up
    first; a count joins as powers of two; it stops when the bin can be filled to the brim.
    """
    mask, reached = (1 << (room + 1)) - 1, 1
    steps: list[tuple[int, int, int]] = []
    for length in np.flatnonzero(counts[1 : room + 1])[::-1] + 1:
        length, left, take = int(length), min(int(counts[length]), room // int(length)), 1
        while left:
            take = min(take, left)
            steps.append((reached, length, take))
            reached |= (reached << length * take) & mask
            left -= take
            take *= 2
        if reached >> room & 1:
            break
    total = reached.bit_length() - 1
    used: dict[int, int] = {}
    for before, length, take in reversed(steps):
        if not before >> total & 1:
            used[length] = used.get(length, 0) + take
            total -= length * take
    return sorted(used.items(), reverse=True)


def plan(counts: dict[int, int], room: int = ROOM) -> dict[int, list[tuple[int, int, int, int]]]:
    """Per length: (first rank, first bin, pieces a bin, offset of the first in its bin) by ascending first rank."""
    left = np.zeros(room + 1, np.int64)
    for length, n in counts.items():
        left[length] = n
    rank, bins = np.zeros(room + 1, np.int64), 0
    out: dict[int, list[tuple[int, int, int, int]]] = {}
    top = room
    while True:
        while top and not left[top]:
            top -= 1
        if not top:
            return out
        left[top] -= 1
        rest = dict(fullest(left, room - top)) if top < room else {}
        left[top] += 1
        rest[top] = rest.get(top, 0) + 1
        repeat = min(int(left[length]) // n for length, n in rest.items())
        offset = 0
        for length, n in sorted(rest.items(), reverse=True):
            out.setdefault(length, []).append((int(rank[length]), bins, n, offset))
            offset += length * n
            left[length] -= n * repeat
            rank[length] += n * repeat
        bins += repeat


def pieces(df: DataFrame, path: str, text_col: str = "text", id_col: str = "doc_id", room: int = ROOM, closing: int = 0) -> DataFrame:
    """One row per piece: its place in its document, a checksum of its ids, and (part, nth): its rank among its
    partition's pieces of that length."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, seen = bpe.loaded(path), np.zeros(room + 1, np.int64)
        close = np.array([closing], "<u4").tobytes()
        step = 4 * room
        for batch in slices(batches, "text", bpe.SLICE_BYTES):
            ids = [x + close for x in coder.encode_batch(batch.column("text"))]
            n = np.array([-(-len(x) // step) for x in ids], np.int64)
            crc = [zlib.crc32(x[a : a + step]) for x in ids for a in range(0, len(x), step)]
            length = np.array([min(step, len(x) - a) // 4 for x in ids for a in range(0, len(x), step)], np.int64)
            piece = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            order = np.argsort(length, kind="stable")
            grouped = length[order]
            first = np.flatnonzero(np.diff(grouped, prepend=-1))
            nth = np.empty(len(length), np.int64)
            nth[order] = np.arange(len(length)) - np.repeat(first, np.diff(first, append=len(length))) + seen[grouped]
            seen += np.bincount(length, minlength=room + 1)
            key = batch.column("id").take(pa.array(np.repeat(np.arange(len(n)), n)))
            arrays = [key, pa.array(piece.astype(np.int32)), pa.array(piece * room), pa.array(length), pa.array(crc, pa.int64()), pa.array(nth)]
            yield pa.RecordBatch.from_arrays(arrays, names)

    names = [id_col, "piece", "start", "length", "ids_crc32", "nth"]
    schema = f"{id_col} long, piece int, start long, length long, ids_crc32 long, nth long"
    own = df.select(df[id_col].cast("long").alias("id"), df[text_col].cast("string").alias("text"))
    return own.mapInArrow(rows, schema).withColumn("part", F.spark_partition_id())


def pack(df: DataFrame, path: str, text_col: str = "text", id_col: str = "doc_id", room: int = ROOM, closing: int = 0) -> DataFrame:
    """Every piece with its sequence and its offset there; a sequence has at most `room` ids and no gap."""
    cut = staged(pieces(df, path, text_col, id_col, room, closing), "pieces")
    # ranks continue from partition to partition; a window holds one count a partition, not the pieces
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    counted = cut.groupBy("length", "part").agg(F.count("*").alias("n"))
    starts = staged(counted.withColumn("skip", F.coalesce(F.sum("n").over(before), F.lit(0))), "starts")
    # at most `room` rows come to the driver
    totals = {r["length"]: r["total"] for r in starts.groupBy("length").agg(F.sum("n").alias("total")).collect()}
    laid = plan(totals, room)
    firsts = {length: [x[0] for x in runs] for length, runs in laid.items()}

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = batch.column("length").to_pylist(), batch.column("rank").to_pylist()
            bins, offsets = [], []
            for n, r in zip(length, rank, strict=True):
                first, base, each, offset = laid[n][bisect_right(firsts[n], r) - 1]
                nth, slot = divmod(r - first, each)
                bins.append(base + nth)
                offsets.append(offset + slot * n)
            kept = [batch.column(c) for c in names[:5]]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(bins, pa.int64()), pa.array(offsets, pa.int64())], names)

    names = [id_col, "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    schema = f"{id_col} long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    ranked = cut.join(starts.select("length", "part", "skip"), ["length", "part"]).withColumn("rank", F.col("skip") + F.col("nth"))
    return ranked.select(*names[:5], "rank").mapInArrow(rows, schema)
