"""Near-duplicate groups: signatures, a multi-index Hamming join, exact confirmation, connected components.

A text is the set of its 5-word shingles, and its signature has 60 values of 16 bits, cut into 12 chunks of five. Two
signatures within the distance threshold of 23 values differ in at most one value of some chunk (pigeonhole), so each
chunk is indexed five times, with one value left out: every such pair shares a key. Signatures of a pair at similarity
0.75 differ in 15 of 60 values on average; those further apart than 23 mostly share a key too, by chance, and of links at
exactly 0.75 about 6 in a million share none (`values` and `chunk` set this: more, shorter chunks lose fewer and cost
more keys). Texts with the same set are one class.

Keys give stars (each class with the least one of its bucket), stars give candidate groups, and a group is confirmed on
its full sets inside one task, which emits one label a class instead of pairs. Pairs whose ends have a path already need
no comparison; of the others none is left out: those with alike signatures come first, the rest are found by a prefix
filter, which is exact. Groups beyond a cell's bounds are confirmed in blocks first. What the blocks leave apart is
compared over pairs of blocks where those are few, and else bucket by bucket, over pairs of blocks of a bucket; no link
of classes that share a key is lost there and no cell grows with the data.

Null texts and texts without words have no shingles and no links. Rows that repeat an id are one document, with the
links of all its texts, which meet in one task; rows with a null id have no links. Texts of any length are read whole. Other columns are ignored,
so their names can't clash. An empty table gives an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.llm import shingles
from lexassoc.llm.common import keyed_join, slices, staged, utf8
from lexassoc.llm.graph import components

VALUES, CHUNK = 60, 5
#: Text that is hashed at a time: the arrays take about 50 times as much.
SLICE_BYTES = 1 << 20
#: Pairs that differ in at most so many values are compared first, in a cell; the others follow by the prefix filter.
LIKELY_ERRORS = 30
#: A cell's bounds: rows, and shingles of all its rows together.
CELL_ROWS, CELL_SHINGLES = 4096, 4_000_000
#: Groups of at most so many blocks are compared over all pairs of blocks.
PAIRED_BLOCKS = 24
#: Class ids are broadcast to the scan of the texts up to this many bytes; beyond, that join shuffles.
BROADCAST_BYTES = 64 << 20


def signed(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", width: int = shingles.WIDTH) -> DataFrame:
    """(id, n_shingles, digest, sig) a row; digest and sig are null without shingles."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text", SLICE_BYTES):
            values, at = shingles.sets(*utf8(batch, "text"), width)
            sig = shingles.signatures(values, at, VALUES)
            size, ends = np.diff(at), at.tolist()
            digest = [xxhash.xxh3_128_digest(values[a:b].tobytes()) if b > a else None for a, b in zip(ends, ends[1:], strict=False)]
            packed = [s.tobytes() if n else None for s, n in zip(sig, size, strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column("id"), pa.array(size), pa.array(digest, pa.binary()), pa.array(packed, pa.binary())], ["id", "n_shingles", "digest", "sig"]
            )

    own = df.select(df[id_col].cast("long").alias("id"), df[text_col].cast("string").alias("text"))
    return own.mapInArrow(rows, "id long, n_shingles long, digest binary, sig binary")


def _keys(classes: DataFrame) -> DataFrame:
    """(key, rep, label, weight): for each chunk and each value left out of it, a hash of the others and their place."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place = shingles.mixed(np.arange(1, VALUES + 1, dtype=np.uint64)).reshape(-1, CHUNK)
        for batch in batches:
            for start in range(0, batch.num_rows, 2000):
                part = batch.slice(start, 2000)
                sig = np.frombuffer(b"".join(part.column("sig").to_pylist()), np.uint16).reshape(part.num_rows, -1, CHUNK).astype(np.uint64)
                key = np.empty(sig.shape, np.uint64)
                for out in range(CHUNK):
                    packed = np.zeros(sig.shape[:2], np.uint64)
                    for k in range(CHUNK):
                        if k != out:
                            packed = packed << np.uint64(16) | sig[:, :, k]
                    key[:, :, out] = shingles.mixed(packed ^ place[:, out])
                again = pa.array(np.repeat(np.arange(part.num_rows), VALUES))
                yield pa.RecordBatch.from_arrays([pa.array(key.ravel().view(np.int64)), *(part.column(c).take(again) for c in names[1:])], names)

    names = ["key", "rep", "label", "weight"]
    return classes.select("rep", "label", F.col("n_shingles").alias("weight"), "sig").mapInArrow(rows, "key long, rep long, label long, weight long")


class Cell:
    """Classes compared in one task; labels says which are known to be connected."""

    def __init__(self, percent: int):
        self.percent = percent
        self.reps: list[int] = []
        self.sets: list[np.ndarray] = []
        self.known: list[int] = []

    def add(self, rep: int, values: np.ndarray, label: int) -> None:
        self.reps.append(rep)
        self.sets.append(values)
        self.known.append(label)

    def linked(self, a: np.ndarray, b: np.ndarray) -> bool:
        small, large = sorted((len(a), len(b)))
        if 100 * small < self.percent * large:
            return False
        both = shingles.common(a, b)
        return 100 * both >= self.percent * (len(a) + len(b) - both)

    def labels(self) -> np.ndarray:
        """The least known label of what each is connected with, by links within the cell."""
        n = len(self.sets)
        label = np.array(self.known, np.int64)
        if n < 2:
            return label
        at = np.concatenate([[0], np.cumsum([len(s) for s in self.sets])])
        values = np.concatenate(self.sets)
        sig = shingles.signatures(values, at, VALUES)
        for i in range(1, n):
            apart = np.flatnonzero(label[:i] != label[i])
            if not len(apart):
                continue
            errors = np.count_nonzero(sig[apart] != sig[i], axis=1)
            near = errors <= LIKELY_ERRORS
            self._merge(label, i, apart[near][np.argsort(errors[near], kind="stable")])
        if (label != label[0]).any():
            self._rest(label, values, at)
        return label

    def _merge(self, label: np.ndarray, i: int, order: np.ndarray) -> None:
        """Compares set i with those of `order` that have no path to it, and joins the labels of links."""
        while len(order):
            j = int(order[0])
            if self.linked(self.sets[i], self.sets[j]):
                low, high = sorted((int(label[i]), int(label[j])))
                label[label == high] = low
            order = order[1:]
            order = order[label[order] != label[i]]

    def _rest(self, label: np.ndarray, values: np.ndarray, at: np.ndarray) -> None:
        """All links between sets that still have different labels.

        Two sets that are linked share one of the rarest members of either: of so many that the others alone are too few.
        Each pair of different labels has an end outside the largest label, so only those look for partners.
        """
        size = np.diff(at)
        of = np.repeat(np.arange(len(size)), size)
        _, code, times = np.unique(values, return_inverse=True, return_counts=True)
        rarity = np.argsort(np.argsort(times, kind="stable"), kind="stable")[code]
        order = np.lexsort((rarity, of))
        place = np.arange(len(order)) - np.repeat(at[:-1], size)
        prefix = order[place < (size - -(-self.percent * size // 100) + 1)[of]]
        held_of, held_code = of[prefix], code[prefix]
        by_code = np.argsort(held_code, kind="stable")
        posted, starts = held_of[by_code], np.searchsorted(held_code[by_code], np.arange(len(times) + 1))
        own_starts = np.searchsorted(held_of, np.arange(len(size) + 1))
        names, counts = np.unique(label, return_counts=True)
        for i in np.flatnonzero(label != names[counts.argmax()]).tolist():
            asked = held_code[own_starts[i] : own_starts[i + 1]]
            lists = [posted[starts[c] : starts[c + 1]] for c in asked[times[asked] > 1].tolist()]
            if lists:
                found = np.unique(np.concatenate(lists))
                self._merge(label, i, found[label[found] != label[i]])


def _confirmed(rows_in: DataFrame, cell: list[str], percent: int, width: int) -> DataFrame:
    """From rows (cell columns, rep, label, text), cells together: (rep, label, found) for each row of each cell."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, now = None, Cell(percent)

        def closed() -> pa.RecordBatch:
            arrays = [pa.array(now.reps, pa.int64()), pa.array(now.known, pa.int64()), pa.array(now.labels())]
            return pa.RecordBatch.from_arrays(arrays, ["rep", "label", "found"])

        for batch in slices(batches, "text", SLICE_BYTES):
            values, at = shingles.sets(*utf8(batch, "text"), width)
            names = zip(*(batch.column(c).to_pylist() for c in cell), strict=True)
            reps, labels = batch.column("rep").to_pylist(), batch.column("label").to_pylist()
            for k, (own, rep, label) in enumerate(zip(names, reps, labels, strict=True)):
                if own != name:
                    if len(now.sets):
                        yield closed()
                    name, now = own, Cell(percent)
                if at[k + 1] > at[k]:
                    now.add(rep, values[at[k] : at[k + 1]].copy(), label)
        if len(now.sets):
            yield closed()

    dealt = rows_in.select(*cell, "rep", "label", "text").repartition(*cell).sortWithinPartitions(*cell, "rep")
    return dealt.mapInArrow(rows, "rep long, label long, found long")


def _with_text(reps: DataFrame, df: DataFrame, text_col: str, id_col: str) -> DataFrame:
    """Rows of reps with their texts; reps is staged, so its size is known before the way to join is chosen."""
    own = df.select(df[id_col].cast("long").alias("rep"), df[text_col].cast("string").alias("text"))
    small = reps.select("rep").distinct().count() * 32 * max(1, len(reps.columns)) <= BROADCAST_BYTES
    distinct = reps.select("rep").distinct()
    found = own.join(F.broadcast(distinct) if small else distinct, "rep", "left_semi")
    return reps.join(found, "rep")


def groups(
    df: DataFrame,
    text_col: str = "text",
    id_col: str = "doc_id",
    percent: int = 75,
    width: int = shingles.WIDTH,
    cell_rows: int = CELL_ROWS,
    cell_shingles: int = CELL_SHINGLES,
) -> DataFrame:
    """Per row: id, n_shingles, component_id (the least id reachable over links) and kept (it is that one)."""
    every = staged(signed(df, text_col, id_col, width), "signed")
    total = every.count()
    repeated = not every.filter("id is not null").groupBy("id").count().filter("count > 1").isEmpty()
    if repeated:  # texts are looked up by id; a row that is there twice is the same text
        df = df.select(id_col, text_col).dropDuplicates()
    classes = staged(
        every.filter("digest is not null and id is not null").groupBy("digest").agg(F.min("id").alias("rep"), F.first("sig").alias("sig"), F.first("n_shingles").alias("n_shingles"), F.count("*").alias("rows")).withColumn("label", F.col("rep")),
        "classes",
    )
    keys = _keys(classes).select("key", "rep")
    hubs = keys.groupBy("key").agg(F.min("rep").alias("hub"), F.max("rep").alias("last")).filter("hub < last").drop("last")
    stars = keys.join(hubs, "key").filter("rep > hub").select(F.col("rep").alias("u"), F.col("hub").alias("v")).distinct()
    grouped = components(stars, "stars").withColumnsRenamed({"node": "rep", "component": "near"})
    sized = grouped.join(classes.groupBy("rep").agg(F.max("n_shingles").alias("n_shingles")), "rep")
    cells = sized.groupBy("near").agg(
        F.greatest(F.ceil(F.count("*") / F.lit(cell_rows)), F.ceil(F.sum("n_shingles") / F.lit(cell_shingles))).cast("int").alias("blocks")
    )
    placed = staged(
        sized.join(cells, "near").select("rep", "near", "blocks", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int").alias("block"), F.col("rep").alias("label")),
        "placed",
    )
    found = staged(_confirmed(_with_text(placed, df, text_col, id_col), ["near", "block"], percent, width).groupBy("rep").agg(F.min("found").alias("label")), "labels")
    if not placed.filter("blocks > 1").isEmpty():
        found = _across(df, classes, placed, found, text_col, id_col, percent, width, cell_rows, cell_shingles)
    named = staged(classes.drop("label").join(found, "rep", "left").select("digest", F.coalesce("label", "rep").alias("component"), F.col("rows").alias("_n")), "named")
    some = every.filter("digest is not null and id is not null")
    rows = keyed_join(some, named, "digest", total).select("id", "n_shingles", "component")
    out = rows.unionByName(every.filter("digest is null or id is null").select("id", "n_shingles", F.col("id").alias("component")))
    out = _of_repeated(out, total) if repeated else out
    return out.select(F.col("id").alias(id_col), "n_shingles", F.col("component").alias("component_id"), (F.col("component") == F.col("id")).alias("kept"))


def _of_repeated(rows: DataFrame, total: int) -> DataFrame:
    """rows (id, n_shingles, component), with the components that an id's several texts have made one."""
    own = rows.filter("id is not null").groupBy("id").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.count("*").alias("_n"))
    several = staged(own.filter("low < high"), "several")
    if several.isEmpty():
        return rows
    edges = keyed_join(rows, several, "id", total).select(F.col("component").alias("u"), F.col("low").alias("v")).distinct()
    joined = components(edges, "several").select(F.col("node").alias("component"), F.col("component").alias("least"))
    sizes = rows.groupBy("component").agg(F.count("*").alias("_n"))
    least = staged(joined.join(sizes, "component").select("component", "least", "_n"), "least")
    out = keyed_join(rows, least, "component", total, "left")
    return out.select("id", "n_shingles", F.coalesce("least", "component").alias("component"))


def _across(df, classes, placed, found, text_col, id_col, percent, width, cell_rows, cell_shingles) -> DataFrame:
    """Labels after the links between blocks of one group."""
    few = placed.filter((F.col("blocks") > 1) & (F.col("blocks") <= PAIRED_BLOCKS))
    other = F.explode(F.filter(F.sequence(F.lit(0), F.col("blocks") - 1), lambda k: k != F.col("block")))
    pairs = few.drop("label").join(found, "rep").select("near", "rep", "label", "block", other.alias("other"))
    pairs = pairs.select("near", F.least("block", "other").cast("long").alias("a"), F.greatest("block", "other").cast("long").alias("b"), "rep", "label")
    cells = [staged(pairs, "pairs")]
    many = placed.filter(F.col("blocks") > PAIRED_BLOCKS)
    if not many.isEmpty():
        cells.append(_bucket_cells(classes, many.select("rep"), found, cell_rows, cell_shingles))
    seen = [_confirmed(_with_text(c, df, text_col, id_col), ["near", "a", "b"], percent, width) for c in cells]
    links = reduce(DataFrame.unionByName, seen).filter("label != found")
    joined = components(links.select(F.col("label").alias("u"), F.col("found").alias("v")), "joined")
    moved = found.join(joined, found["label"] == joined["node"], "left")
    return staged(moved.select("rep", F.coalesce("component", "label").alias("label")), "labels")


def _bucket_cells(classes, wide, found, cell_rows, cell_shingles) -> DataFrame:
    """Cells (near, a, b, rep, label) of buckets whose classes have several labels.

    A label with more than a cell's rows in a bucket has blocks of its own, the others share blocks; a pair of blocks
    is a cell unless both belong to one label.
    """
    own = classes.drop("label").join(wide, "rep", "left_semi").join(found, "rep")
    keyed = _keys(own)
    mixed = keyed.groupBy("key").agg(
        F.min("label").alias("low"), F.max("label").alias("high"), F.count("*").alias("n"), F.min("rep").alias("first"), F.sum(F.xxhash64("rep").cast("decimal(38,0)")).alias("mark")
    )
    # buckets of the same classes are one
    single = mixed.filter("low < high").groupBy("n", "first", "mark").agg(F.min("key").alias("key"))
    rows = staged(keyed.join(single.select("key"), "key", "left_semi"), "mixed")
    share = lambda n, w: F.greatest(F.ceil(n * 2 / F.lit(cell_rows)), F.ceil(w * 2 / F.lit(cell_shingles)))
    per_label = rows.groupBy("key", "label").agg(share(F.count("*"), F.sum("weight")).alias("own"))
    per_key = rows.groupBy("key").agg(share(F.count("*"), F.sum("weight")).alias("shared"))
    block = F.when(F.col("own") > 1, F.struct(F.col("label").alias("of"), F.pmod(F.xxhash64("rep"), F.col("own")).alias("k"))).otherwise(
        F.struct(F.lit(None).cast("long").alias("of"), F.pmod(F.xxhash64("label"), F.col("shared")).alias("k"))
    )
    blocked = staged(rows.join(per_label, ["key", "label"]).join(per_key, "key").select("key", "rep", "label", block.alias("block")), "blocked")
    lists = blocked.select("key", "block").distinct().groupBy("key").agg(F.collect_list("block").alias("others"))
    apart = lambda o: o["of"].isNull() | F.col("block.of").isNull() | (o["of"] != F.col("block.of"))
    cells = blocked.join(lists, "key").select("key", "rep", "label", "block", F.explode(F.filter("others", apart)).alias("other"))
    code = lambda c: F.xxhash64(F.coalesce(F.col(f"{c}.of"), F.lit(-1)), f"{c}.k")
    cells = cells.withColumn("a", F.least(code("block"), code("other"))).withColumn("b", F.greatest(code("block"), code("other")))
    return staged(cells.select(F.col("key").alias("near"), "a", "b", "rep", "label").distinct(), "cells")


#: DuckDB SQL for groups() over documents, by all pairs that share a shingle.
ORACLE = """
WITH RECURSIVE lowered AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
shingled AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(list_slice(w, i, i + 4), ' ') END AS s
  FROM (SELECT doc_id, w, unnest(CASE WHEN len(w) = 0 THEN []::BIGINT[] ELSE range(1, greatest(len(w) - 4, 1) + 1) END) AS i FROM lowered)),
sizes AS (SELECT doc_id, count(*) AS n FROM shingled GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM shingled a JOIN shingled b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM pairs JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * shared >= 75 * (x.n + y.n - shared)),
sides AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(a, b) AS (SELECT a, b FROM sides UNION SELECT r.a, s.b FROM reach r JOIN sides s ON s.a = r.b),
least AS (SELECT a, min(least(a, b)) AS c FROM reach GROUP BY a)
SELECT d.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, coalesce(c, d.doc_id) AS component_id, coalesce(c, d.doc_id) = d.doc_id AS kept
FROM documents d LEFT JOIN sizes s ON s.doc_id = d.doc_id LEFT JOIN least l ON l.a = d.doc_id
"""
