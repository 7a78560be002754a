"""Canonical exact digests: Unicode and case folding, white space folded, 128-bit xxhash, bytes compared in buckets.

Null and empty texts are the same empty text; equal texts have equal fingerprints; texts of any length are read whole.
Rows are followed in the order of their ids, null ids first, ties by a hash of the text and then by place in the input.
Repeated rows give repeated rows; other columns are ignored, so their names can't clash; an empty table gives an empty one.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.llm.common import keyed_join, slices, staged, texts

#: Ids of rows in crowded buckets are broadcast up to this many bytes; beyond, that join shuffles.
BROADCAST_BYTES = 64 << 20
#: Text of one range of rows in order.
RANGE_BYTES = 64 << 20


def canonical(text: str) -> str:
    """Compatibility-normalised, case-folded, runs of white space as one space, none at the ends."""
    if text.isascii():
        return " ".join(text.lower().split())
    folded = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text).casefold())
    return " ".join(folded.split())


def digest(canon: str) -> str:
    return xxhash.xxh3_128_hexdigest(canon.encode("utf-8", "surrogatepass"))


def _long(df: DataFrame, text_col: str, id_col: str) -> DataFrame:
    return df.select(df[id_col].cast("long").alias("id"), F.coalesce(df[text_col].cast("string"), F.lit("")).alias("text"))


def fingerprints(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", keep_text: bool = False) -> DataFrame:
    """Per row the fingerprint of its canonical text, and that text if asked."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            canon = list(map(canonical, texts(batch, "text")))
            arrays = [batch.column("id"), pa.array(map(digest, canon), pa.string())]
            yield pa.RecordBatch.from_arrays([*arrays, *[pa.array(canon, pa.string())] * keep_text], names)

    names = [id_col, "fingerprint", *["canonical"] * keep_text]
    schema = f"{id_col} long, fingerprint string" + ", canonical string" * keep_text
    return _long(df, text_col, id_col).mapInArrow(rows, schema)


def groups(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", known: DataFrame | None = None) -> DataFrame:
    """Adds group_id to fingerprints: the smallest id whose canonical bytes are the same.

    Only buckets with more than one row are compared, by grouping on the bytes themselves: partial aggregation leaves
    one copy of a text per partition before anything moves, so a bucket with a third of all rows is as cheap as any.
    `known` may hold the rows' fingerprints, staged, with more columns.
    """
    known = known if known is not None else staged(fingerprints(df, text_col, id_col), "fingerprints")
    total = known.count()
    crowded = staged(known.groupBy("fingerprint").agg(F.lit(1).alias("many"), F.count("*").alias("_n")).filter("_n > 1"), "crowded")
    members = staged(keyed_join(known.select(F.col(id_col).alias("id"), "fingerprint"), crowded, "fingerprint", total).select("id").distinct(), "members")
    members = F.broadcast(members) if members.count() * 16 <= BROADCAST_BYTES else members
    own = _long(df, text_col, id_col)
    canon = fingerprints(own.join(members, own["id"].eqNullSafe(members["id"]), "left_semi"), "text", "id", keep_text=True)
    same = canon.groupBy("fingerprint", "canonical").agg(F.min("id").alias("group_id"))
    buckets = staged(same.groupBy("fingerprint").agg(F.count("*").alias("n"), F.min("group_id").alias("group_id")), "buckets")
    single = buckets.filter("n = 1").join(crowded, "fingerprint").select("fingerprint", "group_id", "_n")
    out = keyed_join(known, single, "fingerprint", total, "left")
    clashes = buckets.filter("n > 1").select("fingerprint")
    if clashes.isEmpty():
        return out.withColumn("group_id", F.coalesce("group_id", id_col))
    # two texts of one fingerprint are told apart by their bytes
    apart = canon.join(clashes, "fingerprint", "left_semi").join(same, ["fingerprint", "canonical"])
    apart = apart.groupBy(F.col("id").alias("apart_of"), F.col("fingerprint").alias("apart_print")).agg(F.min("group_id").alias("apart_id"))
    match = out[id_col].eqNullSafe(apart["apart_of"]) & (out["fingerprint"] == apart["apart_print"])
    return out.join(apart, match, "left").withColumn("group_id", F.coalesce("apart_id", "group_id", id_col)).drop("apart_of", "apart_print", "apart_id")


def likeness(a: str, b: str) -> float:
    """1 if two canonical texts have one digest and the same bytes, else 0."""
    return float(digest(a) == digest(b) and a == b)


def edited(text: str, following: str) -> str:
    """The last half of the text replaced by the first as many code points (or all) of the following one."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def in_order(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Rows (part, id, text) in their order, dealt in ranges of it.

    There are as many ranges as RANGE_BYTES of text need, so a task doesn't grow with the input; ranges are cut on id, text
    hash and place, so one id may take several.
    """
    own = _long(df, text_col, id_col)
    size = own.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    ranges = max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), size // RANGE_BYTES + 1)
    keys = [F.col("id").asc_nulls_first(), F.col("mark"), F.col("at")]
    marked = own.withColumns({"mark": F.xxhash64("text"), "at": F.monotonically_increasing_id()})
    dealt = marked.repartitionByRange(ranges, *keys).sortWithinPartitions(*keys)
    return dealt.select(F.spark_partition_id().alias("part"), "id", "text")


SCHEMA = (
    "{id} long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, "
    "near_edited double, near_next double"
)
_KINDS = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]


def _against(found: list[tuple[int | None, str, str]]) -> list[pa.Array]:
    """The result's columns for (id, text, following text)."""
    out, known = [], {}
    for key, text, following in found:
        other = edited(text, following)
        canon = [known.setdefault(t, canonical(t)) if t is not other else canonical(t) for t in (text, other, following)]
        marks = list(map(digest, canon))
        sha = hashlib.sha256(other.encode("utf-8", "surrogatepass")).hexdigest()
        near = [float(marks[0] == marks[k] and canon[0] == canon[k]) for k in (1, 2)]
        out.append((key, len(text), sha, *marks[:2], *near))
    return [pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [()] * len(_KINDS), _KINDS, strict=True)]


def compared(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Each row's fingerprint beside those of its edited text and of the row that follows it; the first follows the last.

    A range compares its own rows and puts its first and its last text out, both staged with the results; the two texts
    of neighbouring ranges then meet by range number. The driver sees one number a range.
    """
    schema = SCHEMA.format(id=id_col)
    names = [x.split()[0] for x in schema.split(", ")]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, last = None, None
        held = [*names, "part", "edge", "edge_id", "edge_text"]

        def edge(kind: str) -> pa.RecordBatch:
            own = [pa.array([part], pa.int32()), pa.array([kind]), pa.array([last[0]], pa.int64()), pa.array([last[1]], pa.string())]
            return pa.RecordBatch.from_arrays([*(pa.nulls(1, k) for k in _KINDS), *own], held)

        for batch in slices(batches, "text"):
            found = []
            for key, text in zip(batch.column("id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                if last is None:
                    part, last = batch.column("part")[0].as_py(), (key, text)
                    yield edge("first")
                else:
                    found.append((*last, text))
                    last = (key, text)
            void = [pa.nulls(len(found), k) for k in (pa.int32(), pa.string(), pa.int64(), pa.string())]
            yield pa.RecordBatch.from_arrays([*_against(found), *void], held)
        if last is not None:
            yield edge("last")

    done = staged(in_order(df, text_col, id_col).mapInArrow(rows, f"{schema}, part int, edge string, edge_id long, edge_text string"), "compared")
    first = done.filter("edge = 'first'").select("part", F.col("edge_text").alias("following"))
    last = done.filter("edge = 'last'").select("part", F.col("edge_id").alias("id"), F.col("edge_text").alias("text"))
    parts = sorted(r["part"] for r in first.select("part").collect())
    turn = df.sparkSession.createDataFrame(list(zip(parts, parts[1:] + parts[:1], strict=True)), "part int, next int")

    def borders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            cols = (batch.column(c).to_pylist() for c in ("id", "text", "following"))
            yield pa.RecordBatch.from_arrays(_against(list(zip(*cols, strict=True))), names)

    met = last.join(turn, "part").join(first.withColumnRenamed("part", "next"), "next").select("id", "text", "following")
    return done.filter("edge is null").select(*names).unionByName(met.mapInArrow(borders, schema))
