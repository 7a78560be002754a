"""Multi-word units with known trees, planted in a corpus: gold with depth where no annotated texts are given.

Units are words of a reference list in an order by md5, two to four at a time, and occur a set number of times each: once
in a field of the sample and else in other fields, all chosen by md5, so another engine can plant the same ones.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: How many units, and how often each occurs, in turn; SIZES words in turn.
UNITS, TIMES, SIZES = 40, (1, 2, 3, 10, 100), (2, 3, 4)
#: Lengths of the words that units are made of.
SHORTEST, LONGEST = 3, 5


def planted_units(words: DataFrame, n: int = UNITS) -> DataFrame:
    """(k, words, times): n units at most, of distinct words (word); the window numbers 4 n rows."""
    own = words.select("word").distinct().filter(F.char_length("word").between(SHORTEST, LONGEST))
    mark = F.md5(F.concat(F.lit("unit"), F.col("word")))
    first = own.orderBy(mark, "word").limit(4 * n).withColumn("i", F.row_number().over(Window.orderBy(mark, "word")) - 1)
    grouped = first.groupBy(F.floor(F.col("i") / 4).cast("int").alias("k")).agg(F.sort_array(F.collect_list(F.struct("i", "word"))).alias("w"))
    turn = lambda values: F.element_at(F.array(*map(F.lit, values)), F.col("k") % len(values) + 1)
    return grouped.filter(F.size("w") == 4).select("k", F.slice(F.transform("w", lambda x: x["word"]), F.lit(1), turn(SIZES)).alias("words"), turn(TIMES).alias("times"))


def _first(fields: DataFrame, seed: str, n: int) -> DataFrame:
    """(doc_id, field_no, r): n fields at most, numbered from 0 in an order by md5."""
    mark = F.md5(F.concat(F.lit(seed), F.col("doc_id").cast("string"), F.lit("-"), F.col("field_no").cast("string")))
    order = (F.col("mark"), F.col("doc_id"), F.col("field_no"))
    own = fields.select("doc_id", "field_no", mark.alias("mark")).orderBy(*order).limit(n)
    return own.select("doc_id", "field_no", (F.row_number().over(Window.orderBy(*order)) - 1).alias("r"))


def places(fields: DataFrame, sample: DataFrame, units: DataFrame, n: int = UNITS) -> DataFrame:
    """(doc_id, field_no, k, words, sampled): which unit goes into which field; at most as many rows as units occur."""
    ids = F.broadcast(sample.select("doc_id").distinct())  # a fixed number of texts
    most = sum(t - 1 for t in TIMES) * -(-n // len(TIMES))
    more = units.select("k", "words", F.explode(F.when(F.col("times") > 1, F.sequence(F.lit(1), F.col("times") - 1))).alias("j"))
    more = more.select("k", "words", (F.row_number().over(Window.orderBy("j", "k")) - 1).alias("r"))
    inside = _first(fields.join(ids, "doc_id", "left_semi"), "s", n).join(units.withColumn("r", F.col("k")), "r")
    outside = _first(fields.join(ids, "doc_id", "left_anti"), "o", most).join(more, "r")
    held = lambda df, sampled: df.select("doc_id", "field_no", "k", "words", F.lit(sampled).alias("sampled"))
    return held(inside, True).unionByName(held(outside, False))


def planted(fields: DataFrame, at: DataFrame) -> DataFrame:
    """The fields with each unit after the first word of its field."""
    spaced = F.broadcast(at.select("doc_id", "field_no", F.array_join("words", " ").alias("unit")))  # a fixed number of rows
    gap = F.locate(" ", F.col("text"))
    put = F.when(gap == 0, F.concat("text", F.lit(" "), "unit")).otherwise(F.concat(F.substring("text", F.lit(1), gap), "unit", F.substring("text", gap, F.char_length("text"))))
    return fields.join(spaced, ["doc_id", "field_no"], "left").withColumn("text", F.when(F.col("unit").isNull(), F.col("text")).otherwise(put)).drop("unit")


def trees(at: DataFrame, spaced: bool) -> DataFrame:
    """Nodes of the units of (k, words): pairs from the left, of four words two pairs; leaves are words, or letters."""
    w = lambda *i: F.concat(*[F.get("words", k) for k in i])
    size = F.size("words")

    def node(number: int, parent: int | None, place: int, surface: Column, leaf: bool = False) -> Column:
        kinds = (F.lit(number).alias("node_id"), F.lit(parent).cast("int").alias("parent_id"), F.lit(place).alias("ord"), surface.alias("surface"), F.lit(leaf).alias("is_leaf"))
        return F.struct(*kinds)

    word = lambda i, parent, place: node(3 + i, parent, place, w(i), spaced)
    two = F.array(node(0, None, 0, w(0, 1)), word(0, 0, 0), word(1, 0, 1))
    three = F.array(node(0, None, 0, w(0, 1, 2)), node(1, 0, 0, w(0, 1)), word(0, 1, 0), word(1, 1, 1), word(2, 0, 1))
    four = F.array(node(0, None, 0, w(0, 1, 2, 3)), node(1, 0, 0, w(0, 1)), node(2, 0, 1, w(2, 3)), word(0, 1, 0), word(1, 1, 1), word(2, 2, 0), word(3, 2, 1))
    own = at.select(F.col("k").cast("long").alias("tree_id"), F.explode(F.when(size == 2, two).when(size == 3, three).otherwise(four)).alias("n")).select("tree_id", "n.*")
    if spaced:
        return own
    letters = own.filter("node_id >= 3").select("tree_id", "node_id", F.posexplode(F.split("surface", "")).alias("ord", "surface"))
    return own.unionByName(letters.select("tree_id", (F.col("node_id") * 100 + F.col("ord")).alias("node_id"), F.col("node_id").alias("parent_id"), "ord", "surface", F.lit(True).alias("is_leaf")))
