"""Couples and their statistics, over segments as arrays or as rows of tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: A segment's key: two hashes of its units, as one would collide among 10^11 segments.
SEGMENT = ["s1", "s2"]


def tokens(segments: DataFrame) -> DataFrame:
    """Segments as rows (s1, s2, pos, unit, morphs, mult)."""
    keyed = segments.select(F.xxhash64("units").alias("s1"), F.hash(F.reverse("units"), F.size("units")).cast("long").alias("s2"), "units", "mult")
    return keyed.select("s1", "s2", F.posexplode("units").alias("pos", "unit"), F.lit(1).alias("morphs"), F.col("mult").cast("long").alias("mult"))


def segment_window() -> Window:
    return Window.partitionBy(*SEGMENT).orderBy("pos")


def neighbours(tok: DataFrame) -> DataFrame:
    """Tokens with the following and the preceding unit; all later windows of a round share this one's order."""
    w = segment_window()
    return tok.withColumns({"nxt": F.lead("unit").over(w), "prv": F.lag("unit").over(w)})


def couples_of_arrays(segments: DataFrame) -> DataFrame:
    """(x, y, mult) of every couple, from arrays and without a window."""
    pairs = F.zip_with(F.slice("units", F.lit(1), F.size("units") - 1), F.slice("units", F.lit(2), F.size("units") - 1), lambda x, y: F.struct(x.alias("x"), y.alias("y")))
    return segments.filter(F.size("units") > 1).select(F.explode(pairs).alias("c"), "mult").select("c.x", "c.y", "mult")


def unit_counts(near: DataFrame) -> DataFrame:
    """(unit, nb, fx, fy): occurrences, and couples in which the unit is the left, the right member."""
    with_next, with_last = F.when(F.col("nxt").isNotNull(), F.col("mult")), F.when(F.col("prv").isNotNull(), F.col("mult"))
    zero = F.lit(0).cast("long")
    return near.groupBy("unit").agg(F.sum("mult").alias("nb"), F.coalesce(F.sum(with_next), zero).alias("fx"), F.coalesce(F.sum(with_last), zero).alias("fy"))


def couple_counts(near: DataFrame) -> DataFrame:
    return near.filter("nxt is not null").groupBy(F.col("unit").alias("x"), F.col("nxt").alias("y")).agg(F.sum("mult").alias("fxy"))


def total(couples: DataFrame) -> DataFrame:
    """One row: the number of couples, from the counts of couple types (x, y, fxy), so tokens aren't read again."""
    return couples.agg(F.coalesce(F.sum("fxy"), F.lit(0)).alias("n"))


def joined(couples: DataFrame, units: DataFrame, n: DataFrame, marginals: str = "positional") -> DataFrame:
    """(x, y, fxy, fx, fy, n, nbx, nby); marginals 'unit' takes the members' occurrences for fx and fy."""
    left = units.select(F.col("unit").alias("x"), F.col("fx" if marginals == "positional" else "nb").alias("fx"), F.col("nb").alias("nbx"))
    right = units.select(F.col("unit").alias("y"), F.col("fy" if marginals == "positional" else "nb").alias("fy"), F.col("nb").alias("nby"))
    full = couples.join(left, "x").join(right, "y").crossJoin(F.broadcast(n))  # n is one row
    return full.select("x", "y", "fxy", "fx", "fy", "n", "nbx", "nby")


def statistics(near: DataFrame, marginals: str = "positional") -> DataFrame:
    couples = couple_counts(near)
    return joined(couples, unit_counts(near), total(couples), marginals)


def delta(before: DataFrame, after: DataFrame) -> DataFrame:
    """Signed changes of couple counts between two states (x, y, mult) of the changed segments; zeros go."""
    signed = after.select("x", "y", "mult").unionAll(before.select("x", "y", (-F.col("mult")).alias("mult")))
    return signed.groupBy("x", "y").agg(F.sum("mult").alias("change")).filter("change != 0")


def merged(counts: DataFrame, change: DataFrame) -> DataFrame:
    """Couple counts (x, y, fxy) after a change; couples that no longer occur go."""
    both = counts.select("x", "y", F.col("fxy").alias("n")).unionAll(change.select("x", "y", F.col("change").alias("n")))
    return both.groupBy("x", "y").agg(F.sum("n").alias("fxy")).filter("fxy != 0")
