"""Precision, recall and the measures around them, over a reviewed or plain list."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def labelled(candidates: DataFrame, gold: DataFrame) -> DataFrame:
    """Adds `valid`: the candidate is a gold unit. Spark broadcasts gold where it is small, as a fixed sample's is."""
    yes = gold.select(F.col("surface").alias("luc"), F.lit(True).alias("valid")).distinct()
    return candidates.join(yes, "luc", "left").withColumn("valid", F.coalesce("valid", F.lit(False)))


def precision(listed: DataFrame) -> DataFrame:
    return listed.agg(F.count("*").alias("submitted"), F.sum(F.col("valid").cast("long")).alias("valid"), F.round(F.avg(F.col("valid").cast("double")), 6).alias("precision"))


def recall(candidates: DataFrame, gold: DataFrame) -> DataFrame:
    found = gold.select("surface").distinct().join(candidates.select(F.col("luc").alias("surface"), F.lit(1).alias("hit")).distinct(), "surface", "left")
    return found.agg(F.count("*").alias("gold"), F.count("hit").alias("found"), F.round(F.count("hit") / F.count("*"), 6).alias("recall"))


def f1(p: Column, r: Column) -> Column:
    return F.when(p + r > 0, 2 * p * r / (p + r))


def _placed(listed: DataFrame, order: list[Column | str]) -> DataFrame:
    """Place and running number of valid ones. The list is a projection on a fixed sample, so one ordered pass is small."""
    w = Window.orderBy(*order)
    return listed.withColumns({"place": F.row_number().over(w), "so_far": F.sum(F.col("valid").cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0))})


def precision_at(listed: DataFrame, ranks: list[int], order: list[Column | str], gold: DataFrame | None = None) -> DataFrame:
    """Precision at ranks of the list in an order, and recall there if gold is given."""
    placed = _placed(listed, order).filter(F.col("place").isin(ranks))
    shown = [F.col("place").cast("long").alias("at_rank"), F.round(F.col("so_far") / F.col("place"), 6).alias("precision")]
    if gold is None:
        return placed.select(*shown)
    size = gold.select("surface").distinct().agg(F.count("*").alias("gold"))
    return placed.crossJoin(size).select(*shown, F.round(F.col("so_far") / F.col("gold"), 6).alias("recall"))  # size is one row


def decile_curve(listed: DataFrame, order: list[Column | str], name: str, gold: DataFrame) -> DataFrame:
    """Per tenth of the list, in the given order: valid ones in it, precision and recall of gold so far."""
    w = Window.orderBy(*order)
    tenths = listed.withColumn("decile", F.ntile(10).over(w)).groupBy("decile").agg(F.count("*").alias("n"), F.sum(F.col("valid").cast("long")).alias("valid"))
    run = Window.orderBy("decile").rowsBetween(Window.unboundedPreceding, 0)
    size = gold.select("surface").distinct().agg(F.count("*").alias("gold"))
    so_far = F.sum("valid").over(run)
    curve = tenths.crossJoin(size).select(F.lit(name).alias("list_order"), "decile", "n", "valid", F.round(so_far / F.sum("n").over(run), 6).alias("precision"), F.round(so_far / F.col("gold"), 6).alias("recall"))  # size is one row
    return curve


def overlap(a: DataFrame, b: DataFrame, gold: DataFrame) -> DataFrame:
    """Valid units of both lists, of the first alone, of the second alone."""
    own = lambda c, name: gold.select("surface").distinct().join(c.select(F.col("luc").alias("surface")).distinct(), "surface", "left_semi").withColumn(name, F.lit(1))
    both = own(a, "a").join(own(b, "b"), "surface", "full_outer")
    return both.agg(F.count(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1)).alias("common"), F.count(F.when(F.col("b").isNull(), 1)).alias("only_a"), F.count(F.when(F.col("a").isNull(), 1)).alias("only_b"))


def length_band(size: Column) -> Column:
    return F.when(size > 7, "long").when(size > 3, "middle").otherwise("short")


def number_band(nb: Column) -> Column:
    return F.when(nb <= 3, "rare").when(nb <= 30, "some").otherwise("many")


def miss_profile(candidates: DataFrame, gold_counts: DataFrame) -> DataFrame:
    """Gold units (surface, nb) missed by the list, by length, by number of occurrences, by both, and in all."""
    kept = gold_counts.join(candidates.select(F.col("luc").alias("surface"), F.lit(1).alias("hit")).distinct(), "surface", "left")
    banded = kept.select(length_band(F.char_length("surface")).alias("length_band"), number_band(F.col("nb")).alias("number_band"), F.col("hit"))
    return banded.cube("length_band", "number_band").agg(F.count("*").alias("gold"), F.count(F.when(F.col("hit").isNull(), 1)).alias("missed"))


def error_profile(errors: DataFrame, spans: DataFrame, roots: DataFrame) -> DataFrame:
    """Invalid candidates by cause: some occurrence lies inside one gold root (composition), or none does (association).

    spans (luc, seg, begin, finish) and roots (seg, begin, finish) meet by segment, with containment as the condition.
    """
    inside = (spans["seg"] == roots["seg"]) & (spans["begin"] >= roots["begin"]) & (spans["finish"] <= roots["finish"])
    composed = spans.join(roots, inside, "left_semi").select("luc", F.lit(1).alias("in_root")).distinct()
    kind = F.when(F.col("in_root").isNotNull(), "composition").otherwise("association").alias("cause")
    return errors.join(composed, "luc", "left").groupBy(kind).agg(F.count("*").alias("n"))


def review_effort(reviewed: DataFrame) -> DataFrame:
    """Counts by status, and precision with the review and without it; needs `valid`."""
    ok, status = F.col("valid").cast("double"), F.col("status")
    count = lambda s: F.count(F.when(status == s, 1)).alias(s)
    asked = F.when(status == "submitted", ok)
    kept = F.when(status != "ignored", ok)
    return reviewed.agg(count("submitted"), count("removed"), count("ignored"), F.round(F.avg(asked), 6).alias("precision_review"), F.round(F.avg(kept), 6).alias("precision_plain"))


def spread(grid: DataFrame, *measures: str) -> DataFrame:
    """Largest minus least value of each measure over a grid of settings."""
    return grid.agg(*[F.round(F.max(m) - F.min(m), 6).alias(f"spread_{m}") for m in measures])


def agreement(labels: DataFrame, a: str, b: str) -> DataFrame:
    """Two annotators' observed and expected agreement over two classes, and kappa."""
    n = F.count("*")
    same = F.avg((F.col(a) == F.col(b)).cast("double"))
    pa, pb = F.avg(F.col(a).cast("double")), F.avg(F.col(b).cast("double"))
    chance = pa * pb + (1 - pa) * (1 - pb)
    return labels.agg(n.alias("n"), F.round(same, 6).alias("observed"), F.round(chance, 6).alias("chance"), F.round((same - chance) / (1 - chance), 6).alias("kappa"))
