"""What the extraction is compared with: accessor variety, frequent runs, whole segments, one round of bigrams."""

from __future__ import annotations

import contextlib
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexassoc.operators import coded, extract, variety
from lexassoc.operators.organise import ngrams
from lexassoc.staging import staged


def _varieties(runs: DataFrame) -> DataFrame:
    """(surface, size, freq, av_left, av_right): distinct neighbours on each side; each edge occurrence is a fresh one.

    The runs are made once, with a row for either side; two levels of grouping, so a frequent run's neighbours are distinct
    before they meet.
    """
    zero = F.lit(0).cast("long")
    both = F.array(F.struct(F.lit(True).alias("left"), F.col("before").alias("unit")), F.struct(F.lit(False).alias("left"), F.col("after").alias("unit")))
    per = runs.select("surface", "mult", F.explode(both).alias("s")).groupBy("surface", F.col("s.left").alias("left"), F.col("s.unit").alias("unit")).agg(F.sum("mult").alias("n"))

    def variety(here: Column) -> Column:
        return F.count(F.when(here, F.col("unit"))) + F.coalesce(F.sum(F.when(here & F.col("unit").isNull(), F.col("n"))), zero)

    out = per.groupBy("surface").agg(F.sum(F.when(F.col("left"), F.col("n"))).alias("freq"), variety(F.col("left")).alias("av_left"), variety(~F.col("left")).alias("av_right"))
    return out.select("surface", F.char_length("surface").alias("size"), "freq", "av_left", "av_right")


def _av(side: str) -> Column:
    return {"min": F.least("av_left", "av_right"), "left": F.col("av_left"), "right": F.col("av_right")}[side]


def accessor_variety(segments: DataFrame, max_len: int = 7, min_av: int = 3, side: str = "min", prune: bool = False, approx: bool = False, chunks: DataFrame | None = None) -> DataFrame:
    """(surface, av, freq): runs of at most max_len units with at least min_av different neighbours.

    Units of one letter are counted over packed segments (operators/variety.py; chunks, where they are staged already),
    where prune=True leaves a run out once its right side is too small. Others are counted by rows: there prune=True goes
    level by level, as frequency is at least the variety and can't grow with length, so a run is made only if both runs one
    shorter were frequent enough. The result is the same. approx=True counts neighbours by sketches.
    """
    if not approx:
        with contextlib.suppress(coded.TooMany):
            own = staged(coded.packed(segments), "packed", **coded.BLOCK) if chunks is None else chunks
            return variety.accessor_variety(own, max_len, min_av, side, prune)
    if approx:
        runs = ngrams(segments, max_len)
        edge = lambda c: F.coalesce(F.sum(F.when(F.col(c).isNull(), F.col("mult"))), F.lit(0))
        seen = runs.groupBy("surface").agg(
            (F.approx_count_distinct("before") + edge("before")).alias("av_left"), (F.approx_count_distinct("after") + edge("after")).alias("av_right"), F.sum("mult").alias("freq")
        )
        return seen.select("surface", _av(side).alias("av"), "freq").filter(F.col("av") >= min_av)
    if not prune:
        return _varieties(ngrams(segments, max_len)).select("surface", _av(side).alias("av"), "freq").filter(F.col("av") >= min_av)
    found, frequent = [], None
    for size in range(1, max_len + 1):
        grams = ngrams(segments, size, size)
        if frequent is not None:
            head, tail = (F.array_join(F.slice("win", F.lit(k), F.lit(size - 1)), "") for k in (1, 2))
            grams = grams.withColumns({"head": head, "tail": tail})
            for part in ("head", "tail"):
                grams = grams.join(frequent.select(F.col("surface").alias(part)), part, "left_semi")
        level = staged(_varieties(grams).filter(F.col("freq") >= min_av), f"av{size}")
        found.append(level.select("surface", _av(side).alias("av"), "freq").filter(F.col("av") >= min_av))
        frequent = level.select("surface")
    return reduce(DataFrame.unionByName, found)


def rank_order(surface: str = "surface") -> list[Column]:
    """The list's order: by variety, then by frequency, ties by surface."""
    return [F.col("av").desc(), F.col("freq").desc(), F.col(surface)]


def ngram_frequency(segments: DataFrame, max_len: int, min_freq: int = 2) -> DataFrame:
    return ngrams(segments, max_len, 2).groupBy("surface").agg(F.sum("mult").alias("freq")).filter(F.col("freq") >= min_freq)


def segment_frequency(segments: DataFrame) -> DataFrame:
    return segments.select(F.array_join("units", "").alias("surface"), F.size("units").alias("size"), "mult").groupBy("surface", "size").agg(F.sum("mult").alias("freq"))


def bigram_mi(segments: DataFrame) -> DataFrame:
    """One round by PMI alone."""
    return extract.associations(segments, extract.Settings(comparison="pmi", max_rounds=1))


def comparable(candidates: DataFrame, min_nb: int = 3, max_len: int = 7) -> DataFrame:
    """The cut that makes the extraction's list comparable with accessor variety's."""
    return candidates.filter((F.col("nb") >= min_nb) & (F.col("n_graphies") <= max_len))
