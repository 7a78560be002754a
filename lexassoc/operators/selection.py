"""Which couples fuse in a round, and the fusion.

Among eligible couples of a segment the best fuses and blocks its neighbours, then the best of the rest, and so on; ties
go to the left. That greedy choice has a closed form: from a couple, count how many steps leftwards and rightwards
lead over couples of ever higher rank; it is chosen exactly if both counts are even. So each segment needs one ordered
pass and no iteration, and segments are independent of one another. With tie='right' ties go to the right instead.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexassoc.functions import measures
from lexassoc.operators import counts


def scored(stats: DataFrame, selection: str = "pmi", comparison: str = "ll", threshold: float | None = 0.0, hapax_rule: bool = True) -> DataFrame:
    """Statistics with `sel` and `cmp` scores and whether the couple is eligible."""
    args = [F.col(c) for c in ("fxy", "fx", "fy", "n")]
    eligible = measures.above(selection, threshold, *args)
    if hapax_rule:
        eligible = eligible & ((F.col("nbx") != 1) | (F.col("nby") != 1))
    score = lambda name: F.round(measures.get(name)(*args), measures.SCALE)
    out = stats.withColumns({"sel": score(selection), "cmp": score(comparison)})
    return out.withColumn("eligible", eligible & F.col("cmp").isNotNull())


def _ties_left(tie: str) -> bool:
    return {"left": True, "right": False}[tie]


def with_keys(near: DataFrame, eligible: DataFrame) -> DataFrame:
    """Tokens with the score of the couple that they begin, null where it isn't eligible.

    The side of the scores has one row a couple type; Spark broadcasts it where it is small and splits hot couples.
    """
    keys = eligible.select(F.col("x").alias("unit"), F.col("y").alias("nxt"), F.col("cmp").alias("key"))
    return near.join(keys, ["unit", "nxt"], "left")


def path_rule(keyed: DataFrame, context: bool = True, tie: str = "left") -> DataFrame:
    """Adds `chosen` to tokens (s1, s2, pos, key): whether the couple from here to the next token fuses.

    context=False is the ablation that fuses eligible couples from the side of ties on, whatever their neighbours score.
    """
    w = counts.segment_window()
    back = Window.partitionBy(*counts.SEGMENT).orderBy(F.col("pos").desc())
    step = keyed.withColumn("i", F.row_number().over(w))
    here = F.col("key").isNotNull()
    before, after = F.lag("key").over(w), F.lead("key").over(w)
    if context:
        left, right = before > F.col("key"), after > F.col("key")
    else:
        left, right = F.lit(False), F.lit(False)
    if _ties_left(tie):
        left = left | (before == F.col("key") if context else before.isNotNull())
    else:
        right = right | (after == F.col("key") if context else after.isNotNull())
    step = step.withColumns({"up_left": here & F.coalesce(left, F.lit(False)), "up_right": here & F.coalesce(right, F.lit(False))})
    begun = F.max(F.when(~F.col("up_left"), F.col("i"))).over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    ended = F.min(F.when(~F.col("up_right"), F.col("i"))).over(back.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    step = step.withColumns({"l_steps": F.col("i") - begun, "r_steps": ended - F.col("i")})
    even = lambda c: F.col(c) % 2 == 0
    return step.withColumn("chosen", here & even("l_steps") & even("r_steps")).drop("i", "up_left", "up_right", "l_steps", "r_steps")


def fuse(chosen: DataFrame) -> DataFrame:
    """Tokens after the round; positions keep gaps, only their order counts."""
    w = counts.segment_window()
    moved = chosen.withColumns({"gone": F.coalesce(F.lag("chosen").over(w), F.lit(False)), "more": F.lead("morphs").over(w)})
    unit = F.when(F.col("chosen"), F.concat("unit", "nxt")).otherwise(F.col("unit"))
    size = F.when(F.col("chosen"), F.col("morphs") + F.col("more")).otherwise(F.col("morphs"))
    return moved.filter(~F.col("gone")).select("s1", "s2", "pos", unit.alias("unit"), size.alias("morphs"), "mult")


def fusions(chosen: DataFrame, step: int) -> DataFrame:
    """One row a fused couple type: (step, x, y, luc, assoc, score)."""
    made = chosen.filter("chosen").groupBy(F.col("unit").alias("x"), F.col("nxt").alias("y")).agg(F.sum("mult").alias("assoc"), F.max("key").alias("score"))
    return made.select(F.lit(step).alias("step"), "x", "y", F.concat("x", "y").alias("luc"), "assoc", "score")


def chosen_of_array(keys: Column, tie: str = "left") -> Column:
    """The path rule on an array of scores (null: not eligible), as booleans; no shuffle and no window."""

    def runs(a: Column, better) -> Column:
        def add(state: Column, x: Column) -> Column:
            up = state["last"].isNotNull() & x.isNotNull() & F.coalesce(better(state["last"], x), F.lit(False))
            n = F.when(up, state["n"] + 1).otherwise(F.lit(0))
            return F.struct(x.alias("last"), n.alias("n"), F.array_append(state["out"], n).alias("out"))

        start = F.struct(F.lit(None).cast("double").alias("last"), F.lit(0).alias("n"), F.array().cast("array<int>").alias("out"))
        return F.aggregate(a, start, add, lambda s: s["out"])

    beyond, from_equal = (lambda last, x: last > x), (lambda last, x: last >= x)
    to_left, to_right = (from_equal, beyond) if _ties_left(tie) else (beyond, from_equal)
    left = runs(keys, to_left)
    right = F.reverse(runs(F.reverse(keys), to_right))
    both = F.zip_with(left, right, lambda a, b: (a % 2 == 0) & (b % 2 == 0))
    return F.zip_with(both, keys, lambda ok, k: ok & k.isNotNull())


def chosen_numpy(keys: np.ndarray, tie: str = "left", context: bool = True) -> np.ndarray:
    """The path rule on one array of scores (nan: not eligible), for Arrow functions; context as in path_rule."""
    n = len(keys)
    here = ~np.isnan(keys)
    at = np.arange(n)
    left, right = np.zeros(n, bool), np.zeros(n, bool)
    with np.errstate(invalid="ignore"):
        to_left, to_right = (np.greater_equal, np.greater) if _ties_left(tie) else (np.greater, np.greater_equal)
        both = here[1:] & here[:-1]
        left[1:] = both & (to_left(keys[:-1], keys[1:]) if context else _ties_left(tie))
        right[:-1] = both & (to_right(keys[1:], keys[:-1]) if context else not _ties_left(tie))
    begun = np.maximum.accumulate(np.where(left, -1, at)) if n else at
    ended = np.minimum.accumulate(np.where(right, n, at)[::-1])[::-1] if n else at
    return here & ((at - begun) % 2 == 0) & ((ended - at) % 2 == 0)


def with_chosen_arrow(arrays: DataFrame, keys: str = "keys", tie: str = "left") -> DataFrame:
    """arrays (any columns, and `keys`, an array of scores) with `chosen`, an array of booleans, by the rule in numpy."""
    out = arrays.withColumn("chosen", F.array().cast("array<boolean>"))
    place = arrays.columns.index(keys)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = batch.column(place)
            flat = col.flatten().cast(pa.float64())
            held = np.asarray(flat.fill_null(np.nan))
            ends = np.concatenate([[0], np.cumsum(np.asarray(col.value_lengths().fill_null(0)))])
            own = [chosen_numpy(held[a:b], tie) for a, b in zip(ends.tolist(), ends[1:].tolist(), strict=False)]
            chosen = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.zeros(0, bool), *own])))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], chosen], names)

    names = out.columns
    return out.mapInArrow(rows, out.schema)
