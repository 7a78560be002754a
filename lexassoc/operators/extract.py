"""The incremental extraction: rounds of counting, selecting and fusing couples."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.operators import coded, counts, selection
from lexassoc.staging import staged


@dataclass(frozen=True)
class Settings:
    """Parameters of a run; the defaults are the flagship's."""

    selection: str = "pmi"
    comparison: str = "ll"
    threshold: float | None = 0.0
    max_rounds: int = 3
    hapax_rule: bool = True
    marginals: str = "positional"
    context: bool = True
    tie: str = "left"


@dataclass(frozen=True)
class Extraction:
    """What a run gives: one row a fused couple type and round, and the tokens before each round and after the last."""

    associations: DataFrame
    tokens: list[DataFrame]


def eligible_couples(near: DataFrame, s: Settings) -> DataFrame:
    return selection.scored(counts.statistics(near, s.marginals), s.selection, s.comparison, s.threshold, s.hapax_rule)


def one_round(near: DataFrame, s: Settings) -> DataFrame:
    """Tokens with their neighbours (staged, as three branches read them) with `chosen`; scores are frozen for the round."""
    return selection.path_rule(selection.with_keys(near, eligible_couples(near, s).filter("eligible")), s.context, s.tie)


def run(segments: DataFrame, settings: Settings = Settings()) -> Extraction:
    """A fixed number of rounds: each is two staged tables, so plans stay short and a lost executor costs a round.

    What is staged between rounds has the neighbours already: the window that finds them shares the order in which the
    fusion before it leaves the tokens, and no branch of the next round repeats it.
    """
    tok = [staged(counts.neighbours(counts.tokens(segments)), "tokens0")]
    made = []
    for step in range(1, settings.max_rounds + 1):
        chosen = staged(one_round(tok[-1], settings), f"chosen{step}")
        made.append(selection.fusions(chosen, step))
        after = selection.fuse(chosen)
        tok.append(after if step == settings.max_rounds else staged(counts.neighbours(after), f"tokens{step}"))
    empty = tok[0].sparkSession.createDataFrame([], "step int, x string, y string, luc string, assoc bigint, score double")
    associations = reduce(DataFrame.unionByName, made, empty)
    return Extraction(associations.select("step", "x", "y", "luc", F.col("assoc").cast("long").alias("assoc"), "score"), tok)


def associations(segments: DataFrame, settings: Settings = Settings(), first: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """run().associations: over coded segments where units and eligible couples fit every worker, else by run(); first
    has what several runs over the same segments share (coded.associations)."""
    try:
        return coded.associations(segments, settings, first)
    except coded.TooMany:
        return run(segments, settings).associations
