"""The reviewer's answers and what they remove."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.staging import staged


def simulate(ranked: DataFrame, deep: DataFrame, nodes: DataFrame, part: str = "node") -> DataFrame:
    """(luc, q1, q2): has lexical content (is a deep gold unit); is part of one (any tree node, or inside a root).

    Spark broadcasts the gold tables where they are small, as those of a fixed sample of texts are. For the test inside a
    root, roots are cut into all their parts, so it is an equi-join and no list meets another row by row.
    """
    own = ranked.select("luc")
    yes = deep.select(F.col("surface").alias("luc"), F.lit(True).alias("q1")).distinct()
    if part == "node":
        inside = nodes.select(F.col("surface").alias("luc"))
    else:
        roots = nodes.filter("parent_id is null").select("surface").distinct()
        starts = roots.select("surface", F.explode(F.sequence(F.lit(1), F.char_length("surface"))).alias("i"))
        sized = starts.select("surface", "i", F.explode(F.sequence(F.lit(1), F.char_length("surface") - F.col("i") + 1)).alias("n"))
        inside = sized.select(F.substring("surface", F.col("i"), F.col("n")).alias("luc"))
    answered = own.join(yes, "luc", "left").join(inside.distinct().withColumn("q2", F.lit(True)), "luc", "left")
    return answered.select("luc", F.coalesce("q1", F.lit(False)).alias("q1"), F.coalesce("q2", F.lit(False)).alias("q2"))


def filter_list(ranked: DataFrame, answers: DataFrame, ignored: DataFrame | None = None, cascade: str = "direct", lists: Sequence[str] = ()) -> DataFrame:
    """Adds status: submitted, removed or ignored, with the answers.

    A submitted candidate answered no/no removes the later candidates that have it as a component ('transitive': at any
    depth). Components precede composites, so what is decided level by level of the trees equals the sequential review.
    Ignored words are never asked and remove nothing. Several lists are reviewed at once, each by itself, where `lists`
    names the columns that tell them apart; answers (one row a unit) hold for all of them.
    """
    key = [*lists, "luc"]
    state = ranked.join(answers, "luc", "left").withColumns({"q1": F.coalesce("q1", F.lit(False)), "q2": F.coalesce("q2", F.lit(False))})
    if ignored is not None:
        state = state.join(ignored.select(F.col("word").alias("luc"), F.lit(True).alias("skip")).distinct(), "luc", "left")
    else:
        state = state.withColumn("skip", F.lit(False))
    state = staged(state.withColumn("skip", F.coalesce("skip", F.lit(False))), "answers")
    part = [*lists, "part"]
    as_parts = lambda df: df.select(*lists, F.col("luc").alias("part"))
    parts = state.select(*key, F.explode(F.array("left", "right")).alias("part")).distinct()
    parts = staged(parts.join(as_parts(state), part, "left_semi"), "parts")
    todo, done = state.select(*key, "q1", "q2", "skip"), []
    while True:  # components are shorter than their composites, so every pass settles some
        # ready: no component is still undecided
        waiting = parts.join(as_parts(todo), part, "left_semi").select(*key).distinct()
        ready = todo.join(waiting, key, "left_anti")
        bad = as_parts(reduce(DataFrame.unionByName, done).filter("strikes")) if done else None
        hit = parts.join(bad, part, "left_semi").select(*key, F.lit(True).alias("hit")).distinct() if bad is not None else None
        level = ready.join(hit, key, "left") if hit is not None else ready.withColumn("hit", F.lit(False))
        level = level.withColumn("hit", F.coalesce("hit", F.lit(False)))
        asked = ~F.col("hit") & ~F.col("skip")
        strikes = asked & ~F.col("q1") & ~F.col("q2")
        if cascade == "transitive":
            strikes = strikes | F.col("hit")
        level = staged(level.select(*key, F.when(F.col("hit"), "removed").when(F.col("skip"), "ignored").otherwise("submitted").alias("status"), strikes.alias("strikes")), "level")
        done.append(level)
        todo = staged(todo.join(level, key, "left_anti"), "todo")
        if todo.isEmpty():
            break
    return state.drop("skip").join(reduce(DataFrame.unionByName, done).select(*key, "status"), key)


def off(ranked: DataFrame) -> DataFrame:
    """The list without a review: all is submitted."""
    return ranked.withColumn("status", F.lit("submitted"))


class Session:
    """A live review: pages of the list in its order, with answers applied before the next page."""

    def __init__(self, ranked: DataFrame):
        self.ranked = ranked.select("luc", "left", "right", "rank")
        self.at = 0
        self.struck: set[str] = set()

    def next(self, k: int) -> list[str]:
        """The next k candidates that no earlier answer has removed; the driver holds one page at a time."""
        page: list[str] = []
        while len(page) < k:
            rows = self.ranked.filter(F.col("rank") > self.at).orderBy("rank").limit(k).collect()
            if not rows:
                break
            for r in rows:
                self.at = r["rank"]
                if r["left"] not in self.struck and r["right"] not in self.struck:
                    page.append(r["luc"])
                if len(page) == k:
                    break
        return page

    def answer(self, answers: list[tuple[str, bool, bool]]) -> None:
        self.struck |= {luc for luc, q1, q2 in answers if not q1 and not q2}
