"""The candidate list: derivations, ranks, components before composites, trees, lexemes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexassoc.plans.ranks import global_rank
from lexassoc.staging import staged


def derivations(associations: DataFrame) -> DataFrame:
    """(luc, left, right, score, couple_freq, nb, n_graphies, first_step): each unit by its most frequent couple.

    A couple of several rounds has its frequencies summed and the first round's score; ties go to the higher score,
    then to the longer left component, then to the left component that sorts last. nb counts the fusions of any couple.
    """
    couples = associations.groupBy("luc", "x", "y").agg(
        F.sum("assoc").alias("couple_freq"), F.min_by("score", "step").alias("score"), F.min("step").alias("first_step")
    )
    best = F.max_by(F.struct("x", "y", "score", "couple_freq"), F.struct("couple_freq", "score", F.char_length("x"), "x")).alias("b")
    own = couples.groupBy("luc").agg(best, F.sum("couple_freq").alias("nb"), F.min("first_step").alias("first_step"))
    return own.select(
        "luc", F.col("b.x").alias("left"), F.col("b.y").alias("right"), F.col("b.score").alias("score"), F.col("b.couple_freq").alias("couple_freq"),
        "nb", F.char_length("luc").alias("n_graphies"), "first_step",
    )


#: Surfaces, and cells of their table of steps, that are sent to all workers.
MOST_SURFACES, MOST_STEPS = 1 << 20, 1 << 25


def _steps(surfaces: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Letters, steps[node, letter] to the next node of the surfaces' trie (0: none; the root is 1) and each node's surface or -1."""
    letters = sorted(set("".join(surfaces)))
    code = {x: i for i, x in enumerate(letters, 1)}
    edges: dict[tuple[int, int], int] = {}
    ends = [-1, -1]
    for k, s in enumerate(surfaces):
        node = 1
        for x in s:
            node = edges.setdefault((node, code[x]), len(ends))
            if node == len(ends):
                ends.append(-1)
        ends[node] = k
    if len(ends) * (len(letters) + 1) > MOST_STEPS:
        raise OverflowError("too many steps")
    steps = np.zeros((len(ends), len(letters) + 1), np.int32)
    if edges:
        at = np.array(list(edges), np.int32)
        steps[at[:, 0], at[:, 1]] = list(edges.values())
    return letters, steps, np.array(ends, np.int32)


def _counted_in_place(surfaces: list[str], segments: DataFrame) -> DataFrame:
    """(luc, nb_surface) of surfaces that occur in segments of one-letter units: every place walks down the trie, all
    places of a batch at once, and only sums leave a partition."""
    longest = max(map(len, surfaces), default=0)
    shared = segments.sparkSession.sparkContext.broadcast((surfaces, *_steps(surfaces)))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, letters, steps, ends = shared.value
        sums = np.zeros(len(names), np.int64)
        for batch in batches:
            units, mults = batch.column(0), batch.column(1).to_numpy()
            sizes = np.asarray(units.value_lengths().fill_null(0))
            own = units.flatten().dictionary_encode()
            if pc.max(pc.utf8_length(own.dictionary)).as_py() not in (None, 1):
                raise ValueError("units of one letter are counted")
            known = pc.index_in(own.dictionary, pa.array(letters, pa.string())).fill_null(-1).to_numpy(zero_copy_only=False) + 1
            owner = np.repeat(np.arange(len(sizes)), sizes)
            codes = np.zeros(len(own) + len(sizes) + longest, np.int32)  # 0 ends a segment, and stands for other letters
            at = np.arange(len(own)) + owner
            codes[at] = known[own.indices.to_numpy()]
            node, times = np.ones(len(at), np.int32), mults[owner]
            for k in range(longest):
                node = steps[node, codes[at + k]]
                alive = node > 0
                node, at, times = node[alive], at[alive], times[alive]
                hit = ends[node]
                whole = hit >= 0
                sums += np.rint(np.bincount(hit[whole], times[whole], len(names))).astype(np.int64)
        seen = np.flatnonzero(sums)
        for i in range(0, len(seen), 1 << 16):
            part = seen[i : i + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array([names[k] for k in part], pa.string()), pa.array(sums[part])], ["luc", "n"])

    found = segments.select("units", F.col("mult").cast("long").alias("mult")).mapInArrow(rows, "luc string, n long")
    return found.groupBy("luc").agg(F.sum("n").alias("nb_surface"))


def surface_counts(candidates: DataFrame, segments: DataFrame, longest: int) -> DataFrame:
    """nb as the number of occurrences of the surface in the first segments (units of one letter).

    Surfaces of at most `longest` letters go to every worker where they fit; else all runs are counted and joined.
    """
    asked = candidates.select("luc").distinct().filter(F.char_length("luc").between(1, longest))
    got = asked.limit(MOST_SURFACES + 1).toArrow().column("luc").to_pylist()
    try:
        if len(got) > MOST_SURFACES:
            raise OverflowError("too many surfaces")
        runs = _counted_in_place(sorted(got), segments)
    except OverflowError:
        runs = ngrams(segments, longest).groupBy(F.col("surface").alias("luc")).agg(F.sum("mult").alias("nb_surface"))
    return candidates.join(runs, "luc", "left")


def ngrams(segments: DataFrame, longest: int, shortest: int = 1) -> DataFrame:
    """(surface, size, mult, before, after, win) of every run of shortest..longest units in every segment.

    before and after are the neighbours, null at an edge; win holds the run's units first. Each place carries its own
    stretch and never the whole segment, so a long segment costs its length and not its square.
    """
    place = lambda i: F.struct(F.when(i > 1, F.get("units", i - 2)).alias("before"), F.slice("units", i, F.lit(longest + 1)).alias("win"))
    places = F.transform(F.sequence(F.lit(1), F.size("units")), place)
    at = segments.filter(F.size("units") > 0).select("mult", F.explode(places).alias("p")).select("mult", "p.before", "p.win")
    most = F.least(F.lit(longest), F.size("win"))
    sized = at.filter(most >= shortest).select("*", F.explode(F.sequence(F.lit(shortest), most)).alias("size"))
    surface = F.array_join(F.slice("win", F.lit(1), F.col("size")), "")
    return sized.select(surface.alias("surface"), "size", "mult", "before", F.get("win", F.col("size")).alias("after"), "win")


def rank(candidates: DataFrame, by: str = "score") -> DataFrame:
    """Adds raw_rank: by score or by frequency, both descending, ties by surface."""
    key = {"score": "score", "frequency": "nb"}[by]
    return global_rank(candidates, [F.col(key).desc(), F.col("luc")], "raw_rank")


def closure(ranked: DataFrame, component_order: str = "left") -> DataFrame:
    """(ancestor, ancestor_rank, node, path): every candidate below a candidate, itself included (path '').

    A path has 0 for a left and 1 for a right turn, or with component_order='score' 0 for the component that is a
    candidate with the better raw rank (the left one if both are the same) and 1 for the other. One self-join a level, staged, until a level is empty; components are
    strictly shorter than their composite, so there is such a level.
    """
    links = ranked.select(F.col("luc").alias("parent"), F.explode(F.array(F.struct(F.col("left").alias("node"), F.lit("0").alias("turn")), F.struct(F.col("right").alias("node"), F.lit("1").alias("turn")))).alias("c"))
    links = links.select("parent", F.col("c.node").alias("child"), F.col("c.turn").alias("turn"))
    links = links.join(ranked.select(F.col("luc").alias("child"), F.col("raw_rank").alias("child_rank")), "child")
    if {"left": False, "score": True}[component_order]:
        mates = Window.partitionBy("parent").orderBy("child_rank", "turn")  # two rows at most
        links = links.withColumn("turn", (F.row_number().over(mates) - 1).cast("string"))
    links = staged(links.select("parent", "child", "turn"), "links")
    level = ranked.select(F.col("luc").alias("ancestor"), F.col("raw_rank").alias("ancestor_rank"), F.col("luc").alias("node"), F.lit("").alias("path"))
    out = level
    while True:
        down = level.join(links, level["node"] == links["parent"]).select("ancestor", "ancestor_rank", F.col("child").alias("node"), F.concat("path", "turn").alias("path"))
        level = staged(down, "closure")
        if level.isEmpty():
            return out
        out = out.unionByName(level)


def components_first(ranked: DataFrame, component_order: str = "left") -> DataFrame:
    """Adds anchor_rank, post_key and rank: components stand just before the first composite that needs them.

    A candidate's anchor is the best-ranked of itself and the candidates above it; within an anchor's tree the order is
    post-order, which is the order of the paths with a 2 appended (0 before 1 before the node itself).
    """
    reach = closure(ranked, component_order)
    first = reach.groupBy(F.col("node").alias("luc")).agg(F.min(F.struct(F.col("ancestor_rank").alias("anchor_rank"), F.concat("path", F.lit("2")).alias("post_key"))).alias("place"))
    placed = ranked.join(first, "luc").withColumns({"anchor_rank": F.col("place.anchor_rank"), "post_key": F.col("place.post_key")}).drop("place")
    return global_rank(placed, [F.col("anchor_rank"), F.col("post_key")], "rank")


def tree_json(candidates: DataFrame) -> DataFrame:
    """(luc, tree): the candidate's whole tree as JSON, {"u": surface, "l": tree, "r": tree}, down to units that are no
    candidates, {"u": surface}.

    Trees are put together from below: each staged pass settles the candidates whose components are settled.
    """
    named = candidates.select("luc", "left", "right")
    todo, done = named, None
    leaf = lambda c: F.to_json(F.struct(F.col(c).alias("u")))
    while True:
        open_ = todo.select(F.col("luc").alias("part"))
        waiting = todo.select("luc", F.explode(F.array("left", "right")).alias("part")).join(open_, "part", "left_semi").select("luc").distinct()
        ready = todo.join(waiting, "luc", "left_anti")
        for side in ("left", "right"):
            known = leaf(side)
            if done is not None:
                ready = ready.join(done.select(F.col("luc").alias(side), F.col("tree").alias(f"{side}_tree")), side, "left")
                known = F.coalesce(f"{side}_tree", known)
            ready = ready.withColumn(f"{side}_json", known)
        own = F.concat(F.regexp_replace(leaf("luc"), r"\}$", ""), F.lit(',"l":'), "left_json", F.lit(',"r":'), "right_json", F.lit("}"))
        level = staged(ready.select("luc", own.alias("tree")), "trees")
        done = level if done is None else done.unionByName(level)
        todo = staged(todo.join(level, "luc", "left_anti"), "open-trees")
        if todo.isEmpty():
            return done


def lexemes(candidates: DataFrame, letters: str, folded: str) -> DataFrame:
    """Candidates grouped by their form after variants are folded: (lexeme, forms, n_forms, nb)."""
    form = F.translate("luc", letters, folded)
    return candidates.groupBy(form.alias("lexeme")).agg(F.array_join(F.array_sort(F.collect_set("luc")), ",").alias("forms"), F.count_distinct("luc").alias("n_forms"), F.sum("nb").alias("nb"))


def top_of_each_length(candidates: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("n_graphies").orderBy(F.col("score").desc(), "luc")
    return candidates.withColumn("nth", F.row_number().over(w)).filter(F.col("nth") <= k)
