import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexassoc.operators import counts, extract, selection
from lexassoc.operators.extract import Settings


TIES = pytest.mark.parametrize("tie", ["left", "right"])


def literal(keys, tie="left"):
    """Which couples of a path fuse, by taking the best one left over again and again."""
    chosen = [False] * len(keys)
    for i in sorted((i for i, k in enumerate(keys) if k is not None), key=lambda i: (-keys[i], i if tie == "left" else -i)):
        if not any(0 <= j < len(keys) and chosen[j] for j in (i - 1, i + 1)):
            chosen[i] = True
    return chosen


def paths(n, seed=3):
    rng = random.Random(seed)
    return [[rng.choice([None, 1.0, 2.0, 3.0, 4.0, 5.0]) for _ in range(rng.randint(0, 14))] for _ in range(n)]


@TIES
def test_numpy_form_equals_the_literal_rule(tie):
    for keys in paths(3000):
        got = selection.chosen_numpy(np.array([np.nan if k is None else k for k in keys], float), tie)
        assert got.tolist() == literal(keys, tie), keys


@TIES
def test_array_form_equals_the_literal_rule(spark, tie):
    rows = [(i, p) for i, p in enumerate(paths(300, 5))]
    df = spark.createDataFrame(rows, "i int, keys array<double>")
    for r in df.select("keys", selection.chosen_of_array(F.col("keys"), tie).alias("c")).collect():
        assert r["c"] == literal(r["keys"], tie)


@TIES
def test_window_form_equals_the_literal_rule(spark, tie):
    rows = [(i, 0, k, x) for i, p in enumerate(paths(300, 6)) for k, x in enumerate(p)]
    df = spark.createDataFrame(rows, "s1 long, s2 long, pos int, key double")
    got = {}
    for r in selection.path_rule(df, tie=tie).collect():
        got.setdefault(r["s1"], {})[r["pos"]] = r["chosen"]
    for i, p in enumerate(paths(300, 6)):
        assert [got[i][k] for k in range(len(p))] == literal(p, tie) if p else i not in got


@pytest.fixture(scope="module")
def segs(spark):
    rng = random.Random(8)
    rows = [("".join(rng.choices("abcd", weights=[5, 3, 2, 1], k=rng.randint(1, 12))), rng.randint(1, 3)) for _ in range(120)]
    df = spark.createDataFrame([(list(t), m) for t, m in rows], "units array<string>, mult long")
    return df.groupBy("units").agg(F.sum("mult").alias("mult")).persist()


def texts(tok):
    out = {}
    for r in tok.orderBy("pos").collect():
        out.setdefault((r["s1"], r["s2"]), []).append((r["unit"], r["morphs"], r["mult"]))
    return out


def test_rounds_keep_text_and_count(segs):
    run = extract.run(segs, Settings(max_rounds=3))
    before = texts(run.tokens[0])
    fused = {r["step"]: r["n"] for r in run.associations.groupBy("step").agg(F.sum("assoc").alias("n")).collect()}
    for n, tok in enumerate(run.tokens[1:], 1):
        after = texts(tok)
        assert {k: "".join(u for u, _, _ in v) for k, v in after.items()} == {k: "".join(u for u, _, _ in v) for k, v in before.items()}
        size = lambda t: sum(m for v in t.values() for _, _, m in v)
        assert size(after) == size(before) - fused.get(n, 0)
        assert all(m <= 2**n and m == len(u) for v in after.values() for u, m, _ in v)
        before = after


def test_marginals_sum_to_all_couples(segs):
    near = counts.neighbours(counts.tokens(segs))
    n = counts.total(counts.couple_counts(near)).first()["n"]
    u = counts.unit_counts(near).agg(F.sum("fx"), F.sum("fy")).first()
    assert n == u[0] == u[1] == counts.couple_counts(near).agg(F.sum("fxy")).first()[0]
    same = counts.couples_of_arrays(segs).groupBy("x", "y").agg(F.sum("mult").alias("fxy"))
    assert same.exceptAll(counts.couple_counts(near)).isEmpty() and counts.couple_counts(near).exceptAll(same).isEmpty()


def test_compacting_changes_nothing(spark, segs):
    raw = segs.select(F.explode(F.expr("array_repeat(units, int(mult))")).alias("units")).withColumn("mult", F.lit(1).cast("long"))
    raw = raw.withColumn("units", F.col("units"))
    a = extract.run(segs, Settings(max_rounds=1)).associations
    whole = raw.groupBy("units").agg(F.sum("mult").alias("mult"))
    b = extract.run(whole, Settings(max_rounds=1)).associations
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_poisson_selects_fewer(segs):
    near = counts.neighbours(counts.tokens(segs))
    stats = counts.statistics(near)
    ps = selection.scored(stats, "ps", "ll").filter("eligible").select("x", "y")
    assert ps.exceptAll(selection.scored(stats, "pmi", "ll").filter("eligible").select("x", "y")).isEmpty()


def test_hapax_rule(spark):
    df = spark.createDataFrame([(["p", "q"], 1), (["a", "b"], 1), (["a", "c"], 1)], "units array<string>, mult long")
    e = extract.eligible_couples(counts.neighbours(counts.tokens(df)), Settings()).filter("eligible")
    assert {(r["x"], r["y"]) for r in e.collect()} == {("a", "b"), ("a", "c")}


def test_delta_gives_the_new_counts(segs):
    tok = counts.tokens(segs)
    after = selection.fuse(extract.one_round(counts.neighbours(tok), Settings()))
    rows = lambda t: counts.neighbours(t).filter("nxt is not null").select(F.col("unit").alias("x"), F.col("nxt").alias("y"), "mult")
    moved = counts.merged(counts.couple_counts(counts.neighbours(tok)), counts.delta(rows(tok), rows(after)))
    want = counts.couple_counts(counts.neighbours(after))
    assert moved.exceptAll(want).isEmpty() and want.exceptAll(moved).isEmpty()


def test_context_blocks_the_weaker_neighbour(spark):
    keys = [(1, 0, 0, 2.0), (1, 0, 1, 5.0), (1, 0, 2, 1.0)]
    df = spark.createDataFrame(keys, "s1 long, s2 long, pos int, key double")
    pick = lambda c: [r["chosen"] for r in selection.path_rule(df, c).orderBy("pos").collect()]
    assert pick(True) == [False, True, False]
    assert pick(False) == [True, False, True]


def test_without_context_fusing_starts_at_the_side_of_ties(spark):
    df = spark.createDataFrame([(1, 0, i, k) for i, k in enumerate([2.0, 5.0, 1.0, 3.0, None, 4.0, 4.0])], "s1 long, s2 long, pos int, key double")
    pick = lambda tie: [r["chosen"] for r in selection.path_rule(df, False, tie).orderBy("pos").collect()]
    assert pick("left") == [True, False, True, False, False, True, False]
    assert pick("right") == [False, True, False, True, False, False, True]
