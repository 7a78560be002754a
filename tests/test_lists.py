import random

import pytest
from pyspark.sql import functions as F

from lexassoc.operators import baselines, gold, metrics, organise, review

ASSOC = "step int, x string, y string, luc string, assoc long, score double"


def test_two_routes_keep_the_most_frequent(spark):
    rows = [(2, "ab", "c", "abc", 2, 1.0), (2, "a", "bc", "abc", 1, 9.0), (1, "a", "b", "ab", 5, 3.0), (3, "ab", "c", "abc", 1, 0.5)]
    got = {r["luc"]: r for r in organise.derivations(spark.createDataFrame(rows, ASSOC)).collect()}
    assert (got["abc"]["left"], got["abc"]["couple_freq"], got["abc"]["score"], got["abc"]["nb"]) == ("ab", 3, 1.0, 4)


def literal_order(cands, component_order="left"):
    """Components moved in front of the first composite, one after another."""
    rank = sorted(cands, key=lambda c: (-cands[c][2], c))
    out, done = [], set()

    def put(c):
        if c in cands and c not in done:
            done.add(c)
            parts = cands[c][:2] if component_order == "left" else sorted((p for p in cands[c][:2] if p in cands), key=rank.index)
            for p in parts:
                put(p)
            out.append(c)

    for c in rank:
        put(c)
    return out


@pytest.fixture(scope="module")
def listed(spark):
    rng = random.Random(4)
    cands = {}
    while len(cands) < 60:
        s = "".join(rng.choices("abc", k=rng.randint(2, 6)))
        k = rng.randint(1, len(s) - 1)
        cands.setdefault(s, (s[:k], s[k:], float(rng.randint(1, 30))))
    rows = [(c, a, b, s, 1, 1, len(c), 1) for c, (a, b, s) in cands.items()]
    df = spark.createDataFrame(rows, "luc string, left string, right string, score double, couple_freq long, nb long, n_graphies int, first_step int")
    return cands, organise.components_first(organise.rank(df)).persist()


def test_components_come_first(listed):
    cands, df = listed
    got = [r["luc"] for r in df.orderBy("rank").collect()]
    assert got == literal_order(cands)
    assert [r["rank"] for r in df.orderBy("rank").collect()] == list(range(1, len(cands) + 1))


def test_better_ranked_components_come_first(spark, listed):
    cands, df = listed
    own = organise.components_first(df.drop("anchor_rank", "post_key", "rank"), "score")
    assert [r["luc"] for r in own.orderBy("rank").collect()] == literal_order(cands, "score")
    rows = [("abcd", "ab", "cd", 1), ("cd", "c", "d", 2), ("ab", "a", "b", 3)]
    small = spark.createDataFrame(rows, "luc string, left string, right string, raw_rank long")
    order = lambda how: [r["luc"] for r in organise.components_first(small, how).orderBy("rank").collect()]
    assert order("left") == ["ab", "cd", "abcd"] and order("score") == ["cd", "ab", "abcd"]


@pytest.mark.parametrize("cascade", ["direct", "transitive"])
def test_review_equals_the_sequential_one(spark, listed, cascade):
    cands, df = listed
    rng = random.Random(9)
    answers = {c: (rng.random() < 0.4, rng.random() < 0.3) for c in cands}
    ignored = {c for c in cands if rng.random() < 0.1}
    status, struck = {}, set()
    for c in literal_order(cands):
        if any(p in struck for p in cands[c][:2]):
            status[c] = "removed"
            if cascade == "transitive":
                struck.add(c)
        elif c in ignored:
            status[c] = "ignored"
        else:
            status[c] = "submitted"
            if answers[c] == (False, False):
                struck.add(c)
    a = spark.createDataFrame([(c, *q) for c, q in answers.items()], "luc string, q1 boolean, q2 boolean")
    words = spark.createDataFrame([(c,) for c in ignored] or [("zzz",)], "word string")
    got = {r["luc"]: r["status"] for r in review.filter_list(df, a, words, cascade).collect()}
    assert got == status


def test_several_lists_are_reviewed_each_by_itself(spark):
    rows = [("p", "ab", "a", "b"), ("p", "abc", "ab", "c"), ("q", "abc", "a", "bc"), ("q", "bc", "b", "c")]
    lists = spark.createDataFrame(rows, "k string, luc string, left string, right string")
    answers = spark.createDataFrame([("ab", False, False), ("abc", False, False), ("bc", True, True)], "luc string, q1 boolean, q2 boolean")
    got = {(r["k"], r["luc"]): r["status"] for r in review.filter_list(lists, answers, lists=["k"]).collect()}
    assert got == {("p", "ab"): "submitted", ("p", "abc"): "removed", ("q", "abc"): "submitted", ("q", "bc"): "submitted"}


def test_live_session_skips_what_was_struck(spark):
    rows = [("ab", "a", "b", 1), ("abc", "ab", "c", 2), ("de", "d", "e", 3)]
    s = review.Session(spark.createDataFrame(rows, "luc string, left string, right string, rank long"))
    assert s.next(1) == ["ab"]
    s.answer([("ab", False, False)])
    assert s.next(5) == ["de"]


NODES = [
    (1, 0, None, "abcd", False), (1, 1, 0, "ab", False), (1, 2, 0, "cd", False), (1, 3, 1, "a", True), (1, 4, 1, "b", True), (1, 5, 2, "c", True), (1, 6, 2, "d", True),
    (2, 0, None, "wxyz", False), (2, 1, 0, "w", True), (2, 2, 0, "x", True), (2, 3, 0, "y", True), (2, 4, 0, "z", True),
    (3, 0, None, "efgtu", False), (3, 1, 0, "efg", True), (3, 2, 0, "tu", False), (3, 3, 2, "t", True), (3, 4, 2, "u", True),
    (4, 0, None, "mnh", False), (4, 1, 0, "mn", False), (4, 2, 0, "h", True), (4, 3, 1, "m", True), (4, 4, 1, "n", True),
]


def test_gold_sets_and_content(spark):
    nodes = spark.createDataFrame(NODES, "tree_id long, node_id int, parent_id int, surface string, is_leaf boolean")
    assert gold.shallow(nodes).count() == 4 and gold.deep(nodes).count() == 8
    assert gold.shallow(nodes).exceptAll(gold.deep(nodes)).isEmpty()
    cells = spark.createDataFrame([(True, True), (True, False), (False, True), (False, False)], "c boolean, r boolean")
    assert [r["x"] for r in cells.select(gold.has_content(F.col("c"), F.col("r")).alias("x")).collect()] == [True, False, True, True]


def test_projection_and_repeats(spark):
    sample = spark.createDataFrame([(list("abcab"), 1), (list("xy"), 2)], "units array<string>, mult long")
    cands = spark.createDataFrame([("ab",), ("bca",), ("xy",), ("zz",)], "luc string")
    names = lambda d: sorted(r["luc"] for r in d.collect())
    assert names(gold.project(cands, sample, 4)) == ["ab", "bca", "xy"]
    assert names(gold.project(cands, sample, 4, min_repeat=2)) == ["ab", "xy"]


def brute_variety(segs, most):
    seen = {}
    for k, s in enumerate(segs):
        for i in range(len(s)):
            for n in range(1, min(most, len(s) - i) + 1):
                a, b, f = seen.setdefault(s[i : i + n], (set(), set(), [0]))
                a.add(s[i - 1] if i else ("edge", k, i))
                b.add(s[i + n] if i + n < len(s) else ("edge", k, i))
                f[0] += 1
    return {g: (len(a), len(b), f[0]) for g, (a, b, f) in seen.items()}


def test_accessor_variety_and_its_pruned_form(spark):
    rng = random.Random(2)
    texts = ["".join(rng.choices("ab c".replace(" ", ""), k=rng.randint(1, 9))) for _ in range(60)]
    segs = spark.createDataFrame([(list(t),) for t in texts], "units array<string>").groupBy("units").agg(F.count("*").alias("mult"))
    want = brute_variety(texts, 5)
    for side, pick in (("min", lambda v: min(v[:2])), ("left", lambda v: v[0]), ("right", lambda v: v[1])):
        keep = {g: (pick(v), v[2]) for g, v in want.items() if pick(v) >= 3}
        for prune in (False, True):
            got = {r["surface"]: (r["av"], r["freq"]) for r in baselines.accessor_variety(segs, 5, 3, side, prune).collect()}
            assert got == keep
    assert all(av <= f for av, f in keep.values())


def test_measures_of_a_list(spark):
    rows = [(f"c{i}", i + 1, i % 3 == 0) for i in range(30)]
    own = spark.createDataFrame(rows, "luc string, rank long, valid boolean")
    at = {r["at_rank"]: r["precision"] for r in metrics.precision_at(own, [3, 30], ["rank"]).collect()}
    assert at == {3: 0.333333, 30: 0.333333}
    g = spark.createDataFrame([("c0",), ("c1",), ("zz",)], "surface string")
    curve = metrics.decile_curve(own, ["rank"], "score", g).orderBy("decile").collect()
    assert len(curve) == 10 and curve[-1]["precision"] == metrics.precision(own).first()["precision"]
    recalls = [r["recall"] for r in curve]
    assert recalls == sorted(recalls) and recalls[-1] == round(10 / 3, 6)
    assert [r["recall"] for r in metrics.precision_at(own, [1, 30], ["rank"], g).orderBy("at_rank").collect()] == [0.333333, 3.333333]
    assert metrics.recall(own, g).first()["recall"] == 0.666667
    o = metrics.overlap(own.filter("rank <= 1"), own.filter("rank <= 2"), g).first()
    assert (o["common"], o["only_a"], o["only_b"]) == (1, 0, 1)


def test_empty_list(spark):
    none = spark.createDataFrame([], ASSOC)
    assert organise.derivations(none).isEmpty()
