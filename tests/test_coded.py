import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexassoc import staging
from lexassoc.operators import coded, counts, extract, segments
from lexassoc.operators.extract import Settings
from lexassoc.plans import workloads

ROWS = [("abab", 3), ("abc", 2), ("cab", 1), ("d", 4), ("bcabca", 1), ("aaaaa", 2), ("é", 1), ("éab", 2)]


@pytest.fixture(scope="module")
def segs(spark):
    return spark.createDataFrame([(list(t), m) for t, m in ROWS], "units array<string>, mult long").persist()


SETTINGS = [
    Settings(), Settings(tie="right"), Settings(hapax_rule=False), Settings(max_rounds=4, threshold=None), Settings("ps", "pmi3", marginals="unit"),
    Settings(context=False), Settings(context=False, tie="right"), Settings(max_rounds=1),
]


@pytest.mark.parametrize("s", SETTINGS, ids=str)
def test_coded_rounds_equal_the_rounds_by_rows(segs, s):
    got, want = coded.associations(segs, s), extract.run(segs, s).associations
    assert got.schema == want.schema
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_a_run_leaves_couple_types_only(spark, segs):
    known = staging._FOLDERS.setdefault(spark.sparkContext.applicationId, [])
    before = set(known)
    extract.associations(segs, Settings()).count()
    names = [p.rsplit("/", 1)[1] for p in known if p not in before]
    assert len(names) == 3 and all(n.startswith("lexassoc-fused") for n in names)


def test_rows_take_over_where_tables_do_not_fit(segs, monkeypatch):
    want = extract.associations(segs, Settings())
    monkeypatch.setattr(coded, "MOST_COUPLES", 1)
    with pytest.raises(coded.TooMany):
        coded.associations(segs, Settings())
    got = extract.associations(segs, Settings())
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_no_segments(spark):
    none = spark.createDataFrame([], "units array<string>, mult long")
    assert coded.associations(none, Settings()).isEmpty()


def test_couples_by_square_and_by_sorting_agree(monkeypatch):
    codes = np.random.default_rng(1).integers(0, 9, 500).astype(np.int32)
    a = coded.couples_of(codes)
    monkeypatch.setattr(coded, "_SQUARE", 0)
    b = coded.couples_of(codes)
    assert a[0].tolist() == b[0].tolist()
    for k in (1, 2):
        assert a[k][a[3]].tolist() == b[k][b[3]].tolist() == codes[a[0] + k - 1].tolist()


@pytest.mark.parametrize("profile", segments.PROFILES)
def test_segments_grouped_as_text_are_the_same(spark, profile):
    fields = spark.createDataFrame([("ab the cd  ef. of ab", ), ("ab. x", ), ("", ), (None, ), ("ab of ab the", )], "text string")
    cut = segments.cut_words(segments.clauses(fields), segments.DELIMITERS["en"])
    want = segments.units(cut, profile).filter(F.size("units") > 0).groupBy("units").agg(F.count("*").alias("mult"))
    got = segments.detect(fields, profile)
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_settings_share_packed_segments_and_first_counts(spark, monkeypatch):
    calls = []
    for name in ("packed", "first_counts"):
        monkeypatch.setattr(coded, name, lambda *a, f=getattr(coded, name), n=name: calls.append(n) or f(*a))
    root = "/root/testdata/sf0.001"
    staging.clear(spark)
    for s in (Settings(max_rounds=1), Settings("ps", "pmi3", max_rounds=1)):
        got, want = workloads.associations(spark, root, s=s), extract.run(workloads.segments_of(spark, root), s).associations
        assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
    assert calls == ["packed", "first_counts"]


@pytest.mark.parametrize("marginals", ["positional", "unit"])
def test_statistics_come_without_a_shuffle(segs, marginals):
    chunks = staging.staged(coded.packed(segs), "chunks")
    summed = staging.staged(coded.first_counts(chunks), "summed")
    names = coded.units_of(chunks).to_pylist()
    got = coded._statistics(summed, len(names), marginals)
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()
    columns = ["fxy", "fx", "fy", "n", "nbx", "nby"]
    named = {(names[r["x"] - 1], names[r["y"] - 1]): tuple(r[c] for c in columns) for r in got.collect()}
    want = counts.statistics(counts.neighbours(counts.tokens(segs)), marginals)
    assert named == {(r["x"], r["y"]): tuple(r[c] for c in columns) for r in want.collect()}


@pytest.mark.parametrize("s", [Settings(max_rounds=2, threshold=None), Settings("ps", "pmi3", max_rounds=2, threshold=None, tie="right"), Settings(max_rounds=1), Settings(max_rounds=1, context=False)], ids=str)
def test_a_last_round_of_any_number_of_couples_stays_coded(spark, monkeypatch, s):
    letters = np.random.default_rng(3).integers(0, 3, (60, 12))
    segs = spark.createDataFrame([(["abc"[k] for k in row], i % 4 + 1) for i, row in enumerate(letters)], "units array<string>, mult long").repartition(3)
    want = extract.run(segs, s).associations
    monkeypatch.setattr(coded, "MOST_COUPLES", 9 if s.max_rounds > 1 else 0)
    monkeypatch.setattr(coded, "_CHUNK", 100)
    got = coded.associations(segs, s)
    assert got.filter(F.col("step") == s.max_rounds).count() > (9 if s.max_rounds > 1 else 0)
    assert got.schema == want.schema
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_shuffle_files_of_staged_tables_go_at_once(spark):
    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    files = lambda: {disk.getAllFiles().apply(i).getName() for i in range(disk.getAllFiles().size())}
    before = files()
    kept = staging.staged(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "sums")
    for _ in range(50):
        if left := {f for f in files() - before if f.startswith("shuffle_")}:
            time.sleep(0.1)
    assert not left and kept.count() == 7
