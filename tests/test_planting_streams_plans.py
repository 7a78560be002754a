"""Planted gold, streams over several files, staged tables, and plans that must keep their shape."""

import re

import pytest
from pyspark.sql import functions as F

from lexassoc import staging
from lexassoc.functions import grammar
from lexassoc.operators import extract, gold, organise, planting, segments
from lexassoc.operators.extract import Settings
from lexassoc.plans import workloads as w
from lexassoc.sources import readers
from lexassoc.streaming import ingest

ROOT = "/root/testdata/sf0.001"


def test_unit_trees_have_depth(spark):
    at = spark.createDataFrame([(0, ["ab", "cd"]), (1, ["ef", "gh", "ij"]), (2, ["kl", "mn", "op", "qr"])], "k int, words array<string>")
    surfaces = lambda df: {r["surface"] for r in df.collect()}
    for spaced in (True, False):
        nodes = planting.trees(at, spaced)
        assert surfaces(gold.shallow(nodes)) == {"abcd", "efghij", "klmnopqr"}
        inner = {"abcd", "efghij", "klmnopqr", "efgh", "klmn", "opqr"}
        assert surfaces(gold.deep(nodes)) == inner | (set() if spaced else {"ab", "cd", "ef", "gh", "ij", "kl", "mn", "op", "qr"})
        parents = {(r["tree_id"], r["node_id"]) for r in nodes.collect()}
        assert all(r["parent_id"] is None or (r["tree_id"], r["parent_id"]) in parents for r in nodes.collect()) and len(parents) == nodes.count()


def test_units_are_planted_as_often_as_they_should(spark):
    words = spark.createDataFrame([(f"{a}{b}{c}",) for a in "abcdefg" for b in "hijklmn" for c in "opqrs"], "word string")
    units = planting.planted_units(words, 10)
    fields = spark.createDataFrame([(d, n, "en", "s", f"first second {d} {n}") for d in range(60) for n in range(8)], "doc_id long, field_no int, lang string, source string, text string")
    at = planting.places(fields, fields.filter("doc_id < 5"), units, 10).persist()
    counted = {r["k"]: r["n"] for r in at.groupBy("k").agg(F.count("*").alias("n")).collect()}
    assert counted == {k: (1, 2, 3, 10, 100)[k % 5] for k in range(10)}
    assert all(r["sampled"] == (r["doc_id"] < 5) for r in at.collect())
    texts = [r["text"] for r in planting.planted(fields, at).collect()]
    assert len(texts) == 480 and sum(len(t.split()) > 4 for t in texts) == sum(counted.values()) and all(t.startswith("first ") for t in texts)


def test_rules_cut_as_they_should(spark):
    f = spark.createDataFrame([("then big of the dog, th nd cat ed ly; ea far out nt by er en home ing old then",)], "text string")
    got = [" ".join(r["piece"].split()) for r in segments.ruled(f).collect()]
    # "of the" and "th nd" stand in the dictionary, so no rule touches them; "then" goes at a start only
    assert got == ["big of the dog", "th nd cat", "far out", "home old then"]


def test_long_frames_are_cut(spark):
    inner = "花" * 40
    pattern, put = grammar.frame("从", "开始")
    row = spark.createDataFrame([(f"他从{inner}开始走",)], "t string").select(F.regexp_replace("t", pattern, put).alias("t")).first()
    assert row["t"] == f"他|{inner}|走"


def test_deep_trees_are_whole(spark):
    chain = [("abcdefghijklmnopqrst"[: k + 2], "abcdefghijklmnopqrst"[: k + 1], "abcdefghijklmnopqrst"[k + 1], 1.0) for k in range(19)]
    tree = {r["luc"]: r["tree"] for r in organise.tree_json(spark.createDataFrame(chain, "luc string, left string, right string, score double")).collect()}
    assert tree["ab"] == '{"u":"ab","l":{"u":"a"},"r":{"u":"b"}}' and tree["abcdefghijklmnopqrst"].count('"l":') == 19


def test_text_files_keep_line_numbers_in_any_partitioning(spark, tmp_path):
    for k in range(9):
        (tmp_path / f"{k}.txt").write_text("one\n\nthree é\r\n" * 3, "utf-8")
    got = readers.text_files(spark, str(tmp_path)).repartition(4).collect()
    assert len({r["doc_id"] for r in got}) == 9 and sorted(r["field_no"] for r in got) == sorted([0, 2, 3, 5, 6, 8] * 9)


def test_batches_merge_and_a_batch_run_again_replaces_itself(spark, tmp_path):
    rows = [(1, 0, "en", "s", "cat dog cat"), (2, 0, "en", "s", "cat dog"), (3, 0, "en", "s", "dog cat")]
    store = f"file://{tmp_path}/store"
    fields = spark.createDataFrame(rows, "doc_id long, field_no int, lang string, source string, text string")
    path = f"file://{tmp_path}/in"
    for k in (1, 2, 3):
        fields.filter(F.col("doc_id") == k).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(fields.schema).option("maxFilesPerTrigger", 1).parquet(path)
    for state in ("a", "b"):  # from the start again: the same batches replace what is there
        ingest.couples_per_batch(stream, "spaced", "en", store).option("checkpointLocation", f"file://{tmp_path}/{state}").trigger(availableNow=True).start().awaitTermination()
    got = {(r["x"], r["y"]): r["fxy"] for r in ingest.stored_couples(spark, store).collect()}
    assert got == {("cat", "dog"): 2, ("dog", "cat"): 2} and len(list((tmp_path / "store").iterdir())) == 3


def test_a_table_that_is_written_anew_is_read_anew(spark, tmp_path):
    path = f"file://{tmp_path}/tables"
    for n in (3, 5):
        spark.range(n).write.mode("overwrite").parquet(f"{path}/t.parquet")
        got = staging.once(spark, ("count", path), lambda: readers.table(spark, path, "t"))
        assert got.count() == n


def test_scratch_removes_what_it_need_not_keep(spark):
    keep = []
    with staging.scratch(spark, keep):
        lost = staging.staged(spark.range(3).toDF("x"), "lost")
        keep.append(staging.staged(lost.select((F.col("x") + 1).alias("x")), "kept"))
    assert keep[0].count() == 3
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist|FILE_NOT_EXIST"):
        spark.read.parquet(lost._staged_at).count()


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark):
    scan = _plan(readers.documents(spark, ROOT, "en"))
    assert "EqualTo(lang,en)" in scan and "n_chars" not in scan
    seg = w.segments_of(spark, ROOT)
    near = staging.staged(extract.counts.neighbours(extract.counts.tokens(seg)), "near")
    one = _plan(extract.one_round(near, Settings()))
    assert "CartesianProduct" not in one and not re.search("Python|Pandas|Arrow(?!ToRow)", one)
    assert one.count("BroadcastNestedLoopJoin") <= 1  # the one row that holds the number of couples
    assert "Window" not in _plan(extract.eligible_couples(near, Settings()))
    assert "SinglePartition" not in _plan(organise.derivations(w.associations(spark, ROOT)))
