import random

from pyspark.sql import functions as F

from lexassoc.functions import udfs
from lexassoc.operators import organise


def _segments(spark):
    rng = random.Random(4)
    rows = [(list("".join(rng.choices("abcé", k=rng.randint(1, 30)))), rng.randint(1, 5)) for _ in range(200)]
    return spark.createDataFrame(rows, "units array<string>, mult long")


def test_surfaces_counted_in_place_equal_all_runs(spark, monkeypatch):
    seg = _segments(spark)
    runs = organise.ngrams(seg, 8).groupBy("surface").agg(F.sum("mult").alias("n"))
    asked = runs.filter("hash(surface) % 3 = 0").select(F.col("surface").alias("luc")).unionByName(spark.createDataFrame([("zz",), ("abz",), ("a" * 9,)], "luc string"))
    got = organise.surface_counts(asked, seg, 8)
    assert "ngrams" not in str(got) and "MapInArrow" in got._jdf.queryExecution().executedPlan().toString()
    want = asked.join(runs.select(F.col("surface").alias("luc"), F.col("n").alias("nb_surface")), "luc", "left")
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty() and got.count() == asked.count()
    monkeypatch.setattr(organise, "MOST_SURFACES", 1)
    other = organise.surface_counts(asked, seg, 8)
    assert other.exceptAll(want).isEmpty() and want.exceptAll(other).isEmpty()


def test_cells_of_many_couples_at_once(spark):
    df = spark.createDataFrame([([2.0, 0.0], [1.0, 3.0]), ([1.0, 1.0], [1.0, 2.0]), ([], [])], "o array<double>, e array<double>")
    own = df.select(udfs.ll_of_arrays("o", "e").alias("ll"))
    assert "AggregateInPandas" not in own._jdf.queryExecution().executedPlan().toString()
    assert [round(r["ll"], 6) for r in own.collect()] == [2.772589, -1.386294, 0.0]
