import math

import pytest
from pyspark.sql import functions as F

from lexassoc.functions import measures, sqlapi, udfs

TABLES = [(10, 20, 30, 100), (1, 1, 1, 2), (5, 5, 5, 5), (2, 40, 50, 1000), (3, 10, 30, 100), (1, 7, 9, 63)]


def by_hand(a, left, right, n):
    e = left * right / n
    cells = [(a, e), (left - a, left * (n - right) / n), (right - a, (n - left) * right / n), (n - left - right + a, (n - left) * (n - right) / n)]
    ll = 2 * sum(o * math.log(o / x) for o, x in cells if o > 0 and x > 0)
    return {
        "pmi": math.log(a / e),
        "ll": ll,
        "ps": a * (math.log(a) - math.log(e) - 1) / math.log(n) if n > 1 else None,
        "pmi3": math.log(n * a**3 / (left * right)),
    }


@pytest.fixture(scope="module")
def table(spark):
    return spark.createDataFrame(TABLES, "a long, l long, r long, n long")


def test_measures_match_hand_values(spark, table):
    args = [F.col(c) for c in "alrn"]
    rows = table.select("*", *[measures.get(m)(*args).alias(m) for m in measures.names()]).collect()
    sqlapi.install(spark)
    by_sql = table.select("a", "l", "r", "n", *[F.expr(f"assoc_{m}(a, l, r, n)").alias(m) for m in ("pmi", "ll", "ps", "pmi3")]).collect()
    for r, s in zip(rows, by_sql, strict=True):
        for name, value in by_hand(r["a"], r["l"], r["r"], r["n"]).items():
            assert r[name] == pytest.approx(value, abs=1e-9)
            assert s[name] == pytest.approx(value, abs=1e-9)
        assert r["ll"] >= -1e-9
        assert (r["ps"] > 0) == (r["pmi"] > 1)


def test_selection_is_exact_at_the_border(table):
    args = [F.col(c) for c in "alrn"]
    got = {(r["a"], r["n"]): r["ok"] for r in table.select("*", measures.above("pmi", 0.0, *args).alias("ok")).collect()}
    assert got[3, 100] is False and got[1, 63] is False and got[10, 100] is True
    assert table.filter(measures.above("pmi", None, *args)).count() == len(TABLES)
    big = table.sparkSession.createDataFrame([(3 * 10**9, 10**10, 3 * 10**12, 10**13)], "a long, l long, r long, n long")
    assert big.select(measures.above("pmi", 0.0, *args).alias("ok")).first()["ok"] is False


def test_poisson_needs_more_than_one_couple(spark):
    one = spark.createDataFrame([(1, 1, 1, 1)], "a long, l long, r long, n long")
    args = [F.col(c) for c in "alrn"]
    assert one.select(measures.poisson(*args).alias("x")).first()["x"] is None
    assert one.select(measures.above("ps", 0.0, *args).alias("ok")).first()["ok"] is False


def test_grouped_function_agrees(spark):
    cells = spark.createDataFrame([(1, 10.0, 6.0), (1, 10.0, 14.0), (1, 20.0, 24.0), (1, 60.0, 56.0), (2, 0.0, 1.0)], "k int, o double, e double")
    got = {r["k"]: r["x"] for r in cells.groupBy("k").agg(udfs.ll_of_cells("o", "e").alias("x")).collect()}
    assert got[1] == pytest.approx(by_hand(10, 20, 30, 100)["ll"]) and got[2] == 0


def test_a_registered_measure_can_be_used(table):
    measures.register("dice", lambda a, left, right, n: 2 * a / (left + right), 0.1)
    assert measures.THRESHOLDS["dice"] == 0.1
    assert table.filter(measures.above("dice", 0.3, *[F.col(c) for c in "alrn"])).count() >= 1
