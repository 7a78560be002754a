import numpy as np
import pytest
from pyspark.sql import functions as F

from lexassoc.operators import baselines, coded, organise, variety

ROWS = [("abab", 3), ("abc", 2), ("cab", 1), ("d", 4), ("bcabca", 1), ("aaaaaaaaaa", 2), ("é", 1), ("éab", 2), ("abcabcabcabc", 1), ("", 1)]


@pytest.fixture(scope="module")
def segs(spark):
    return spark.createDataFrame([(list(t), m) for t, m in ROWS], "units array<string>, mult long").repartition(3).persist()


@pytest.mark.parametrize("side", ["min", "left", "right"])
@pytest.mark.parametrize("least", [0, 3])
def test_packed_runs_have_the_varieties_of_the_rows(segs, side, least):
    want = baselines._varieties(organise.ngrams(segs, 7)).select("surface", baselines._av(side).alias("av"), "freq").filter(F.col("av") >= least)
    for prune in (False, True):
        got = variety.accessor_variety(coded.packed(segs), 7, least, side, prune)
        assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_no_run_becomes_a_row(segs, monkeypatch):
    monkeypatch.setattr(baselines, "ngrams", None)
    assert baselines.accessor_variety(segs, prune=True).count() > 0


def test_rows_take_over_for_units_of_several_letters(spark):
    own = spark.createDataFrame([(["ab", "c", "ab"], 3), (["a", "bc"], 2)], "units array<string>, mult long")
    with pytest.raises(coded.TooMany):
        variety.accessor_variety(coded.packed(own), 7, 1, "min", False)
    got = baselines.accessor_variety(own, min_av=1)
    assert {r["surface"]: r["freq"] for r in got.collect()}["abc"] == 5


def test_no_segments(spark):
    none = spark.createDataFrame([], "units array<string>, mult long")
    assert baselines.accessor_variety(none).isEmpty() and baselines.accessor_variety(none, prune=True).isEmpty()


def test_windows_end_with_their_segment():
    codes = np.array([1, 2, 0, 3, 0, 0], np.int32)
    assert variety.windows(codes, 2, 4).tolist() == [0x12, 0x20, 0, 0x30, 0, 0]
