"""The functions that need Python: grouped-aggregate, array and table functions over Arrow or rows."""

from __future__ import annotations

import json

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def ll_of_cells(seen: pd.Series, chance: pd.Series) -> float:
    """Log-likelihood ratio from a group's cells, for checking the column form."""
    o, e = seen.to_numpy(float), chance.to_numpy(float)
    ok = (o > 0) & (e > 0)
    return float(2 * np.sum(o[ok] * np.log(o[ok] / e[ok])))


@F.arrow_udf(T.DoubleType())
def ll_of_arrays(seen: pa.Array, chance: pa.Array) -> pa.Array:
    """The same from arrays of cells, of the same length in a row, for many rows at a time."""
    o, e = (np.asarray(x.flatten(), float) for x in (seen, chance))
    sizes = np.asarray(seen.value_lengths().fill_null(0))
    ok = (o > 0) & (e > 0)
    parts = np.where(ok, o * np.log(np.where(ok, o, 1) / np.where(ok, e, 1)), 0)
    return pa.array(2 * np.bincount(np.repeat(np.arange(len(sizes)), sizes), parts, len(sizes)))


@F.udtf(returnType=T.StructType().add("start", T.IntegerType()).add("size", T.IntegerType()).add("surface", T.StringType()))
class Ngrams:
    """Rows (start, size, surface) for every run of 1..k units of an array."""

    def eval(self, units: list[str], k: int):
        units = units or []
        for i in range(len(units)):
            for n in range(1, min(k, len(units) - i) + 1):
                yield i, n, "".join(units[i : i + n])


_NODE = T.StructType().add("path", T.StringType()).add("depth", T.IntegerType()).add("surface", T.StringType()).add("inner", T.BooleanType())


@F.udtf(returnType=_NODE)
class CandidateTree:
    """Rows (path, depth, surface, inner) for every node of a tree as JSON; a path has 0 for a left and 1 for a right turn."""

    def eval(self, tree: str):
        todo = [("", json.loads(tree))] if tree else []
        while todo:
            path, node = todo.pop()
            yield path, len(path), node["u"], "l" in node
            todo += [(path + turn, node[side]) for turn, side in (("0", "l"), ("1", "r")) if side in node]


def install(spark: SparkSession) -> None:
    spark.udtf.register("ngrams", Ngrams)
    spark.udtf.register("candidate_tree", CandidateTree)
