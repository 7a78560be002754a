"""Gold trees, sample texts and the projection of a list on them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexassoc.operators.organise import ngrams


def has_content(compositional: Column, referential: Column) -> Column:
    """Lexical content: not compositional, or referential."""
    return ~compositional | referential


def shallow(nodes: DataFrame) -> DataFrame:
    return nodes.filter("parent_id is null").select("surface").distinct()


def deep(nodes: DataFrame) -> DataFrame:
    """All nodes but leaves, roots included."""
    return nodes.filter(~F.col("is_leaf")).select("surface").distinct()


def word_trees(words: DataFrame) -> DataFrame:
    """One-level trees of words (word) longer than one letter, as nodes: a root over its letters."""
    own = words.filter(F.char_length("word") > 1).distinct().withColumn("tree_id", F.xxhash64("word"))
    root = own.select("tree_id", F.lit(0).alias("node_id"), F.lit(None).cast("int").alias("parent_id"), F.lit(0).alias("ord"), F.col("word").alias("surface"), F.lit(False).alias("is_leaf"))
    leaves = own.select("tree_id", F.posexplode(F.split("word", "")).alias("ord", "surface"))
    return root.unionByName(leaves.select("tree_id", (F.col("ord") + 1).alias("node_id"), F.lit(0).alias("parent_id"), "ord", "surface", F.lit(True).alias("is_leaf")))


def name_trees(names: DataFrame) -> DataFrame:
    """Two-level trees of distinct names (name) of several words, as nodes: a root over its words over their letters."""
    own = names.withColumn("tree_id", F.xxhash64("name"))
    root = own.select("tree_id", F.lit(0).alias("node_id"), F.lit(None).cast("int").alias("parent_id"), F.lit(0).alias("ord"), F.col("name").alias("surface"), F.lit(False).alias("is_leaf"))
    words = own.select("tree_id", F.posexplode(F.split("name", " ")).alias("ord", "surface")).filter("surface <> ''")
    words = words.select("tree_id", ((F.col("ord") + 1) * 1000).alias("node_id"), F.lit(0).alias("parent_id"), "ord", "surface", (F.char_length("surface") < 2).alias("is_leaf"))
    cut = words.filter("not is_leaf").select("tree_id", F.col("node_id").alias("parent_id"), F.posexplode(F.split("surface", "")).alias("ord", "surface"))
    letters = cut.select("tree_id", (F.col("parent_id") + 1 + F.col("ord")).alias("node_id"), "parent_id", "ord", "surface", F.lit(True).alias("is_leaf"))
    return root.unionByName(words).unionByName(letters)


def project(candidates: DataFrame, sample_segments: DataFrame, longest: int, min_repeat: int = 1) -> DataFrame:
    """The candidates that occur as a run of units in the sample's segments, at least min_repeat times.

    The sample has a fixed number of texts; its distinct runs are the small side of the semi-join.
    """
    seen = ngrams(sample_segments, longest).groupBy("surface").agg(F.sum("mult").alias("times")).filter(F.col("times") >= min_repeat)
    return candidates.join(seen.select(F.col("surface").alias("luc")), "luc", "left_semi")


def without_common(gold: DataFrame, words: DataFrame) -> DataFrame:
    """Gold units that aren't in the common-word dictionary, for recalls that ignore its words on both sides."""
    return ignore(gold, words, "surface")


def ignore(candidates: DataFrame, words: DataFrame, col: str = "luc") -> DataFrame:
    """Candidates that aren't in the common-word dictionary."""
    return candidates.join(words.select(F.col("word").alias(col)).distinct(), col, "left_anti")
