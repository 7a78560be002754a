"""Atomic units: glyphs, closed loanwords by longest match, and spans that a tagger marks."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def loanword_pattern(words: list[str]) -> str:
    """An alternation, longest first, with any other single glyph last: leftmost-longest by construction."""
    return "|".join([*(re.escape(w) for w in sorted(set(words), key=lambda w: (-len(w), w))), r"(?s:.)"])


def with_lexicon(df: DataFrame, words: list[str], col: str = "text", out: str = "units") -> DataFrame:
    """Text as units: a loanword of the list is one unit, every other glyph one of its own."""
    return df.withColumn(out, F.regexp_extract_all(F.col(col), F.lit(loanword_pattern(words)), F.lit(0)))


def merge_spans(units: Column, tags: Column) -> Column:
    """Units with each B, I, I... run as one unit; an I without a B before it begins a span."""

    def add(state: Column, u: Column) -> Column:
        inside = (u["t"] == "I") & (F.size(state["out"]) > 0) & state["open"]
        grown = F.concat(F.slice(state["out"], F.lit(1), F.size(state["out"]) - 1), F.array(F.concat(F.element_at(state["out"], -1), u["u"])))
        out = F.when(inside, grown).otherwise(F.array_append(state["out"], u["u"]))
        return F.struct(out.alias("out"), (u["t"] != "O").alias("open"))

    start = F.struct(F.array().cast("array<string>").alias("out"), F.lit(False).alias("open"))
    paired = F.zip_with(units, tags, lambda u, t: F.struct(u.alias("u"), t.alias("t")))
    return F.aggregate(paired, start, lambda s, u: F.when(F.size(s["out"]) == 0, F.struct(F.array(u["u"]).alias("out"), (u["t"] != "O").alias("open"))).otherwise(add(s, u)), lambda s: s["out"])


def tag_spans(df: DataFrame, tags: str = "tags", key: str = "id") -> DataFrame:
    """(key, begin, finish) of B-I runs of an array of tags."""
    rows = df.select(key, F.posexplode(tags).alias("i", "t"), F.col(tags).alias("all"))
    starts = rows.filter((F.col("t") == "B") | ((F.col("t") == "I") & (F.coalesce(F.get("all", F.col("i") - 1), F.lit("O")) == "O")))
    rest = F.slice("all", F.col("i") + 2, F.size("all"))
    stop = F.coalesce(F.array_position(F.transform(rest, lambda t: t == "I"), F.lit(False)), F.lit(0))
    size = F.when(stop > 0, stop).otherwise(F.size(rest) + 1)
    return starts.select(key, F.col("i").alias("begin"), (F.col("i") + size).cast("int").alias("finish"))
