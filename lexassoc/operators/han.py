"""Segments of Han text: script ends, expressions, frames, words, inflexions, with dictionary words protected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.functions import grammar
from lexassoc.operators.segments import HAN_END, _any

#: Small lists of the delimiter classes for Han text.
WORDS = ["的", "也", "都", "很", "对", "而且", "但", "谁"]
INITIAL = ["目前", "由"]
FINAL = ["啊", "吧"]
INFLEXIONS = ["了", "过", "着"]


def detect(df: DataFrame, protected: list[str] = (), col: str = "text", words: list[str] = WORDS, initial: list[str] = INITIAL, final: list[str] = FINAL, inflexions: list[str] = INFLEXIONS) -> DataFrame:
    """Rows of df, one a segment (column `segment`).

    Dictionary words come first in one alternation, so a delimiter inside one is never matched on its own: the match
    consumes the word and gives it back unchanged. Initial and final words go at a segment's edges, again and again.
    """
    kept = [c for c in df.columns if c != col]
    clause = df.select(*kept, F.explode(F.split(F.col(col), HAN_END)).alias("segment"))
    guard = f"({_any(list(protected))})|" if protected else "(?!)()|"
    text = F.regexp_replace("segment", guard + grammar.compile_rules(grammar.HAN_RULES, ["numeric", "temporal"]), "$1|")
    text = F.regexp_replace(text, r"\|(?=[^|])(?<=.)", "|") if protected else text
    if protected:  # the bar after a protected word goes again
        text = F.regexp_replace(text, f"({_any(list(protected))})\\|", "$1")
    for opening, closing in grammar.HAN_FRAMES:
        text = F.regexp_replace(text, *grammar.frame(opening, closing))
    text = F.regexp_replace(text, guard + _any(list(words)), "$1|")
    if protected:
        text = F.regexp_replace(text, f"({_any(list(protected))})\\|", "$1")
    text = F.regexp_replace(text, guard + _any(list(inflexions)), "$1")
    cut = clause.select(*kept, F.explode(F.split(text, r"\|")).alias("segment"))
    trimmed = F.regexp_replace(F.regexp_replace("segment", f"^{_any(list(initial))}+", ""), f"{_any(list(final))}+$", "")
    return cut.withColumn("segment", trimmed).filter("segment != ''")
