"""From fields to segments: clauses, delimiter words and expressions, inflexions, positional rules, protection."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexassoc.functions import grammar

#: Function words that delimit segments, by language.
DELIMITERS = {
    "en": "the of and to a in is that it for was on with be by as this are at from".split(),
    "de": "der die und in den von zu das mit sich auf des für ist nicht dem im ein als eine".split(),
    "fr": "de la le et les des en un du une que pour est qui par dans sur au pas avec".split(),
    "es": "de la que el en y los se del las por un no con su una es para al lo".split(),
}

#: Whatever is neither a letter nor a space ends a clause.
CLAUSE_END = r"[^\p{L} ]+"
#: Clauses of Han text: any other script, digits and punctuation end them.
HAN_END = r"[^\p{IsHan}]+"

PROFILES = ("spaced", "unspaced", "inword")


@dataclass(frozen=True)
class Rules:
    """All that cuts clauses into segments. words has (class, rule, words): a word of rule `any` cuts wherever it stands,
    `initial` only at a segment's start, `final` only at its end. Inflexions go without a cut; what a protected entry of
    several words holds is never cut; expressions are named rules of a shallow grammar over words, and of a frame's two
    words both cut and what they enclose stays."""

    words: tuple[tuple[str, str, tuple[str, ...]], ...]
    inflexions: tuple[str, ...] = ()
    protected: tuple[str, ...] = ()
    grammar: tuple[tuple[str, str], ...] = ()
    expressions: tuple[str, ...] = ()
    frames: tuple[tuple[str, str], ...] = ()

    def of(self, rule: str) -> list[str]:
        return [w for _, r, words in self.words if r == rule for w in words]


#: Classes for the given English-like text. Where its invented words have no such class, frequent ones
#: stand in (discourse words, particles, inflexions, numbers, units, times, frames).
ENGLISH = Rules(
    words=(
        ("preposition", "any", ("of", "to", "in", "for", "on", "with", "by", "at", "from")),
        ("adverb", "any", ("only",)),
        ("pronoun", "any", ("it", "this", "he")),
        ("interrogative", "any", ("who", "where")),
        ("conjunction", "any", ("and", "that", "or", "as")),
        ("discourse", "initial", ("then", "than")),
        ("particle", "final", ("ed", "ly")),
        ("tool", "any", ("the", "a", "an", "is", "was", "be", "are")),
    ),
    inflexions=("ing", "es"),
    protected=("of the", "th nd"),
    grammar=(("number", "th|er|ha|re"), ("unit", "nd|en"), ("part", "ti|st"), ("numeric", " (?:<number>)  (?:<unit>) "), ("temporal", " (?:<part>)  (?:sh|wh) ")),
    expressions=("numeric", "temporal"),
    frames=(("ea", "nt"), ("tion", "ble")),
)


def clauses(fields: DataFrame, col: str = "text", end: str = CLAUSE_END) -> DataFrame:
    """One row a clause, in lower case, other columns kept."""
    kept = [c for c in fields.columns if c != col]
    cut = fields.select(*kept, F.explode(F.split(F.lower(col), end)).alias("clause"))
    return cut.filter(F.trim("clause") != "")


def _padded(clause: Column) -> Column:
    """Every word between spaces of its own, so neighbouring words can both be matched."""
    return F.concat(F.lit(" "), F.regexp_replace(clause, " +", "  "), F.lit(" "))


def _any(words: list[str]) -> str:
    return "(?:" + "|".join(sorted(words, key=lambda w: (-len(w), w))) + ")"


def cut_words(df: DataFrame, words: list[str], col: str = "clause") -> DataFrame:
    """Clauses cut at delimiter words, which go: one row a piece (column `piece`)."""
    pieces = _padded(F.col(col)) if not words else F.regexp_replace(_padded(F.col(col)), f" {_any(words)} ", "|")
    kept = [c for c in df.columns if c != col]
    return df.select(*kept, F.explode(F.split(pieces, r"\|")).alias("piece")).filter(F.trim("piece") != "")


def cut_expressions(df: DataFrame, pattern: str, col: str = "clause") -> DataFrame:
    """Clauses with each match of a compiled shallow grammar put out as a cut; frames keep what they enclose."""
    return df.withColumn(col, F.regexp_replace(_padded(F.col(col)), pattern, " | "))


def drop_inflexions(df: DataFrame, suffixes: list[str], col: str = "piece") -> DataFrame:
    """Inflexion tokens deleted without a cut."""
    return df.withColumn(col, F.regexp_replace(F.col(col), f" {_any(suffixes)} ", ""))


def positional_trim(df: DataFrame, initial: list[str] = (), final: list[str] = (), col: str = "piece") -> DataFrame:
    """Removes final-only words at the end and initial-only words at the beginning, as long as there are any."""
    out = F.col(col)
    if initial:
        out = F.regexp_replace(out, f"^(?: *{_any(list(initial))} )+", "")
    if final:
        out = F.regexp_replace(out, f"(?: {_any(list(final))} *)+$", "")
    return df.withColumn(col, out).filter(F.trim(col) != "")


def protect(spans: DataFrame, protecting: DataFrame) -> DataFrame:
    """Delimiter spans (doc_id, clause_no, begin, finish) that don't lie inside a dictionary span of the same clause.

    The containment join is keyed by clause, so it is an equi-join with a range condition, never a cross product.
    """
    d = protecting.select(F.col("doc_id").alias("d_doc"), F.col("clause_no").alias("d_no"), F.col("begin").alias("d_begin"), F.col("finish").alias("d_finish"))
    inside = (spans["doc_id"] == d["d_doc"]) & (spans["clause_no"] == d["d_no"]) & (spans["begin"] >= d["d_begin"]) & (spans["finish"] <= d["d_finish"])
    longer = (d["d_finish"] - d["d_begin"]) > (spans["finish"] - spans["begin"])
    return spans.join(d, inside & longer, "left_anti")


def units(df: DataFrame, profile: str, col: str = "piece") -> DataFrame:
    """Pieces as arrays of units (column `units`): words, or the letters of what stands between delimiters, or of words."""
    words = F.filter(F.split(F.col(col), " +"), lambda w: w != "")
    kept = [c for c in df.columns if c != col]
    if profile == "spaced":
        return df.select(*kept, words.alias("units"))
    if profile == "unspaced":
        return df.select(*kept, F.split(F.regexp_replace(F.col(col), " ", ""), "").alias("units"))
    if profile == "inword":
        return df.select(*kept, F.explode(words).alias("word")).select(*kept, F.split("word", "").alias("units"))
    raise ValueError(profile)


def ruled(fields: DataFrame, rules: Rules = ENGLISH) -> DataFrame:
    """Fields to pieces (other columns kept, `piece`) by all rules: dictionary entries are closed first, then expressions,
    frames and delimiter words cut, inflexions go, and what stands at a piece's edges only there is trimmed."""
    text = _padded(F.col("clause"))
    for entry in rules.protected:
        parts = entry.split(" ")
        text = F.replace(text, F.lit(f" {'  '.join(parts)} "), F.lit(f" {'_'.join(parts)} "))
    if rules.expressions:
        text = F.regexp_replace(text, grammar.compile_rules(dict(rules.grammar), list(rules.expressions)), "|")
    for opening, closing in rules.frames:
        text = F.regexp_replace(text, *grammar.frame(f" {opening} ", f" {closing} "))
    text = F.regexp_replace(text, f" {_any(rules.of('any'))} ", "|")
    if rules.inflexions:
        text = F.regexp_replace(text, f" {_any(list(rules.inflexions))} ", "")
    lined = clauses(fields)
    kept = [c for c in lined.columns if c != "clause"]
    cut = lined.select(*kept, F.explode(F.split(text, r"\|")).alias("piece")).filter(F.trim("piece") != "")
    return positional_trim(cut, rules.of("initial"), rules.of("final")).withColumn("piece", F.replace("piece", F.lit("_"), F.lit(" ")))


def compact(segments: DataFrame) -> DataFrame:
    """Distinct segments with their multiplicity: what follows depends on content and global counts only."""
    return segments.groupBy("units").agg(F.count("*").alias("mult"))


def detect(fields: DataFrame, profile: str, lang: str = "en", words: list[str] | None = None, rules: Rules | None = None) -> DataFrame:
    """Fields to compact segments (units, mult): by all of `rules`, or by delimiter words alone, the language's or `words`."""
    own = fields.select("text")
    cut = ruled(own, rules) if rules else cut_words(clauses(own), DELIMITERS[lang] if words is None else words)
    if profile == "inword":
        return compact(units(cut, profile).filter(F.size("units") > 0))
    between = " " if profile == "spaced" else ""  # texts are grouped and not arrays, which take many bytes a letter
    text = F.trim(F.regexp_replace("piece", " +", between))
    whole = cut.select(text.alias("piece")).filter("piece <> ''").groupBy("piece").agg(F.count("*").alias("mult"))
    return units(whole, profile).select("units", "mult")
