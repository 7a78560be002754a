"""The experiments' tables on the given corpora: segments, runs, lists, samples, each staged once a session."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexassoc.operators import baselines, coded, extract, gold, metrics, morphs, organise, planting, prepare, review, segments
from lexassoc.operators.extract import Settings
from lexassoc.plans.oracle import MIN_DF
from lexassoc.sources import readers
from lexassoc.staging import once, scratch

SAMPLE, SEED = 20, "42"
#: Longest run of units that a sample's text is cut into; three rounds join at most eight.
LONGEST = 8


def corpus(spark: SparkSession, root: str, lang: str = "en") -> DataFrame:
    return prepare.drop_repeated_fields(readers.documents(spark, root, lang))


def segments_of(spark: SparkSession, root: str, profile: str = "unspaced", lang: str = "en") -> DataFrame:
    return once(spark, ("segments", root, profile, lang), lambda: segments.detect(corpus(spark, root, lang), profile, lang))


def ruled_segments(spark: SparkSession, root: str) -> DataFrame:
    return once(spark, ("ruled", root), lambda: segments.detect(corpus(spark, root), "unspaced", rules=segments.ENGLISH))


def atom_segments(spark: SparkSession, root: str, atoms: list[str]) -> DataFrame:
    """Segments whose units are letters, or entries of a closed list."""
    def make() -> DataFrame:
        cut = segments.cut_words(segments.clauses(corpus(spark, root).select("text")), segments.DELIMITERS["en"])
        joined = cut.select(F.regexp_replace("piece", " ", "").alias("text"))
        return segments.compact(morphs.with_lexicon(joined, atoms).select("units"))

    return once(spark, ("atoms", root, *atoms), make)


def packed(spark: SparkSession, root: str, key: tuple, segs: DataFrame) -> DataFrame:
    return once(spark, ("packed", root, *key), lambda: coded.packed(segs), **coded.BLOCK)


def shared_first(spark: SparkSession, root: str, key: tuple, segs: DataFrame) -> tuple[DataFrame, DataFrame] | None:
    """What runs over the same segments share: them packed, and the counts before the first round."""
    chunks = packed(spark, root, key, segs)
    try:
        return chunks, once(spark, ("first_counts", root, *key), lambda: coded.first_counts(chunks))
    except coded.TooMany:
        return None


def associations(spark: SparkSession, root: str, profile: str = "unspaced", s: Settings = Settings(), lang: str = "en") -> DataFrame:
    def make() -> DataFrame:
        segs = segments_of(spark, root, profile, lang)
        return extract.associations(segs, s, shared_first(spark, root, (profile, lang), segs))

    return once(spark, ("associations", root, profile, lang, s), make)


def candidates(spark: SparkSession, root: str, profile: str = "unspaced", s: Settings = Settings(), lang: str = "en") -> DataFrame:
    return once(spark, ("candidates", root, profile, lang, s), lambda: organise.derivations(associations(spark, root, profile, s, lang)))


def ranked(spark: SparkSession, root: str, profile: str = "unspaced", s: Settings = Settings(), by: str = "score") -> DataFrame:
    return once(spark, ("ranked", root, profile, s, by), lambda: organise.rank(candidates(spark, root, profile, s), by))


def listed(spark: SparkSession, root: str, profile: str = "unspaced", s: Settings = Settings()) -> DataFrame:
    return once(spark, ("listed", root, profile, s), lambda: organise.components_first(ranked(spark, root, profile, s)))


def sample_docs(spark: SparkSession, root: str, seed: str = SEED, n: int = SAMPLE) -> DataFrame:
    docs = readers.table(spark, root, "documents").filter("lang = 'en'").select("doc_id", "source", "text")
    return once(spark, ("sample", root, seed, n), lambda: prepare.sample_texts(docs, n, seed))


def words_of(docs: DataFrame) -> DataFrame:
    """(doc_id, word) of texts, with repeats."""
    split = F.filter(F.split("clause", " "), lambda w: w != "")
    return segments.clauses(docs.select("doc_id", "text")).select("doc_id", F.explode(split).alias("word"))


def gold_nodes(spark: SparkSession, root: str, seed: str = SEED) -> DataFrame:
    """The sample's words as one-level trees."""
    return once(spark, ("gold", root, seed), lambda: gold.word_trees(words_of(sample_docs(spark, root, seed)).select("word")))


def sample_segments(spark: SparkSession, root: str, seed: str = SEED) -> DataFrame:
    return once(spark, ("sample_segments", root, seed), lambda: segments.detect(sample_docs(spark, root, seed).select("text"), "unspaced"))


def common_words(spark: SparkSession, root: str, min_df: int = MIN_DF) -> DataFrame:
    docs = readers.table(spark, root, "documents").filter("lang = 'en'").filter(prepare.reference_sources())
    return once(spark, ("common", root, min_df), lambda: prepare.common_words(words_of(docs), min_df))


def projected(spark: SparkSession, root: str, s: Settings = Settings(), seed: str = SEED) -> DataFrame:
    return once(spark, ("projected", root, s, seed), lambda: gold.project(listed(spark, root, s=s), sample_segments(spark, root, seed), 2**s.max_rounds))


def reviewed(spark: SparkSession, root: str, s: Settings = Settings(), cascade: str = "direct") -> DataFrame:
    """The projected list after the simulated review, common words ignored, with `valid`."""

    def make() -> DataFrame:
        own, nodes = projected(spark, root, s), gold_nodes(spark, root)
        answers = review.simulate(own, gold.deep(nodes), nodes)
        kept = review.filter_list(own, answers, common_words(spark, root), cascade)
        return metrics.labelled(kept, gold.deep(nodes))

    return once(spark, ("reviewed", root, s, cascade), make)


def variety_of(spark: SparkSession, root: str, **options: object) -> DataFrame:
    segs = segments_of(spark, root)
    return baselines.accessor_variety(segs, chunks=packed(spark, root, ("unspaced", "en"), segs), **options)


def variety(spark: SparkSession, root: str) -> DataFrame:
    return once(spark, ("variety", root), lambda: variety_of(spark, root))


def variety_projected(spark: SparkSession, root: str, seed: str = SEED) -> DataFrame:
    av = variety(spark, root).withColumnRenamed("surface", "luc")
    return once(spark, ("variety_projected", root, seed), lambda: gold.project(av, sample_segments(spark, root, seed), 7))


def kept_corpus(spark: SparkSession, root: str) -> DataFrame:
    """The English corpus for what reads it several times."""
    return once(spark, ("corpus", root), lambda: corpus(spark, root))


def plant_places(spark: SparkSession, root: str) -> DataFrame:
    def make() -> DataFrame:
        reference = readers.table(spark, root, "documents").filter("lang = 'en'").filter(prepare.reference_sources())
        units = planting.planted_units(words_of(reference).select("word"))
        return planting.places(kept_corpus(spark, root), sample_docs(spark, root), units)

    return once(spark, ("places", root), make)


def planted_fields(spark: SparkSession, root: str) -> DataFrame:
    """The English corpus with the planted units."""
    return planting.planted(kept_corpus(spark, root), plant_places(spark, root))


def planted_segments(spark: SparkSession, root: str, profile: str, sample: bool = False) -> DataFrame:
    def make() -> DataFrame:
        own = planted_fields(spark, root)
        own = own.join(F.broadcast(sample_docs(spark, root).select("doc_id")), "doc_id", "left_semi") if sample else own  # 20 rows
        return segments.detect(own, profile)

    return once(spark, ("planted_segments", root, profile, sample), make)


def planted_gold(spark: SparkSession, root: str, profile: str) -> DataFrame:
    """Trees of the units planted in the sample and, unless words are the leaves, of the sample's own words."""
    def make() -> DataFrame:
        units = planting.trees(plant_places(spark, root).filter("sampled").select("k", "words").distinct(), profile == "spaced")
        if profile == "spaced":
            return units
        own = kept_corpus(spark, root).join(F.broadcast(sample_docs(spark, root).select("doc_id")), "doc_id", "left_semi")  # 20 rows
        return units.unionByName(gold.word_trees(words_of(own).select("word")))

    return once(spark, ("planted_gold", root, profile), make)


def planted_candidates(spark: SparkSession, root: str, profile: str, s: Settings = Settings()) -> DataFrame:
    segs = planted_segments(spark, root, profile)
    first = shared_first(spark, root, ("planted", profile), segs)
    kept: list[DataFrame] = []
    with scratch(spark, kept):  # the rounds' couples go once the candidates stand
        kept.append(once(spark, ("planted_candidates", root, profile, s), lambda: organise.derivations(extract.associations(segs, s, first))))
    return kept[0]


def planted_reviewed(spark: SparkSession, root: str, profile: str, *runs: Settings, cascade: str = "direct") -> DataFrame:
    """The projected candidates of all runs (selection, comparison; of the same number of rounds) after the simulated
    review of each, common words ignored, with `valid`."""
    def make() -> DataFrame:
        runs_by = ["selection", "comparison"]
        lists = [planted_candidates(spark, root, profile, s).select(F.lit(s.selection).alias("selection"), F.lit(s.comparison).alias("comparison"), "*") for s in runs]
        own = gold.project(reduce(DataFrame.unionByName, lists), planted_segments(spark, root, profile, True), 2 ** max(s.max_rounds for s in runs))
        nodes = planted_gold(spark, root, profile)
        answers = review.simulate(own.select("luc").distinct(), gold.deep(nodes), nodes)
        return metrics.labelled(review.filter_list(own, answers, common_words(spark, root), cascade, runs_by), gold.deep(nodes))

    return once(spark, ("planted_reviewed", root, profile, cascade, *runs), make)
