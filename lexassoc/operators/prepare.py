"""Corpus preparation: repeated fields, variants, splits, dictionaries, samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def drop_repeated_fields(fields: DataFrame, scope: str = "corpus") -> DataFrame:
    """The first field, by (doc_id, field_no), of those with the same text, in the corpus or within a document.

    The minimum is a partial aggregate, so a menu line that a third of all pages repeat moves once a partition.
    """
    keys = ["text"] if scope == "corpus" else ["doc_id", "text"]
    first = F.min(F.struct("doc_id", "field_no", "lang", "source")).alias("first")
    if scope != "corpus":
        first = F.min(F.struct("field_no", "lang", "source")).alias("first")
    kept = fields.groupBy(*keys).agg(first)
    doc = F.col("first.doc_id") if scope == "corpus" else F.col("doc_id")
    return kept.select(doc.alias("doc_id"), F.col("first.field_no").alias("field_no"), F.col("first.lang").alias("lang"), F.col("first.source").alias("source"), "text")


def fold_variants(df: DataFrame, mapping: dict[str, str], col: str = "text") -> DataFrame:
    """Variants replaced by their canonical form: single letters by one translate, longer ones word by word."""
    single = {a: b for a, b in mapping.items() if len(a) == 1 and len(b) == 1}
    longer = {a: b for a, b in mapping.items() if a not in single}
    text = F.translate(F.lower(col), "".join(single), "".join(single.values()))
    if longer:
        table = F.create_map(*[F.lit(x) for pair in longer.items() for x in pair])
        text = F.array_join(F.transform(F.split(text, " "), lambda w: F.coalesce(table[w], w)), " ")
    return df.withColumn(col, text)


#: Accented letters of the given languages and what they fold to.
ACCENTS = dict(zip("àâäáãéèêëíîïóôöúùûüçñ", "aaaaaeeeeiiiooouuuucn", strict=True))


def split_corpus(df: DataFrame, reference: Column) -> tuple[DataFrame, DataFrame]:
    """(reference, evaluation); the predicate reaches the scan of either."""
    return df.filter(reference), df.filter(~F.coalesce(reference, F.lit(False)))


def reference_sources() -> Column:
    return F.col("source").isin("src0", "src1", "src2", "src3")


def common_words(words: DataFrame, min_df: int) -> DataFrame:
    """(word, df): words of at least min_df documents; in: (doc_id, word)."""
    pairs = words.distinct()
    return pairs.groupBy("word").agg(F.count("*").alias("df")).filter(F.col("df") >= min_df)


def sample_texts(docs: DataFrame, n: int = 20, seed: str = "42") -> DataFrame:
    """n documents in the order of md5(seed + id), which other engines can reproduce; ties go to the smaller id."""
    mark = F.md5(F.concat(F.lit(seed), F.col("doc_id").cast("string")))
    return docs.orderBy(mark, "doc_id").limit(n)
