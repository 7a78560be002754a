"""From documents to packed training sequences: five stages, each over all that its predecessor kept.

STAGES has (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame. All but the last return
the columns of documents, and further columns that docs may have, whatever their names. run() writes each stage's rows to
the shared folder, reads them back for the next, and removes what a stage staged on its way. In every stage texts of any
length are read whole, and an empty table gives an empty one.
"""

from __future__ import annotations

from collections.abc import Callable

from lexassoc import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexassoc.llm import langid, near_dup, packing, quality, secret_scan
from lexassoc.llm.common import fresh, scratch, staged

WORD_BPE = "word_bpe_49k.json"

#: Ids of dropped copies are broadcast up to this many bytes; beyond, that join shuffles.
BROADCAST_BYTES = 64 << 20


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that the quality network, learned from labels, scores below its threshold.

    Null and empty texts get the score of an empty text; equal texts and repeated rows go or stay together; without
    labels nothing goes.
    """
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.keep_good(docs, model)


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents in which no language can be told: those without a letter, or with a score below the bound.

    Null and empty texts have no letter; repeated rows go or stay together; a null lang is learned from by none.
    """
    return langid.keep_known(docs, *langid.fit(docs))


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the least id of each near-duplicate group.

    A row that repeats an id and its text is dropped. Rows that share an id but not the text, and rows without an id,
    are documents of their own: where there are any, all rows are linked by their place in the order of (id, text), null
    ids last, so rows without an id go only where they are near copies. Null texts and those without words are near no
    other and stay.
    """
    if docs.groupBy("doc_id").agg(F.count("*").alias("n")).filter("n > 1 or doc_id is null").isEmpty():
        return _without_copies(docs, "doc_id")
    known = docs.filter("doc_id is not null").dropDuplicates(["doc_id", "text"])
    rows = known.unionByName(docs.filter("doc_id is null")).orderBy(F.col("doc_id").asc_nulls_last(), "text")
    place = fresh(docs.columns, "_place")
    return _without_copies(staged(rows.withColumn(place, F.monotonically_increasing_id()), "placed"), place).drop(place)


def _without_copies(docs: DataFrame, key: str) -> DataFrame:
    seen = near_dup.groups(docs.select(F.col(key).alias("id"), "text"), id_col="id")
    copies = staged(seen.filter(~F.col("kept")).select("id").distinct(), "copies")
    small = copies.count() * 16 <= BROADCAST_BYTES
    return docs.join(F.broadcast(copies) if small else copies, docs[key] == copies["id"], "left_anti")


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Puts each secret's kind in its place, and the length of the text in n_chars; no row goes.

    Null and empty texts stay as they are; repeated rows are changed alike.
    """
    return secret_scan.redact(docs).withColumn("n_chars", F.char_length("text").cast(dict(docs.dtypes)["n_chars"]))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their places in sequences of at most 2048 ids.

    Null and empty texts are one piece of the closing id; repeated rows are packed each.
    """
    return packing.pack(docs, _tokenizer_assets.path(WORD_BPE))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", good_quality),
    ("language", known_language),
    ("near_dedup", one_of_each),
    ("secrets", without_secrets),
    ("packing", packed),
]

#: Learned models and signatures aren't SQL; tests/llm compares the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        kept: list[DataFrame] = []
        with scratch(spark, kept):
            kept.append(docs := staged(stage(spark, docs, sf_dir), name))
    return STAGES[-1][1](spark, docs, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
