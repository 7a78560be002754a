"""Sources with explicit schemas, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexassoc import schemas


def table(spark: SparkSession, root: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{root}/{name}.parquet")


def documents(spark: SparkSession, root: str, lang: str | None = None) -> DataFrame:
    """Lines of documents as fields: (doc_id, field_no, lang, source, text) without blank ones."""
    docs = table(spark, root, "documents").select("doc_id", "lang", "source", "text")
    if lang:
        docs = docs.filter(F.col("lang") == lang)
    lines = docs.select("doc_id", "lang", "source", F.posexplode(F.split("text", "\n")).alias("field_no", "text"))
    return lines.filter(F.trim("text") != "").select("doc_id", "field_no", "lang", "source", "text")


def conversations(spark: SparkSession, root: str) -> DataFrame:
    """Lines of conversation turns as fields, numbered within the conversation by turn, role and line.

    A number counts the lines of earlier turns and the line's own place, so it repeats in no conversation.
    """
    turns = table(spark, root, "conversations").select(F.col("conv_id").alias("doc_id"), "turn", "role", F.split("text", "\n").alias("lines"))
    before = Window.partitionBy("doc_id").orderBy("turn", "role", "lines").rowsBetween(Window.unboundedPreceding, -1)
    placed = turns.withColumn("skip", F.coalesce(F.sum(F.size("lines")).over(before), F.lit(0)))
    lines = placed.select("doc_id", "role", "skip", F.posexplode("lines").alias("k", "text"))
    number = (F.col("skip") + F.col("k")).cast("int").alias("field_no")
    return lines.filter(F.trim("text") != "").select("doc_id", number, F.lit("en").alias("lang"), F.col("role").alias("source"), "text")


def text_files(spark: SparkSession, path: str, lang: str = "en", source: str = "text") -> DataFrame:
    """Plain text, one field a line, numbered within the file; a file's name hashes to its document's id.

    A file is read as one value and then split, so lines keep their places whatever the partitions are.
    """
    whole = spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.split("value", "\r?\n").alias("lines"))
    lines = whole.select("doc_id", F.posexplode("lines").alias("field_no", "text"))
    return lines.filter(F.trim("text") != "").select("doc_id", "field_no", F.lit(lang).alias("lang"), F.lit(source).alias("source"), "text")


def fields(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """Fields from json, csv or parquet files with the fixed schema."""
    return spark.read.format(kind).options(**({"header": "true"} if kind == "csv" else {})).schema(schemas.FIELDS).load(path)


def word_list(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path).select(F.trim("value").alias("word")).filter("word != ''").distinct()


def delimiters(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(schemas.DELIMITERS).option("header", "true").csv(path)


def write_candidates(df: DataFrame, path: str, kind: str = "parquet", by: str | None = "first_step", mode: str = "overwrite") -> None:
    writer = df.write.mode(mode).format(kind)
    (writer.partitionBy(by) if by else writer).save(path)


def append_round(associations: DataFrame, path: str) -> None:
    """A round's associations as one more partition of a growing table."""
    associations.write.mode("append").partitionBy("step").parquet(path)


def write_bucketed(df: DataFrame, name: str, path: str, by: str, buckets: int = 8) -> DataFrame:
    """A table of files bucketed and sorted by a column, so joins on it need no shuffle; read back through the catalogue."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).option("path", path).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)
