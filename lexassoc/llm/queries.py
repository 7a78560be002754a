"""The queries opN_<name> over whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from lexassoc import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexassoc.llm import bpe, chat_format, fingerprint, langid, license_scan, media_gif, near_dup, packing, quality, secret_scan
from lexassoc.llm.learned import held_out

WORD_BPE = "word_bpe_49k.json"


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(_documents(spark, sf_dir))


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_format.render(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


def op3_media_gif(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_gif.store_texts(_documents(spark, sf_dir))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir).select("doc_id", "text")
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = quality.with_scores(docs, model)
    return scored.select("doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= quality.KEEP_FROM).cast("int").alias("predicted"))


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(_documents(spark, sf_dir), _tokenizer_assets.path(WORD_BPE))


def op6_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.groups(_documents(spark, sf_dir))


def op7_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir)
    return fingerprint.groups(docs, known=fingerprint.compared(docs))


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.spans(_documents(spark, sf_dir))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir)
    seen = langid.with_language(docs.select("doc_id", "text"), *langid.fit(docs.select("doc_id", "text", "lang")))
    return seen.select("doc_id", held_out("doc_id").alias("held_out"), "lang_pred", "score")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_documents(spark, sf_dir), _tokenizer_assets.path(WORD_BPE))


def license_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can express of the licence scan."""
    return op1_license_scan(spark, sf_dir).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")


def media_payloads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can express of the stored media: the payload as it is read back."""
    return op3_media_gif(spark, sf_dir).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256")


def media_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The timed frames, one row each: rows of 64 samples, and how many samples the histogram counts."""
    frames = op3_media_gif(spark, sf_dir).select("doc_id", F.posexplode("frames").alias("frame", "f"))
    counted = F.aggregate("f.histogram", F.lit(0).cast("long"), lambda s, x: s + x)
    return frames.select("doc_id", F.col("frame").cast("long").alias("frame"), "f.start_ms", "f.delay_ms", "f.width", "f.height", counted.alias("samples"), F.element_at("f.histogram", 1).alias("dark"))


def edited_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can express of the fingerprints: the edited texts."""
    return fingerprint.compared(_documents(spark, sf_dir)).select("doc_id", "n_chars", "edited_sha256")


_PAYLOAD = "(SELECT doc_id, coalesce(text, '') AS t, strlen(coalesce(text, '')) AS n FROM documents)"
EXTRA_SQL = {
    "license_base": license_scan.base_oracle(),
    "media_payloads": f"""SELECT doc_id, n AS n_bytes, CAST(strlen(p) AS BIGINT) AS payload_bytes, sha256(p) AS payload_sha256
FROM (SELECT doc_id, n, t || repeat(chr(0), CAST(greatest(1, (n + 63) // 64) * 64 - n AS BIGINT)) AS p FROM {_PAYLOAD})""",
    "media_frames": f"""WITH sized AS (SELECT doc_id, greatest(1, (n + 63) // 64) AS height, greatest(1, (n + 63) // 64) * 64 - n AS pad, t FROM {_PAYLOAD})
SELECT doc_id, CAST(0 AS BIGINT) AS frame, CAST(0 AS BIGINT) AS start_ms, CAST(100 AS BIGINT) AS delay_ms, CAST(64 AS BIGINT) AS width, CAST(height AS BIGINT) AS height, CAST(height * 64 AS BIGINT) AS samples,
  CAST(pad + len(regexp_extract_all(t, '[\\x00-\\x3F]')) AS BIGINT) AS dark FROM sized""",
    "edited_texts": """SELECT doc_id, CAST(length(t) AS BIGINT) AS n_chars, sha256(substr(t, 1, length(t) - length(t) // 2) || substr(nxt, 1, length(t) // 2)) AS edited_sha256
FROM (SELECT doc_id, t, coalesce(lead(t) OVER (ORDER BY doc_id), first_value(t) OVER (ORDER BY doc_id)) AS nxt FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents))""",
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, f in globals().items() if callable(f) and (k.startswith("op") or k in EXTRA_SQL)}


def oracle_sql() -> dict[str, str]:
    return {"op2_chat_format": chat_format.ORACLE, "op6_near_dup": near_dup.ORACLE, "op8_secret_scan": secret_scan.oracle(), **EXTRA_SQL}
