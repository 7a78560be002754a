"""Structured Streaming: fields to couple counts, sessions of symbols, repeated fields, late rows."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from lexassoc.operators import counts, segments
from lexassoc.staging import new_folder


def couples_per_batch(fields: DataFrame, profile: str, lang: str, store: str) -> Any:
    """A writer that appends each micro-batch's couple counts as one partition (batch) of a table.

    A batch that is run again replaces its own partition, so counts stay exact after a failure.
    """

    def write(batch: DataFrame, number: int) -> None:
        cut = segments.cut_words(segments.clauses(batch.select("text")), segments.DELIMITERS[lang])
        pairs = counts.couples_of_arrays(segments.units(cut, profile).withColumn("mult", F.lit(1).cast("long")))
        pairs.groupBy("x", "y").agg(F.sum("mult").alias("fxy")).write.mode("overwrite").parquet(f"{store}/batch={number}")

    return fields.writeStream.foreachBatch(write)


def stored_couples(spark: SparkSession, store: str) -> DataFrame:
    return spark.read.schema("x string, y string, fxy bigint, batch int").parquet(store).groupBy("x", "y").agg(F.sum("fxy").alias("fxy"))


def windowed_symbols(events: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts of symbols by tumbling or sliding windows; rows behind the watermark are dropped."""
    span = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(span.alias("w"), "event_type").agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    """(user_id, begin, units): symbols of a session in the order of (ts, event_id)."""
    grouped = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e"))
    return grouped.select("user_id", F.col("s.start").alias("begin"), F.transform("e", lambda x: x["event_type"]).alias("units"))


def first_fields(fields: DataFrame, late: str = "1 hour") -> DataFrame:
    """Repeated fields dropped as they arrive; needs a ts column, and forgets texts behind the watermark."""
    return fields.withWatermark("ts", late).dropDuplicatesWithinWatermark(["text"])


class OpenSegment(StatefulProcessor):
    """Keeps each user's last symbol and emits a couple for every one that follows."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", T.StructType().add("unit", T.StringType()))

    def handleInputRows(self, key: Any, rows: Iterator[pd.DataFrame], timerValues: Any) -> Iterator[pd.DataFrame]:
        every = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        last = self.last.get()[0] if self.last.exists() else None
        units = ([last] if last is not None else []) + every["event_type"].tolist()
        self.last.update((units[-1],))
        yield pd.DataFrame({"user_id": key[0], "x": units[:-1], "y": units[1:]})

    def close(self) -> None:
        pass


def running_couples(events: DataFrame) -> DataFrame:
    """(user_id, x, y) of consecutive symbols of a user, across micro-batches."""
    schema = T.StructType().add("user_id", T.LongType()).add("x", T.StringType()).add("y", T.StringType())
    return events.groupBy("user_id").transformWithStateInPandas(OpenSegment(), schema, "Append", "None")


_PROVIDER = "spark.sql.streaming.stateStore.providerClass"
_ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All available input through a stream, as a table of the shared folder; arbitrary state needs the RocksDB store."""
    spark = stream.sparkSession
    base = new_folder(spark, f"stream-{name}")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)
    before = spark.conf.get(_PROVIDER, None)
    spark.conf.set(_PROVIDER, _ROCKS)
    try:
        writer.format("parquet").option("path", f"{base}/out").start().awaitTermination()
    finally:
        spark.conf.unset(_PROVIDER) if before is None else spark.conf.set(_PROVIDER, before)
    return spark.read.schema(stream.schema).parquet(f"{base}/out")
