"""A global order without a single-partition window."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexassoc.staging import staged

_ROWS = 1 << 33  # monotonically_increasing_id keeps the partition above this bit


def global_rank(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """Adds the rank from 1 in the given total order: range partitions, sorted, with offsets from their counts.

    The ranges are frozen in a staged table before they are counted; the window sees one row a partition.
    """
    dealt = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id())
    placed = staged(dealt, f"ranged-{name}")
    part, row = F.floor(F.col("_at") / _ROWS), F.col("_at") % _ROWS
    sizes = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    skips = sizes.select(F.col("_part"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_skip"))
    ranked = placed.withColumn("_part", part).join(F.broadcast(skips), "_part")  # one row a partition
    return ranked.withColumn(name, (F.col("_skip") + row + 1).cast("long")).drop("_at", "_part", "_skip")
