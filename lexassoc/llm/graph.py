"""Connected components of an edge table, by rounds of large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.llm.common import discard, keyed_join, staged


def _stars(edges: DataFrame, n: int) -> DataFrame:
    """One large and one small star over n edges (u, v) with u > v: every node moves to the least one it sees.

    Minima are partial aggregates and return by a join on the node. In the large star hubs are broadcast there, so a hub's
    many edges never meet in one task; in the small one a node has one row a distinct minimum, which are few.
    """
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("_n")).select("u", F.least("u", "m").alias("m"), "_n")
    large = keyed_join(both.filter("v > u"), least, "u", 2 * n).select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u != v").distinct()
    low = large.groupBy("u").agg(F.min("v").alias("m"))
    small = large.join(low, "u").filter("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return small.unionByName(low.withColumnRenamed("m", "v")).filter("u != v").distinct()


def components(edges: DataFrame, name: str = "edges") -> DataFrame:
    """(node, component) for every node with an edge in `edges` (u, v); the component is its least node.

    Null nodes and loops are dropped. Each round is a staged table, so a lost executor costs no earlier round; a round's
    table goes once the next is written. The driver sees a count and a checksum a round.
    """
    now = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    now = staged(now.filter("u is not null and v is not null and u != v").distinct(), name)
    total = F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))
    state = now.agg(F.count("*"), total).first()
    while state[0]:
        last, now = now, staged(_stars(now, state[0]), name)
        discard(last)
        before, state = state, now.agg(F.count("*"), total).first()
        if before == state:
            break
    stars = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return stars.unionByName(stars.select(F.col("component").alias("node"), "component").distinct())
