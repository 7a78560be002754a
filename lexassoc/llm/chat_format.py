"""Chat formatting with DataFrame functions only: snapshots that prefix longer conversations go before rendering.

Turns are numbered by (turn, role, text), nulls first; exact repeats of a turn count once. A prefix's hash is the xor,
for each of two seeds, of its numbered turns' hashes, so it rolls on by one turn and may be summed over blocks in any
order: a conversation is cut in blocks of BLOCK turn numbers, and only one row a block meets in a conversation's window.
A conversation goes if its hash is another's proper prefix or, of equal ones, if its id isn't the least. Rows with a
null conv_id are one conversation. A conversation is rendered as one row for each BLOCK turns of it (columns part and
first_pos), so a row is bounded however long the conversation is, here as in ORACLE; null roles and texts are empty there.
Very long texts stay whole. Other columns are ignored, so their names can't clash. An empty table gives none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexassoc.llm.common import staged

BLOCK = 256
KEY = ["n", "h1", "h2"]
#: The block of turns without a number: before that of any number.
_NULLS_FIRST = -(1 << 62)


def _turn_hash(seed: int) -> Column:
    return F.xxhash64(F.lit(seed), "pos", F.col("role").isNull(), "role", F.col("text").isNull(), "text")


def numbered(turns: DataFrame) -> DataFrame:
    """Distinct turns with their place from 1 and the hashes of the prefix that ends there."""
    own = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    own = own.distinct().withColumn("block", F.coalesce(F.floor(F.col("turn") / BLOCK), F.lit(_NULLS_FIRST)))
    before = Window.partitionBy("conv_id").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    inside = Window.partitionBy("conv_id", "block").orderBy("turn", "role", "text")
    sizes = own.groupBy("conv_id", "block").agg(F.count("*").alias("size"))
    sizes = sizes.withColumn("skip", F.coalesce(F.sum("size").over(before), F.lit(0))).drop("size")
    placed = _same(own, sizes, ["conv_id", "block"]).withColumn("pos", F.col("skip") + F.row_number().over(inside)).drop("skip")
    placed = placed.withColumns({"t1": _turn_hash(1), "t2": _turn_hash(2)})
    so_far = inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    whole = placed.groupBy("conv_id", "block").agg(F.bit_xor("t1").alias("x1"), F.bit_xor("t2").alias("x2"))
    whole = whole.withColumns({f"x{k}": F.coalesce(F.bit_xor(f"x{k}").over(before), F.lit(0)) for k in (1, 2)})
    joined = _same(placed, whole, ["conv_id", "block"])
    return joined.select("conv_id", "block", "pos", "role", "text", *[F.col(f"x{k}").bitwiseXOR(F.bit_xor(f"t{k}").over(so_far)).alias(f"h{k}") for k in (1, 2)])


def _same(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """An equi-join in which nulls match; the right side's keys go."""
    right = right.withColumnsRenamed({c: f"_{c}" for c in on})
    match = F.lit(True)
    for c in on:
        match = match & left[c].eqNullSafe(right[f"_{c}"])
    return left.join(right, match, how).drop(*[f"_{c}" for c in on])


def maximal(steps: DataFrame) -> DataFrame:
    """(conv_id, n, copies): conversations that no longer one begins with, once each."""
    ends = steps.groupBy("conv_id").agg(F.max_by(F.struct("h1", "h2"), "pos").alias("h"), F.max("pos").alias("n"))
    ends = ends.select("conv_id", "n", "h.h1", "h.h2")
    once = ends.groupBy(*KEY).agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("copies"))
    # prefixes shared by many conversations become one row before they move
    longest = _same(steps.select("conv_id", "pos", "h1", "h2"), ends.select("conv_id", F.col("n").alias("last")), ["conv_id"])
    proper = longest.filter("pos < last").select(F.col("pos").alias("n"), "h1", "h2").distinct()
    return once.join(proper, KEY, "left_anti").select("conv_id", "n", "copies")


def render(turns: DataFrame) -> DataFrame:
    """One row for each BLOCK turns of a maximal conversation: place, number of turns, the text in chat markup."""
    steps = staged(numbered(turns), "turns")
    kept = _same(steps, maximal(steps), ["conv_id"])
    row = F.concat(F.lit("<|im_start|>"), F.coalesce("role", F.lit("")), F.lit("\n"), F.coalesce("text", F.lit("")), F.lit("<|im_end|>\n"))
    grouped = kept.groupBy("conv_id", F.floor((F.col("pos") - 1) / BLOCK).alias("part")).agg(
        F.max("n").alias("n_turns"), F.max("copies").alias("n_copies"), F.min("pos").alias("first_pos"), F.sort_array(F.collect_list(F.struct("pos", row.alias("row")))).alias("rows")
    )
    return grouped.select("conv_id", "part", "first_pos", F.size("rows").cast("long").alias("block_turns"), "n_turns", "n_copies", F.concat_ws("", F.transform("rows", lambda r: r["row"])).alias("rendered"))


ORACLE = f"""
WITH own AS (SELECT DISTINCT conv_id, turn, role, text FROM conversations),
placed AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS pos FROM own),
convs AS (SELECT conv_id, count(*) AS n, list(struct_pack(r := role, t := text) ORDER BY pos) AS turns FROM placed GROUP BY conv_id),
once AS (SELECT turns, n, min(conv_id) AS conv_id, count(*) AS copies FROM convs GROUP BY turns, n),
heads AS (SELECT DISTINCT list_slice(c.turns, 1, k.pos) AS turns FROM convs c JOIN placed k ON k.conv_id = c.conv_id AND k.pos < c.n),
kept AS (SELECT conv_id, n, copies FROM once WHERE NOT EXISTS (SELECT 1 FROM heads WHERE heads.turns = once.turns))
SELECT p.conv_id, CAST((pos - 1) // {BLOCK} AS BIGINT) AS part, min(pos) AS first_pos, count(*) AS block_turns, CAST(max(n) AS BIGINT) AS n_turns, CAST(max(copies) AS BIGINT) AS n_copies,
  string_agg('<|im_start|>' || coalesce(role, '') || chr(10) || coalesce(text, '') || '<|im_end|>' || chr(10), '' ORDER BY pos) AS rendered
FROM placed p JOIN kept k ON k.conv_id IS NOT DISTINCT FROM p.conv_id GROUP BY p.conv_id, (pos - 1) // {BLOCK}
"""
