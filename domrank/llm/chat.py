"""Chat formatting by perspective rotation: every participant of a dialogue is the assistant once.

For each speaker the whole dialogue is rendered with that speaker's turns as assistant turns, all
others as users with a name, and system turns as they are; only the assistant's words and end mark
are trained on. The result has a row per turn and perspective with its text and its place in the
rendered dialogue, so that a dialogue of any length needs no task to hold it whole: places are
sums within ranges of the order, plus the totals of the ranges before.

Defined results: a null role is the speaker ``unknown``; a null text is empty; null ``conv_id``
rows are one dialogue; equal turns are ordered by role and text, null turns come first; a dialogue
of system turns alone has no perspective and no row; an empty table gives no row; further columns
are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

SYSTEM = "system"


def rotate(turns: DataFrame) -> DataFrame:
    """conv_id, perspective, turn, role, name, segment, start, mask_start, mask_end, trained for each
    turn of ``turns(conv_id, turn, role, text)`` in each perspective; offsets in characters."""
    speaker = F.coalesce("role", F.lit("unknown"))
    plain = turns.select("conv_id", "turn", speaker.alias("speaker"), F.coalesce("text", F.lit("")).alias("text"))
    ranged = plain.repartitionByRange("conv_id", "turn", "speaker", F.xxhash64("text")).withColumn("part", F.spark_partition_id())
    ranged = common.materialize(ranged, "chat")
    seats = ranged.where(F.col("speaker") != SYSTEM).select(F.col("conv_id").alias("conv"), F.col("speaker").alias("perspective")).distinct()
    seen = ranged.join(seats, ranged.conv_id.eqNullSafe(seats.conv)).drop("conv")
    own = F.col("speaker") == F.col("perspective")
    role = F.when(F.col("speaker") == SYSTEM, F.lit(SYSTEM)).when(own, F.lit("assistant")).otherwise(F.lit("user"))
    name = F.when((F.col("speaker") != SYSTEM) & ~own, F.col("speaker"))
    head = F.concat(F.lit("<|"), role, F.coalesce(F.concat(F.lit(" name="), name), F.lit("")), F.lit("|>\n"))
    turns_ = seen.select("conv_id", "perspective", "turn", "speaker", "text", "part", role.alias("role"), name.alias("name"), F.concat(head, "text", F.lit("<|end|>\n")).alias("segment"), F.char_length(head).cast("long").alias("head"))
    size = F.char_length("segment").cast("long")
    line = Window.partitionBy("conv_id", "perspective", "part").orderBy(F.col("turn").asc_nulls_first(), "speaker", F.xxhash64("text"), "text").rowsBetween(Window.unboundedPreceding, -1)
    local = turns_.withColumn("size", size).withColumn("within", F.coalesce(F.sum("size").over(line), F.lit(0)))
    totals = turns_.groupBy("conv_id", "perspective", "part").agg(F.sum(size).alias("total"))
    before = Window.partitionBy("conv_id", "perspective").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select(F.col("conv_id").alias("c"), F.col("perspective").alias("p"), F.col("part").alias("q"), F.coalesce(F.sum("total").over(before), F.lit(0)).alias("base"))
    placed = local.join(base, local.conv_id.eqNullSafe(base.c) & (local.perspective == base.p) & (local.part == base.q)).withColumn("start", F.col("base") + F.col("within"))
    trained = F.col("role") == "assistant"
    begin = F.col("start") + F.when(trained, F.col("head")).otherwise(F.lit(0))
    end = F.when(trained, F.col("start") + F.col("size") - 1).otherwise(F.col("start"))  # the line break after the end mark is not trained on
    return placed.select("conv_id", "perspective", "turn", "role", "name", "segment", "start", begin.alias("mask_start"), end.alias("mask_end"), trained.alias("trained"))


def query(spark, sf_dir: str) -> DataFrame:
    return rotate(common.table(spark, sf_dir, "conversations"))


ORACLE = """
WITH t AS (SELECT conv_id, turn, coalesce(role, 'unknown') AS speaker, coalesce(text, '') AS text FROM conversations),
s AS (SELECT DISTINCT conv_id, speaker AS perspective FROM t WHERE speaker <> 'system'),
v AS (
  SELECT t.conv_id, perspective, turn, speaker, text,
    CASE WHEN speaker = 'system' THEN 'system' WHEN speaker = perspective THEN 'assistant' ELSE 'user' END AS role,
    CASE WHEN speaker <> 'system' AND speaker <> perspective THEN speaker END AS name
  FROM t JOIN s ON t.conv_id IS NOT DISTINCT FROM s.conv_id),
h AS (SELECT *, '<|' || role || coalesce(' name=' || name, '') || '|>' || chr(10) AS head FROM v),
g AS (SELECT *, head || text || '<|end|>' || chr(10) AS segment FROM h),
p AS (SELECT *, coalesce(sum(length(segment)) OVER (PARTITION BY conv_id, perspective ORDER BY turn NULLS FIRST, speaker, text
  ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM g)
SELECT conv_id, perspective, turn, role, name, segment, CAST(start AS BIGINT) AS start,
  CAST(start + CASE WHEN role = 'assistant' THEN length(head) ELSE 0 END AS BIGINT) AS mask_start,
  CAST(CASE WHEN role = 'assistant' THEN start + length(segment) - 1 ELSE start END AS BIGINT) AS mask_end,
  role = 'assistant' AS trained
FROM p
"""
