"""Multi-party perspective rotation: every speaker in turn becomes the assistant, the others named users."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import col, read

# Fixed marks of the rendered format.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>\n"
#: Turns of one block; a conversation of any length is numbered block by block.
BLOCK_TURNS = 256


def rotate(df: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", system: str = "system") -> DataFrame:
    """One row per conversation, perspective and message: how it is rendered, where, and what of it is trained on.

    Perspectives are the distinct roles of a conversation except `system`, whose messages stay system messages; a
    conversation of system messages only has none. Messages are ordered by turn, role and text; `position` counts
    from 0. `start` and `stop` are code points of the whole rendered dialogue, which is the concatenation of
    `rendered` by position. Only the text and end mark of the assistant's messages are trained on: `mask_start` and
    `mask_stop`, -1 for others. A null role is 'unknown', a null text empty, a null turn comes first; null
    conversation ids are one conversation. Repeated rows are repeated messages.
    """
    rows = df.select(
        col(conv).alias("c"), col(turn).alias("t"), F.coalesce(col(role), F.lit("unknown")).alias("r"), F.coalesce(col(text), F.lit("")).alias("x"),
    ).withColumn("b", F.floor(F.col("t") / BLOCK_TURNS))
    speakers = rows.filter(F.col("r") != system).select(F.col("c").alias("c2"), F.col("r").alias("perspective")).distinct()
    seen = rows.join(speakers, F.col("c").eqNullSafe(F.col("c2")))
    as_role = F.when(F.col("r") == system, "system").when(F.col("r") == F.col("perspective"), "assistant").otherwise("user")
    head = F.concat(F.lit(OPEN), as_role, F.when(as_role == "user", F.concat(F.lit(" name="), "r")).otherwise(""), F.lit("\n"))
    shown = seen.withColumn("as_role", as_role).withColumn("head", head).withColumn("rendered", F.concat("head", "x", F.lit(CLOSE))).withColumn("n", F.char_length("rendered").cast("bigint"))
    # Places within a block, then the sums of the blocks before: no window holds a whole long conversation.
    key = ["c", "perspective"]
    block = Window.partitionBy(*key, "b").orderBy("t", "r", "x").rowsBetween(Window.unboundedPreceding, -1)
    place = shown.withColumn("before", F.coalesce(F.sum("n").over(block), F.lit(0))).withColumn("rank", F.count(F.lit(1)).over(block))
    sums = shown.groupBy(*key, "b").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("m"))
    earlier = Window.partitionBy(*key).orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(F.col("c").alias("c3"), F.col("perspective").alias("p3"), F.col("b").alias("b3"), F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("base"), F.coalesce(F.sum("m").over(earlier), F.lit(0)).alias("first"))
    same = F.col("c").eqNullSafe(F.col("c3")) & (F.col("perspective") == F.col("p3")) & F.col("b").eqNullSafe(F.col("b3"))
    done = place.join(offsets, same).withColumn("start", (F.col("base") + F.col("before")).cast("bigint"))
    mine = F.col("as_role") == "assistant"

    def where(c: Column) -> Column:
        return F.when(mine, c).otherwise(F.lit(-1)).cast("bigint")

    return done.select(
        F.col("c").alias(conv), "perspective", (F.col("first") + F.col("rank")).cast("bigint").alias("position"), F.col("t").alias(turn), "as_role", "rendered", "start",
        (F.col("start") + F.col("n")).cast("bigint").alias("stop"), where(F.col("start") + F.char_length("head")).alias("mask_start"), where(F.col("start") + F.col("n") - 1).alias("mask_stop"),
    )


def op8_perspective_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations from the perspective of each of their speakers."""
    return rotate(read(spark, sf_dir, "conversations"))


ORACLE = """
WITH r AS (SELECT conv_id, turn, coalesce(role, 'unknown') AS r, coalesce(text, '') AS x FROM conversations),
s AS (SELECT DISTINCT conv_id, r AS perspective FROM r WHERE r <> 'system'),
j AS (
  SELECT r.*, s.perspective, CASE WHEN r = 'system' THEN 'system' WHEN r = perspective THEN 'assistant' ELSE 'user' END AS as_role
  FROM r JOIN s ON r.conv_id IS NOT DISTINCT FROM s.conv_id),
h AS (SELECT *, '<|im_start|>' || as_role || CASE WHEN as_role = 'user' THEN ' name=' || r ELSE '' END || chr(10) AS head FROM j),
d AS (SELECT *, head || x || '<|im_end|>' || chr(10) AS rendered FROM h),
w AS (
  SELECT *, row_number() OVER o - 1 AS position, coalesce(sum(length(rendered)) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
  FROM d WINDOW o AS (PARTITION BY conv_id, perspective ORDER BY turn NULLS FIRST, r, x))
SELECT conv_id, perspective, position::BIGINT AS position, turn, as_role, rendered, start::BIGINT AS start, (start + length(rendered))::BIGINT AS stop,
  CASE WHEN as_role = 'assistant' THEN (start + length(head))::BIGINT ELSE -1 END AS mask_start,
  CASE WHEN as_role = 'assistant' THEN (start + length(rendered) - 1)::BIGINT ELSE -1 END AS mask_stop
FROM w
"""
