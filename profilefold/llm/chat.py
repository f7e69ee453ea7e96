"""Multi-party chat formatting: each participant's perspective of a dialogue, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import table

#: Fixed marks of the rendered form.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>\n"


def _head(role: Column, own: Column) -> Column:
    """What stands before a turn: the perspective's own turns are the assistant's, others are named users."""
    return F.concat(
        F.lit(OPEN),
        F.when(role.eqNullSafe(own), F.lit("assistant")).when(role.eqNullSafe(F.lit("system")), F.lit("system")).otherwise(F.concat(F.lit("user name="), F.coalesce(role, F.lit("unknown")))),
        F.lit("\n"),
    )


def rotate(turns: DataFrame, part_turns: int = 512, most_rows: int = 4096) -> DataFrame:
    """One row for each conversation, participant, part and piece: conv_id, perspective, part, piece, n_turns, n_own, text, mask.

    Participants are the distinct roles but ``system``; a null role speaks as ``unknown``. A system turn stands
    as such in every perspective; a conversation with nobody else has no perspective and gives no row. Parts
    hold turns of ``part_turns`` consecutive numbers (part = turn div part_turns, a null turn is in part -1), so
    that no row grows with a conversation; they follow each other without overlap. A part of more than ``most_rows``
    rows (turns without a number, or repeats of one) goes on in further pieces. Turns stand by number, then
    role, then text; repeated rows stay. ``mask`` lists start:end of the perspective's own texts within ``text``
    (code points, end exclusive, the closing mark included), comma-joined. Null texts are empty.
    """
    clean = turns.select(
        "conv_id", F.col("turn").cast("bigint").alias("turn"), F.coalesce("role", F.lit("unknown")).alias("role"), F.coalesce("text", F.lit("")).alias("text")
    ).withColumn("part", F.coalesce(F.floor(F.col("turn") / part_turns), F.lit(-1)).cast("bigint"))
    people = clean.filter("role <> 'system'").select(F.col("conv_id").alias("_conv"), F.col("role").alias("perspective")).distinct()
    said = Window.partitionBy("conv_id", "part").orderBy("turn", "role", "text")
    clean = clean.withColumn("piece", F.floor((F.row_number().over(said) - 1) / most_rows).cast("bigint"))
    parts = clean.groupBy("conv_id", "part", "piece").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("said"))
    own = F.col("perspective")
    pieces = F.transform(
        "said", lambda t: F.struct(_head(t["role"], own).alias("head"), F.concat(t["text"], F.lit(CLOSE)).alias("body"), (t["role"] == own).alias("mine"))
    )
    start = F.lit(0)
    walked = F.aggregate(
        "pieces",
        F.struct(start.cast("bigint").alias("at"), F.array().cast("array<string>").alias("mask")),
        lambda s, x: F.struct(
            (s["at"] + F.length(x["head"]) + F.length(x["body"])).cast("bigint").alias("at"),
            F.when(x["mine"], F.array_append(s["mask"], F.concat_ws(":", (s["at"] + F.length(x["head"])).cast("string"), (s["at"] + F.length(x["head"]) + F.length(x["body"])).cast("string")))).otherwise(s["mask"]).alias("mask"),
        ),
        lambda s: F.array_join(s["mask"], ","),
    )
    seen = parts.join(people, F.col("conv_id").eqNullSafe(F.col("_conv"))).withColumn("pieces", pieces)
    return seen.select(
        "conv_id", "perspective", "part", "piece", F.size("said").cast("bigint").alias("n_turns"), F.size(F.filter("pieces", lambda x: x["mine"])).cast("bigint").alias("n_own"),
        F.array_join(F.transform("pieces", lambda x: F.concat(x["head"], x["body"])), "").alias("text"), walked.alias("mask"),
    )


def op8_chat_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """rotate() of conversations. Null roles speak as ``unknown``, like a role of that name; null texts are empty; turns without a number stand in part -1."""
    return rotate(table(spark, sf_dir, "conversations"))


def oracle(part_turns: int = 512, most_rows: int = 4096) -> str:
    return f"""
WITH dealt AS (
  SELECT conv_id, turn, coalesce(role, 'unknown') AS role, coalesce(text, '') AS text,
    coalesce(CAST(floor(turn / {part_turns}.0) AS BIGINT), -1) AS part FROM conversations),
clean AS (SELECT *, CAST(floor((row_number() OVER (PARTITION BY conv_id, part ORDER BY turn NULLS FIRST, role, text) - 1) / {most_rows}.0) AS BIGINT) AS piece FROM dealt),
people AS (SELECT DISTINCT conv_id, role AS perspective FROM clean WHERE role <> 'system'),
pieces AS (
  SELECT c.conv_id, perspective, part, piece, turn, role, text, role = perspective AS mine,
    '{OPEN}' || CASE WHEN role = perspective THEN 'assistant' WHEN role = 'system' THEN 'system' ELSE 'user name=' || role END || chr(10) AS head,
    text || '<|im_end|>' || chr(10) AS body
  FROM clean c JOIN people p ON c.conv_id IS NOT DISTINCT FROM p.conv_id),
placed AS (
  SELECT *, sum(length(head) + length(body)) OVER (PARTITION BY conv_id, perspective, part, piece ORDER BY turn NULLS FIRST, role, text ROWS UNBOUNDED PRECEDING) AS stop FROM pieces)
SELECT conv_id, perspective, part, piece, count(*) AS n_turns, count(*) FILTER (mine) AS n_own,
  string_agg(head || body, '' ORDER BY turn NULLS FIRST, role, text) AS text,
  coalesce(string_agg(CAST(CAST(stop - length(body) AS BIGINT) AS VARCHAR) || ':' || CAST(CAST(stop AS BIGINT) AS VARCHAR), ',' ORDER BY stop) FILTER (mine), '') AS mask
FROM placed GROUP BY conv_id, perspective, part, piece"""
