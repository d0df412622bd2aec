"""Perspective rotation of multi-party dialogues, in DataFrame functions only.

For every participant of a conversation the whole dialogue is rendered once: that participant's turns as assistant, turns
of others as named users, system turns as system. The result is one row per participant and turn with the rendered
segment, its character offsets in the rendered dialogue, and the span that the loss mask covers: the participant's own text
and its end mark. Segments in order of ``position``, joined without a separator, are the dialogue; ``assemble`` does so.

Offsets are sums over blocks of turns first and inside a block then, so that one conversation with a large share of all
rows is no single task.

Cases: a null or blank role is the participant ``unknown``; a null text is empty; rows with a null conversation form one
conversation; null turns come first; turns that tie are ordered by role and text, and repeated rows each give a segment;
control marks inside texts and names are broken up; a conversation of system turns alone gives no rows; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK = 256


def rotate(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    said = turns.select(
        F.col(conv).alias("conv_id"),
        F.col(turn).cast("long").alias("turn"),
        F.coalesce(F.nullif(F.trim(F.replace(F.col(role).cast("string"), F.lit("<|"), F.lit("< |"))), F.lit("")), F.lit("unknown")).alias("speaker"),
        F.replace(F.coalesce(F.col(text).cast("string"), F.lit("")), F.lit("<|"), F.lit("< |")).alias("text"),
    )
    people = said.where(F.lower("speaker") != "system").select(F.col("conv_id").alias("c"), F.col("speaker").alias("perspective")).distinct()
    own = F.col("speaker") == F.col("perspective")
    head = F.when(own, "<|assistant|>\n").when(F.lower("speaker") == "system", "<|system|>\n").otherwise(F.concat(F.lit("<|user name="), "speaker", F.lit("|>\n")))
    rows = said.join(people, F.col("conv_id").eqNullSafe(F.col("c"))).select(
        "conv_id", "perspective", "turn", "speaker", "text", F.concat(head, "text", F.lit("<|end|>\n")).alias("segment"), F.char_length(head).alias("head"), own.alias("own"),
        F.coalesce(F.floor(F.col("turn") / BLOCK), F.lit(-(1 << 62))).cast("long").alias("block"),
    )
    sums = rows.groupBy("conv_id", "perspective", "block").agg(F.sum(F.char_length("segment")).alias("chars"), F.count("*").alias("n"))
    before = Window.partitionBy("conv_id", "perspective").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    bases = sums.select(F.col("conv_id").alias("c"), F.col("perspective").alias("p"), F.col("block").alias("b"), F.coalesce(F.sum("chars").over(before), F.lit(0)).alias("base"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("skip"))
    inside = Window.partitionBy("conv_id", "perspective", "block").orderBy("turn", "speaker", "text")
    upto = inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = rows.withColumns({"end": F.sum(F.char_length("segment")).over(upto), "place": F.row_number().over(inside)})
    placed = placed.join(bases, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("perspective") == F.col("p")) & (F.col("block") == F.col("b")))
    end = (F.col("base") + F.col("end")).cast("long")
    return placed.select(
        "conv_id", "perspective", (F.col("skip") + F.col("place") - 1).cast("long").alias("position"), "turn", "speaker", "segment",
        (end - F.char_length("segment")).cast("long").alias("start_char"), end.alias("end_char"),
        F.when(F.col("own"), end - F.char_length("segment") + F.col("head")).cast("long").alias("mask_start"),
        F.when(F.col("own"), end - 1).cast("long").alias("mask_end"),
    )


def assemble(segments: DataFrame) -> DataFrame:
    """(conv_id, perspective, text, masks): one row per rendering, for conversations that fit in a row."""
    parts = F.array_sort(F.collect_list(F.struct("position", "segment", "mask_start", "mask_end")))
    rows = segments.groupBy("conv_id", "perspective").agg(parts.alias("parts"))
    masks = F.transform(F.filter("parts", lambda p: p["mask_start"].isNotNull()), lambda p: F.struct(p["mask_start"].alias("start"), p["mask_end"].alias("end")))
    return rows.select("conv_id", "perspective", F.array_join("parts.segment", "").alias("text"), masks.alias("masks"))


def op2_chat(spark, sf_dir: str) -> DataFrame:
    return rotate(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


OP2_SQL = """
WITH said AS (
  SELECT conv_id, CAST(turn AS BIGINT) AS turn, coalesce(nullif(trim(replace(role, '<|', '< |')), ''), 'unknown') AS speaker, replace(coalesce(text, ''), '<|', '< |') AS text
  FROM conversations
), people AS (
  SELECT DISTINCT conv_id AS c, speaker AS perspective FROM said WHERE lower(speaker) <> 'system'
), cut AS (
  SELECT conv_id, perspective, turn, speaker, text, speaker = perspective AS own,
    CASE WHEN speaker = perspective THEN '<|assistant|>' WHEN lower(speaker) = 'system' THEN '<|system|>' ELSE '<|user name=' || speaker || '|>' END || chr(10) AS head
  FROM said JOIN people ON conv_id IS NOT DISTINCT FROM c
), whole AS (
  SELECT *, head || text || '<|end|>' || chr(10) AS segment FROM cut
), placed AS (
  SELECT *, row_number() OVER w - 1 AS position, sum(length(segment)) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS stop
  FROM whole WINDOW w AS (PARTITION BY conv_id, perspective ORDER BY turn NULLS FIRST, speaker, text)
)
SELECT conv_id, perspective, CAST(position AS BIGINT) AS position, turn, speaker, segment,
  CAST(stop - length(segment) AS BIGINT) AS start_char, CAST(stop AS BIGINT) AS end_char,
  CAST(CASE WHEN own THEN stop - length(segment) + length(head) END AS BIGINT) AS mask_start,
  CAST(CASE WHEN own THEN stop - 1 END AS BIGINT) AS mask_end
FROM placed
"""
