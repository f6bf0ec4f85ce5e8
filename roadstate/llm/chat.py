"""Chat formatting: multi-party perspective rotation, in DataFrame functions alone.

For every speaker of a conversation the whole dialogue is rendered with that speaker as the assistant and the others as named
users; the loss mask covers the assistant's contents and their end marks, nothing else. Turns of a system role
stay system turns in every perspective and are not a perspective of their own.

The rendering comes in segments, a row per turn and perspective, with the characters at which the segment and its masked span
start and end, so a conversation is the concatenation of its segments and no task ever holds a whole one.
Offsets are running sums within blocks of ``BLOCK`` turn numbers plus the sum of the blocks before, so one very
long conversation is spread over tasks.

Turns are ordered by number (null first), then role and text. Null texts are empty; a null role is the speaker
``unknown``; null conversation ids form one conversation; repeated turns are all rendered. Markers of the format inside
a text or a shown name are broken by a space, and line feeds in a shown name become spaces, so that neither can open or close a turn. A conversation with system turns only has no
perspective and no row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK = 256
START, END, FORGED, BROKEN = "<|im_start|>", "<|im_end|>\n", "<|im_", "< |im_"


def rotate(
    df: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text",
    system_roles: tuple[str, ...] = ("system",),
) -> DataFrame:
    """(conv_id, speaker, turn, role, name, rendered, char_start, char_end, mask_start, mask_end, loss_mask)."""
    turns = df.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col), F.lit("unknown")).alias("who"),
        F.replace(F.coalesce(F.col(text_col), F.lit("")), F.lit(FORGED), F.lit(BROKEN)).alias("said"),
    )
    system = F.col("who").isin(*system_roles)
    speakers = turns.where(~system).select(F.col("conv_id").alias("of"), F.col("who").alias("speaker")).distinct()
    role = F.when(system, "system").when(F.col("who") == F.col("speaker"), "assistant").otherwise("user")
    name = F.when(F.col("role") == "user", F.col("who"))
    shown = F.replace(F.replace(F.col("name"), F.lit(FORGED), F.lit(BROKEN)), F.lit("\n"), F.lit(" "))
    head = F.concat(F.lit(START), "role", F.coalesce(F.concat(F.lit(" name="), shown), F.lit("")), F.lit("\n"))
    rows = turns.join(speakers, turns["conv_id"].eqNullSafe(speakers["of"])).drop("of").withColumn("role", role).withColumn("name", name)
    rows = rows.withColumn("head", head).withColumn("rendered", F.concat("head", "said", F.lit(END)))
    rows = rows.withColumn("n", F.length("rendered").cast("long")).withColumn("block", F.coalesce(F.floor(F.col("turn") / BLOCK), F.lit(-(1 << 62))))
    key = ["conv_id", "speaker", "block"]
    running = Window.partitionBy(*key).orderBy(F.asc_nulls_first("turn"), "who", "said").rowsBetween(Window.unboundedPreceding, 0)
    blocks = rows.groupBy(*key).agg(F.sum("n").alias("m"))
    earlier = Window.partitionBy("conv_id", "speaker").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.select(F.col("conv_id").alias("c"), F.col("speaker").alias("s"), F.col("block").alias("b"), F.coalesce(F.sum("m").over(earlier), F.lit(0)).alias("before"))
    placed = rows.withColumn("char_end", F.sum("n").over(running))
    placed = placed.join(blocks, placed["conv_id"].eqNullSafe(F.col("c")) & (F.col("speaker") == F.col("s")) & (F.col("block") == F.col("b")))
    end = F.col("char_end") + F.col("before")
    own = F.col("role") == "assistant"
    return placed.select(
        "conv_id", "speaker", "turn", "role", "name", "rendered", (end - F.col("n")).alias("char_start"), end.alias("char_end"),
        F.when(own, end - F.col("n") + F.length("head")).alias("mask_start"), F.when(own, end).alias("mask_end"), own.cast("int").alias("loss_mask"),
    )


def assemble(rotated: DataFrame) -> DataFrame:
    """(conv_id, speaker, text, spans): one row per perspective, for conversations that fit a row."""
    part = F.struct("char_start", "rendered", "mask_start", "mask_end")
    rows = rotated.groupBy("conv_id", "speaker").agg(F.array_sort(F.collect_list(part)).alias("parts"))
    spans = F.transform(F.filter("parts", lambda p: p["mask_start"].isNotNull()), lambda p: F.struct(p["mask_start"].alias("start"), p["mask_end"].alias("end")))
    return rows.select("conv_id", "speaker", F.array_join(F.transform("parts", lambda p: p["rendered"]), "").alias("text"), spans.alias("spans"))


#: DuckDB SQL of ``rotate`` over the table conversations.
ROTATE_SQL = """
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, 'unknown') AS who, replace(coalesce(text, ''), '<|im_', '< |im_') AS said FROM conversations
), speakers AS (
  SELECT DISTINCT conv_id AS of, who AS speaker FROM turns WHERE who <> 'system'
), cast_turns AS (
  SELECT t.*, s.speaker, CASE WHEN who = 'system' THEN 'system' WHEN who = speaker THEN 'assistant' ELSE 'user' END AS role
  FROM turns t JOIN speakers s ON t.conv_id IS NOT DISTINCT FROM s.of
), named AS (
  SELECT *, CASE WHEN role = 'user' THEN who END AS name,
    '<|im_start|>' || role || CASE WHEN role = 'user' THEN ' name=' || replace(replace(who, '<|im_', '< |im_'), chr(10), ' ') ELSE '' END || chr(10) AS head FROM cast_turns
), shown AS (
  SELECT *, head || said || '<|im_end|>' || chr(10) AS rendered FROM named
), placed AS (
  SELECT *, sum(length(rendered)) OVER (PARTITION BY conv_id, speaker ORDER BY turn NULLS FIRST, who, said ROWS UNBOUNDED PRECEDING) AS e FROM shown
)
SELECT conv_id, speaker, turn, role, name, rendered, CAST(e - length(rendered) AS BIGINT) AS char_start, CAST(e AS BIGINT) AS char_end,
  CASE WHEN role = 'assistant' THEN CAST(e - length(rendered) + length(head) AS BIGINT) END AS mask_start,
  CASE WHEN role = 'assistant' THEN CAST(e AS BIGINT) END AS mask_end, CAST(role = 'assistant' AS INTEGER) AS loss_mask
FROM placed
"""
