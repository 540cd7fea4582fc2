"""Chat formatting by perspective rotation, in DataFrame functions alone.

For every participant (distinct role) of a conversation the whole dialogue is rendered with that participant as the assistant and everyone else
as named users.  Each message is one row: its header and text, its place in the rendered dialogue in code points, and
the span that training counts (the perspective's own words and the end mark after them).  The messages of a rendering on end are the
rendering; no conversation is gathered into one row or one task: running lengths are summed within parts of PART_TURNS turn
numbers, and what lies before a part comes from one row a part.

Edge cases: a null role is the participant named `unknown`, a null text is empty; equal turns are put in order of role and text; a null
conv_id is a conversation of its own; repeated rows are repeated messages; `system` is rendered as system for every perspective and has
none of its own; a conversation of system messages alone gives no rows; extra columns are ignored; an
empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

START, END = "<|start|>", "<|end|>\n"  # fixed values of the format


PART_TURNS = 1024


def rotate_perspectives(turns: DataFrame, part_turns: int = PART_TURNS) -> DataFrame:
    """conv_id, perspective, seq, turn, speaker, chat_role, rendered, start, end, mask_start, mask_end (null: nothing to learn)."""
    t = turns.select(
        "conv_id",
        F.col("turn").cast("long").alias("turn"),
        F.coalesce(F.col("role").cast("string"), F.lit("unknown")).alias("speaker"),
        F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
    )
    who = t.where("speaker <> 'system'").select(F.col("conv_id").alias("conv"), F.col("speaker").alias("perspective")).distinct()
    each = t.join(who, t["conv_id"].eqNullSafe(who["conv"])).drop("conv")
    own = F.col("speaker") == F.col("perspective")
    role = F.when(F.col("speaker") == "system", "system").when(own, "assistant").otherwise("user")
    name = F.when(role == "user", F.concat(F.lit(" name="), F.col("speaker"))).otherwise(F.lit(""))
    head = F.concat(F.lit(START), role, name, F.lit("\n"))
    each = each.withColumn("chat_role", role).withColumn("_head", F.length(head)).withColumn("rendered", F.concat(head, F.col("text"), F.lit(END)))
    each = each.withColumn("_part", F.floor(F.col("turn") / part_turns)).withColumn("_conv", F.struct("conv_id"))  # a struct is never null: null ids meet
    keys = ["_conv", "perspective", "_part"]
    parts = each.groupBy(*keys).agg(F.sum(F.length("rendered").cast("long")).alias("_size"), F.count(F.lit(1)).alias("_rows"))
    before = Window.partitionBy("_conv", "perspective").orderBy(F.col("_part").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.select(*(F.col(k).alias(f"p{k}") for k in keys), *(F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"{c}_before") for c in ("_size", "_rows")))
    order = Window.partitionBy(*keys).orderBy(F.col("turn").asc_nulls_first(), "speaker", "text")
    end = F.sum(F.length("rendered").cast("long")).over(order.rowsBetween(Window.unboundedPreceding, 0))
    each = each.withColumn("seq", F.row_number().over(order).cast("long")).withColumn("end", end)
    met = [each["_conv"] == parts["p_conv"], each["perspective"] == parts["pperspective"], each["_part"].eqNullSafe(parts["p_part"])]
    each = each.join(parts, met[0] & met[1] & met[2])
    each = each.withColumn("seq", F.col("seq") + F.col("_rows_before")).withColumn("end", F.col("end") + F.col("_size_before"))
    each = each.withColumn("start", F.col("end") - F.length("rendered"))
    learn = F.col("chat_role") == "assistant"
    return each.select(
        "conv_id", "perspective", "seq", "turn", "speaker", "chat_role", "rendered", "start", "end",
        F.when(learn, F.col("start") + F.col("_head")).alias("mask_start"),
        F.when(learn, F.col("end") - 1).alias("mask_end"),
    )


def render_dialogues(turns: DataFrame) -> DataFrame:
    """conv_id, perspective, dialogue, masks (array of (start, end)): one row a rendering, for conversations that fit a row."""
    rows = rotate_perspectives(turns).groupBy("conv_id", "perspective").agg(F.array_sort(F.collect_list(F.struct("seq", "rendered", "mask_start", "mask_end"))).alias("m"))
    masks = F.transform(F.filter("m", lambda x: x["mask_start"].isNotNull()), lambda x: F.struct(x["mask_start"].alias("start"), x["mask_end"].alias("end")))
    return rows.select("conv_id", "perspective", F.array_join(F.transform("m", lambda x: x["rendered"]), "").alias("dialogue"), masks.alias("masks"))


def op9_perspective_rotation(spark, sf_dir: str) -> DataFrame:
    return rotate_perspectives(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


OP9_SQL = """
WITH t AS (
  SELECT conv_id, CAST(turn AS BIGINT) AS turn, coalesce(role, 'unknown') AS speaker, coalesce(text, '') AS text FROM conversations
), who AS (
  SELECT DISTINCT conv_id AS conv, speaker AS perspective FROM t WHERE speaker <> 'system'
), each AS (
  SELECT t.*, perspective,
    CASE WHEN speaker = 'system' THEN 'system' WHEN speaker = perspective THEN 'assistant' ELSE 'user' END AS chat_role
  FROM t JOIN who ON t.conv_id IS NOT DISTINCT FROM who.conv
), headed AS (
  SELECT *, '<|start|>' || chat_role || CASE WHEN chat_role = 'user' THEN ' name=' || speaker ELSE '' END || chr(10) AS head FROM each
), shown AS (
  SELECT *, head || text || '<|end|>' || chr(10) AS rendered FROM headed
), placed AS (
  SELECT *, row_number() OVER w AS seq, CAST(sum(length(rendered)) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS "end" FROM shown
  WINDOW w AS (PARTITION BY conv_id, perspective ORDER BY turn NULLS FIRST, speaker, text)
)
SELECT conv_id, perspective, seq, turn, speaker, chat_role, rendered, "end" - length(rendered) AS start, "end",
  CASE WHEN chat_role = 'assistant' THEN "end" - length(rendered) + length(head) END AS mask_start,
  CASE WHEN chat_role = 'assistant' THEN "end" - 1 END AS mask_end
FROM placed
"""
