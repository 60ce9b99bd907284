"""Chat formatting by perspective rotation.

Every participant of a conversation (each speaker but the system) gets the dialogue with their
own turns as the assistant's and everyone else's as named users'; system turns stay system
turns. The result is a row per conversation, participant and turn: the rendered segment, its
place in the rendered dialogue, and the span to learn from (the text of the assistant's turns
with its end mark). Joining a dialogue's segments by ``start`` gives the whole text; ``dialogues``
does so for those who want a row per dialogue.

Places are running sums in two levels (within a stretch of turns, then over the stretches'
totals). Stretches are ranges of all turns in order, cut by a sample, so a conversation, or one
turn number, with a large share of all rows is spread over tasks.

What speakers say, and their names, cannot forge marks: between the two characters of an opening
mark a backslash is put (one more if some are there), so removing one gives the text back.

Turns go by turn number (null first), then speaker and the text's md5; repeated rows are repeated
turns.
A null text is empty. A null speaker is a user named "unknown" and no participant; a
conversation without participants gives no rows. Null conv_ids form one conversation. Columns
other than conv_id, turn, role and text are not read. A text of any length is one segment of its
row, whole. An empty table gives none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from toptree.operators import primitives

SYSTEM, UNKNOWN = "system", "unknown"
#: Marks around a segment.
OPEN, MIDDLE, CLOSE = "<|", "|>\n", "<|end|>\n"


def _header(kind: str) -> str:
    return OPEN + kind + MIDDLE


def spoken(text: Column) -> Column:
    """Text without anything that reads as an opening mark."""
    return F.regexp_replace(text, r"<(\\*)\|", r"<$1\\|")


def rotations(turns: DataFrame) -> DataFrame:
    """conv_id, speaker, turn, role, segment, start, mask_start, mask_end; masks null but for the speaker's turns."""
    base = turns.select("conv_id", "turn", F.col("role").alias("_who"), spoken(F.coalesce("text", F.lit(""))).alias("_text"))
    base = base.withColumn("_tie", F.md5(F.col("_text").cast("binary")))
    order = ["conv_id", "turn", "_who", "_tie"]
    ranges = primitives.splitters(base, order, int(turns.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    base = base.withColumn("_stretch", primitives.range_of(order, ranges, base.schema))
    speakers = base.where(F.col("_who").isNotNull() & (F.col("_who") != SYSTEM)).select(F.col("conv_id").alias("_conv"), F.col("_who").alias("speaker")).distinct()
    rows = base.join(speakers, base["conv_id"].eqNullSafe(speakers["_conv"])).drop("_conv")
    own = F.coalesce(F.col("_who") == F.col("speaker"), F.lit(False))
    role: Column = F.when(own, "assistant").when(F.col("_who") == SYSTEM, SYSTEM).otherwise("user")
    name = F.when(own | F.coalesce(F.col("_who") == SYSTEM, F.lit(False)), "").otherwise(F.concat(spoken(F.coalesce("_who", F.lit(UNKNOWN))), F.lit(": ")))
    rows = rows.withColumn("role", role).withColumn("_head", F.concat(F.lit(OPEN), F.col("role"), F.lit(MIDDLE), name))
    rows = rows.withColumn("segment", F.concat("_head", "_text", F.lit(CLOSE))).withColumn("_long", F.length("segment").cast("long"))

    dialogue = ["conv_id", "speaker"]
    inside = Window.partitionBy(*dialogue, "_stretch").orderBy("turn", "_who", "_tie").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("_within", F.coalesce(F.sum("_long").over(inside), F.lit(0)))
    stretches = rows.groupBy(*dialogue, "_stretch").agg(F.sum("_long").alias("_total"))
    before = Window.partitionBy(*dialogue).orderBy("_stretch").rowsBetween(Window.unboundedPreceding, -1)
    stretches = stretches.select(F.col("conv_id").alias("_c"), F.col("speaker").alias("_s"), F.col("_stretch").alias("_t"), F.coalesce(F.sum("_total").over(before), F.lit(0)).alias("_before"))
    rows = rows.join(stretches, rows["conv_id"].eqNullSafe(F.col("_c")) & (rows["speaker"] == F.col("_s")) & (rows["_stretch"] == F.col("_t")))
    start = F.col("_before") + F.col("_within")
    mine = F.col("role") == "assistant"
    return rows.select(
        "conv_id", "speaker", "turn", "role", "segment", start.alias("start"),
        F.when(mine, start + F.length("_head")).alias("mask_start"), F.when(mine, start + F.col("_long") - 1).alias("mask_end"),
    )


def dialogues(turns: DataFrame) -> DataFrame:
    """conv_id, speaker, text, masks: a row per dialogue, for conversations that fit in a row."""
    parts = rotations(turns).groupBy("conv_id", "speaker").agg(F.array_sort(F.collect_list(F.struct("start", "segment", "mask_start", "mask_end"))).alias("p"))
    masks = F.transform(F.filter("p", lambda x: x["mask_start"].isNotNull()), lambda x: F.struct(x["mask_start"].alias("start"), x["mask_end"].alias("end")))
    return parts.select("conv_id", "speaker", F.array_join(F.transform("p", lambda x: x["segment"]), "").alias("text"), masks.alias("masks"))


_SPOKEN_SQL = r"regexp_replace({0}, '<(\\*)\|', '<\1\\|', 'g')"
ROTATIONS_SQL = f"""
WITH base AS (SELECT conv_id, turn, role AS who, {_SPOKEN_SQL.format("coalesce(text, '')")} AS txt FROM conversations),
speakers AS (SELECT DISTINCT conv_id, who AS speaker FROM base WHERE who IS NOT NULL AND who <> '{SYSTEM}'),
rendered AS (
  SELECT b.conv_id, s.speaker, b.turn, b.who, b.txt,
    CASE WHEN b.who = s.speaker THEN 'assistant' WHEN b.who = '{SYSTEM}' THEN '{SYSTEM}' ELSE 'user' END AS role,
    '{OPEN}' || CASE WHEN b.who = s.speaker THEN 'assistant|>' || chr(10) WHEN b.who = '{SYSTEM}' THEN '{SYSTEM}|>' || chr(10)
      ELSE 'user|>' || chr(10) || {_SPOKEN_SQL.format(f"coalesce(b.who, '{UNKNOWN}')")} || ': ' END AS head
  FROM base b JOIN speakers s ON b.conv_id IS NOT DISTINCT FROM s.conv_id),
placed AS (
  SELECT *, head || txt || '<|end|>' || chr(10) AS segment,
    coalesce(sum(length(head || txt || '<|end|>' || chr(10))) OVER (PARTITION BY conv_id, speaker ORDER BY turn NULLS FIRST, who NULLS FIRST, md5(txt)
      ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start
  FROM rendered)
SELECT conv_id, speaker, turn, role, segment, start,
  CASE WHEN role = 'assistant' THEN start + length(head) END AS mask_start,
  CASE WHEN role = 'assistant' THEN start + length(segment) - 1 END AS mask_end
FROM placed
"""
