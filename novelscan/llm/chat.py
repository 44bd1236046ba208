"""Chat formatting by multi-party perspective rotation, in DataFrame functions alone.

For every participant of a conversation (every distinct role in it) the dialogue is rendered with
that speaker as the assistant and all others as users with names. The result is one row per turn and
perspective: the rendered segment, its place in the rendered dialogue and the part of it that is
trained on, so that a dialogue of any length is never gathered into one row or task;
``whole_dialogues`` joins the segments into texts, long dialogues in parts.

Order within a conversation: turn, then role, then text; nulls first. Exact repeats of a turn count
once. Rows without a conversation id are left out, a null role is the participant "unknown", a null
text is empty. Turns are ranged over the cluster in that order once, and places come from two-level
sums over blocks, a block being a range's part of ``block_turns`` turn numbers. So no window holds
more than a range's share of a conversation, even where all its turns have one number or none. The
result has a row for each turn and perspective, that is turns times participants: this growth is
the method's own. Empty input gives an empty table; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import cut

BLOCK_TURNS = 256
# --- fixed values: marks of the rendered form ---
OPEN, CLOSE, BREAK = "<|turn|>", "<|end|>", "\n"
# --- end of fixed values ---


def _head(own: Column, speaker: Column) -> Column:
    return F.concat(F.lit(OPEN), F.when(own, F.lit("assistant")).otherwise(F.concat(F.lit("user name="), speaker)), F.lit(BREAK))


def rotate_perspectives(turns: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role",
                        text_col: str = "text", block_turns: int = BLOCK_TURNS) -> DataFrame:
    """One row per conversation, perspective and turn.

    segment_start and the two train offsets count code points in the rendered dialogue; train_start
    equals train_end where nothing is trained on (turns of others).
    """
    said = turns.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).cast("long").alias("turn"),
        F.coalesce(F.col(role_col).cast("string"), F.lit("unknown")).alias("speaker"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"),
    ).where("conv_id IS NOT NULL").distinct()
    # Written once, so that the ranges stay what they are.
    said = cut(said.repartitionByRange("conv_id", "turn", "speaker", "text").withColumn("range", F.spark_partition_id()), "turns")
    cast = said.groupBy("conv_id", F.col("speaker").alias("perspective")).agg(F.count(F.lit(1)).alias("own_turns"))
    own = F.col("speaker") == F.col("perspective")
    rendered = (
        said.join(cast, "conv_id")
        .withColumn("chat_role", F.when(own, F.lit("assistant")).otherwise(F.lit("user")))
        .withColumn("name", F.when(~own, F.col("speaker")))
        .withColumn("head", _head(own, F.col("speaker")))
        .withColumn("size", F.char_length("head") + F.char_length("text") + F.lit(len(CLOSE + BREAK)))
        .withColumn("block", F.struct("range", F.floor(F.col("turn") / F.lit(block_turns)).alias("part"))))
    sizes = rendered.groupBy("conv_id", "perspective", "block").agg(F.sum("size").cast("long").alias("block_size"))
    before_block = Window.partitionBy("conv_id", "perspective").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select("conv_id", "perspective", "block", F.coalesce(F.sum("block_size").over(before_block), F.lit(0).cast("long")).alias("block_start"))
    inside = Window.partitionBy("conv_id", "perspective", "block").orderBy("turn", "speaker", "text").rowsBetween(Window.unboundedPreceding, -1)
    placed = rendered.withColumn("at", F.coalesce(F.sum("size").over(inside), F.lit(0).cast("long")))
    same_block = (
        (placed["conv_id"] == starts["conv_id"]) & (placed["perspective"] == starts["perspective"]) & placed["block"].eqNullSafe(starts["block"]))
    start = F.col("block_start") + F.col("at")
    body = start + F.char_length("head")
    return placed.join(starts, same_block).select(
        placed["conv_id"], placed["perspective"], "turn", "speaker", "chat_role", "name", "own_turns",
        F.concat("head", "text", F.lit(CLOSE + BREAK)).alias("segment"), start.alias("segment_start"),
        body.alias("train_start"),
        F.when(F.col("chat_role") == "assistant", body + F.char_length("text") + F.lit(len(CLOSE))).otherwise(body).alias("train_end"))


def whole_dialogues(segments: DataFrame, *, part_chars: int = 1 << 20) -> DataFrame:
    """Rendered text and mask ranges per conversation, perspective and part.

    A part holds the segments that begin in one stretch of part_chars code points, so most dialogues
    are one part, and parts in order are the dialogue. train_ranges count from the part's own start,
    which is part_start in the dialogue.
    """
    placed = segments.withColumn("part", F.floor(F.col("segment_start") / F.lit(part_chars)))
    parts = placed.groupBy("conv_id", "perspective", "part").agg(
        F.min("segment_start").alias("part_start"), F.array_sort(F.collect_list(F.struct("segment_start", "segment", "train_start", "train_end"))).alias("p"))
    at = F.col("part_start")
    mask = F.transform(F.filter("p", lambda x: x["train_end"] > x["train_start"]), lambda x: F.struct((x["train_start"] - at).alias("start"), (x["train_end"] - at).alias("end")))
    return parts.select("conv_id", "perspective", "part", "part_start", F.concat_ws("", "p.segment").alias("dialogue"), mask.alias("train_ranges"))


#: The same rows in DuckDB.
ORACLE = f"""
WITH said AS (
  SELECT DISTINCT conv_id, turn, coalesce(role, 'unknown') AS speaker, coalesce(text, '') AS text
  FROM conversations WHERE conv_id IS NOT NULL),
cast_of AS (SELECT conv_id, speaker AS perspective, count(*) AS own_turns FROM said GROUP BY ALL),
rendered AS (
  SELECT s.*, c.perspective, c.own_turns, CASE WHEN speaker = perspective THEN 'assistant' ELSE 'user' END AS chat_role,
    CASE WHEN speaker <> perspective THEN speaker END AS name,
    '{OPEN}' || CASE WHEN speaker = perspective THEN 'assistant' ELSE 'user name=' || speaker END || chr(10) AS head
  FROM said s JOIN cast_of c USING (conv_id)),
sized AS (SELECT *, length(head) + length(text) + {len(CLOSE + BREAK)} AS size FROM rendered),
placed AS (
  SELECT *, CAST(coalesce(sum(size) OVER (PARTITION BY conv_id, perspective ORDER BY turn NULLS FIRST, speaker, text
    ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS segment_start FROM sized)
SELECT conv_id, perspective, turn, speaker, chat_role, name, CAST(own_turns AS BIGINT) AS own_turns,
  head || text || '{CLOSE}' || chr(10) AS segment, segment_start, segment_start + length(head) AS train_start,
  CASE WHEN chat_role = 'assistant' THEN segment_start + length(head) + length(text) + {len(CLOSE)} ELSE segment_start + length(head) END AS train_end
FROM placed
"""
