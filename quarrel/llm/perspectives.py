"""Chat formatting by perspective rotation.

For each participant of a conversation the dialogue is rendered with that speaker as the assistant and all others as named
users; system turns stay what they are, in every perspective. A row is a turn in a perspective: its text, where it stands in
the rendered dialogue and which part of it is learned from (the words and the end mark of the speaker's own turns).

Turns are ordered by turn, role and text. Positions and offsets are running sums in two steps, inside blocks of turn
numbers and over the blocks, so a conversation of any length is many tasks' work; speakers are joined back as a set.

Defined results: null roles speak as `unknown`, null texts are empty, rows without a conversation are one conversation;
repeated turns are all rendered; a conversation with system turns only has no perspective and gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import table

SYSTEM, ASSISTANT, USER, END = "<|system|>\n", "<|assistant|>\n", "<|user:%s|>\n", "<|end|>\n"
#: Turn numbers that are summed up in one step.
TURNS = 64


def _header(role: Column, own: Column) -> Column:
    before, after = USER.split("%s")
    return F.when(role == "system", F.lit(SYSTEM)).when(own, F.lit(ASSISTANT)).otherwise(F.concat(F.lit(before), role, F.lit(after)))


def rotate(turns: DataFrame) -> DataFrame:
    """(conv_id, perspective, position, turn, role, rendered, start, learn_from, learn_to) of turns(conv_id, turn, role, text).
    Offsets count characters of the rendered dialogue; the learned part is empty in others' turns."""
    said = turns.select("conv_id", "turn", F.coalesce("role", F.lit("unknown")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    speakers = said.where("role <> 'system'").groupBy("conv_id").agg(F.collect_set("role").alias("who")).withColumnRenamed("conv_id", "_conv")
    each = said.join(speakers, F.col("conv_id").eqNullSafe(F.col("_conv"))).withColumn("perspective", F.explode("who"))
    own = F.col("role") == F.col("perspective")
    each = each.withColumn("_head", _header(F.col("role"), own)).withColumn("rendered", F.concat("_head", "text", F.lit(END)))
    each = each.withColumn("_block", F.floor(F.coalesce("turn", F.lit(-1)) / TURNS)).withColumn("_size", F.length("rendered").cast("long"))
    keys = ["conv_id", "perspective"]
    sizes = each.groupBy(*keys, "_block").agg(F.sum("_size").alias("_sum"), F.count(F.lit(1)).alias("_n"))
    over = Window.partitionBy(*keys).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("_block").alias("_own"), F.coalesce(F.sum("_sum").over(over), F.lit(0)).alias("_from"), F.coalesce(F.sum("_n").over(over), F.lit(0)).alias("_first"))
    order = Window.partitionBy(*keys, "_block").orderBy("turn", "role", "text")
    placed = each.withColumn("_before", F.sum("_size").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("_size")).withColumn("_nth", F.row_number().over(order) - 1)
    joined = placed.join(sizes, F.col("conv_id").eqNullSafe(F.col("_conv_id")) & (F.col("perspective") == F.col("_perspective")) & (F.col("_block") == F.col("_own")))
    start = F.col("_from") + F.col("_before")
    begin = start + F.length("_head")
    return joined.select("conv_id", "perspective", (F.col("_first") + F.col("_nth")).cast("long").alias("position"), "turn", "role", "rendered", start.cast("long").alias("start"), begin.cast("long").alias("learn_from"), F.when(own, start + F.col("_size")).otherwise(begin).cast("long").alias("learn_to"))


def op7_perspective_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rotate(table(spark, sf_dir, "conversations"))


OP7_SQL = r"""
WITH said AS (SELECT conv_id, turn, coalesce(role, 'unknown') AS role, coalesce(text, '') AS text FROM conversations),
who AS (SELECT DISTINCT conv_id, role AS perspective FROM said WHERE role <> 'system'),
each AS (
  SELECT s.*, w.perspective,
    CASE WHEN role = 'system' THEN '<|system|>' WHEN role = perspective THEN '<|assistant|>' ELSE '<|user:' || role || '|>' END || chr(10) AS head
  FROM said s JOIN who w ON s.conv_id IS NOT DISTINCT FROM w.conv_id),
full_ AS (SELECT *, head || text || '<|end|>' || chr(10) AS rendered FROM each),
placed AS (
  SELECT *, row_number() OVER w - 1 AS position, CAST(sum(length(rendered)) OVER w AS BIGINT) - length(rendered) AS start
  FROM full_ WINDOW w AS (PARTITION BY conv_id, perspective ORDER BY turn, role, text ROWS UNBOUNDED PRECEDING))
SELECT conv_id, perspective, CAST(position AS BIGINT) AS position, turn, role, rendered, CAST(start AS BIGINT) AS start,
  CAST(start + length(head) AS BIGINT) AS learn_from,
  CAST(CASE WHEN role = perspective THEN start + length(rendered) ELSE start + length(head) END AS BIGINT) AS learn_to
FROM placed
"""
