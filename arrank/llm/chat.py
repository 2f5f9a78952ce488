"""Chat formatting: every assistant turn becomes an example of its own."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def prefix_targets(conversations: DataFrame, open_mark: str = "<|", close_mark: str = "|>", end_mark: str = "<|end|>") -> DataFrame:
    """One row per assistant turn: all turns before it as context, its text alone trainable.

    Columns: conv_id, turn, n_context, prompt, completion, example and the characters
    [train_from, train_to) of example that are the reply and its end mark.

    Turns are ordered by turn, then role, then text; a null turn comes first. A row equal to the one
    before it is dropped as a repeat. A null role reads 'unknown', a null text is empty. An assistant
    turn without text is context but no example. Rows without conv_id are left out, other columns
    ignored; a conversation without assistant gives no row. Only one shuffle, by conversation.
    """
    turns = conversations.where(F.col("conv_id").isNotNull()).select(
        F.col("conv_id").cast("bigint").alias("conv_id"),
        F.col("turn").cast("bigint").alias("turn"),
        F.lower(F.trim(F.coalesce(F.col("role").cast("string"), F.lit("unknown")))).alias("role"),
        F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
    )
    order = Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), "role", "text")
    before = [F.lag(c).over(order) for c in ("turn", "role", "text")]
    repeat = (F.row_number().over(order) > 1) & before[0].eqNullSafe(F.col("turn")) & (before[1] == F.col("role")) & (before[2] == F.col("text"))
    turns = turns.withColumn("repeat", repeat).where(~F.col("repeat"))
    head = F.concat(F.lit(open_mark), F.col("role"), F.lit(close_mark + "\n"))
    turns = turns.withColumn("piece", F.concat(head, "text", F.lit(end_mark + "\n")))
    context = F.collect_list("piece").over(order.rowsBetween(Window.unboundedPreceding, -1))
    return (
        turns.withColumn("context", context)
        .where((F.col("role") == "assistant") & (F.col("text") != ""))
        .withColumn("prompt", F.concat(F.array_join("context", ""), head))
        .withColumn("completion", F.concat("text", F.lit(end_mark)))
        .select(
            "conv_id",
            "turn",
            F.size("context").cast("bigint").alias("n_context"),
            "prompt",
            "completion",
            F.concat("prompt", "completion").alias("example"),
            F.length("prompt").cast("bigint").alias("train_from"),
            F.length(F.concat("prompt", "completion")).cast("bigint").alias("train_to"),
        )
    )


PREFIX_TARGETS_SQL = """
WITH turns AS (
    SELECT DISTINCT conv_id, turn, lower(trim(coalesce(role, 'unknown'))) AS role, coalesce(text, '') AS text
    FROM conversations WHERE conv_id IS NOT NULL
), built AS (
    SELECT *, string_agg('<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10), '') OVER w AS before, count(*) OVER w AS n
    FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), parts AS (
    SELECT conv_id, turn, n AS n_context, coalesce(before, '') || '<|' || role || '|>' || chr(10) AS prompt, text || '<|end|>' AS completion
    FROM built WHERE role = 'assistant' AND text <> ''
)
SELECT conv_id, turn, n_context, prompt, completion, prompt || completion AS example,
       length(prompt) AS train_from, length(prompt || completion) AS train_to
FROM parts
"""
