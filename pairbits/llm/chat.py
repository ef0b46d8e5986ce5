"""Chat formatting by multi-party perspective rotation, with DataFrame functions only.

Every participant of a conversation gets a rendering of it: that speaker's messages as the
assistant's, all other speakers as users under their names, system messages as they are.  The loss
mask holds the character ranges of the assistant's message texts with their end marks.

A conversation is one row per perspective, so its length is bounded by what a row can hold; all
is keyed by the conversation's id and shuffled once.

Defined results: messages are ordered by turn (nulls first), role and text; a null role is the
speaker `unknown`; a null text is empty; messages of a null conversation id form one conversation;
repeated rows are repeated messages; a conversation of system messages only has one row with a null
perspective and no mask; an empty table gives no rows.  Marks inside texts are left as they are: the
mask counts characters of the rendering.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: The marks around a message.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def rotate(messages: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", system: str = "system") -> DataFrame:
    """(conv_id, perspective, n_messages, rendered, mask): mask is an array of (start, end) structs."""
    m = messages.select(
        F.col(conv).alias("conv_id"),
        F.col(turn).alias("turn"),
        F.coalesce(F.col(role), F.lit("unknown")).alias("speaker"),
        F.coalesce(F.col(text), F.lit("")).alias("said"),
    )
    whole = Window.partitionBy("conv_id")
    m = m.withColumn("parties", F.collect_set(F.when(F.col("speaker") != system, F.col("speaker"))).over(whole))
    m = m.select("conv_id", "turn", "speaker", "said", F.explode_outer("parties").alias("perspective"))
    mine = F.col("speaker").eqNullSafe(F.col("perspective"))
    head = F.when(F.col("speaker") == system, F.lit(f"{OPEN}system\n")).when(mine, F.lit(f"{OPEN}assistant\n")).otherwise(F.concat(F.lit(f"{OPEN}user name="), F.col("speaker"), F.lit("\n")))
    m = m.withColumn("head", head).withColumn("mine", mine).withColumn("piece", F.concat("head", "said", F.lit(f"{CLOSE}\n")))
    order = Window.partitionBy("conv_id", "perspective").orderBy("turn", "speaker", "said")
    m = m.withColumn("place", F.row_number().over(order))
    m = m.withColumn("before", F.coalesce(F.sum(F.length("piece")).over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    start = F.col("before") + F.length("head")
    ranged = F.when(F.col("mine"), F.struct(start.alias("start"), (start + F.length("said") + F.lit(len(CLOSE))).alias("end")))
    out = m.groupBy("conv_id", "perspective").agg(
        F.count(F.lit(1)).alias("n_messages"),
        F.sort_array(F.collect_list(F.struct("place", "piece"))).alias("pieces"),
        F.sort_array(F.collect_list(ranged)).alias("mask"),
    )
    return out.select("conv_id", "perspective", "n_messages", F.array_join(F.col("pieces.piece"), "").alias("rendered"), "mask")
