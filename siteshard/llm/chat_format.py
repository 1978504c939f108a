"""Chat formatting with cumulative-snapshot collapse.

Logs often hold a conversation once per turn, each time with one turn more. Rolling fingerprints of turn prefixes find
the conversations that are a prefix of a longer one; an anti-join keeps the maximal ones, which are then rendered.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.llm.common import pin


def prefix_marks(turns: DataFrame) -> DataFrame:
    """(conv_id, k, a, b, last): 128-bit fingerprint of the first k turns, rolling, and whether the k-th is the last."""
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    numbered = turns.withColumn("k", F.row_number().over(order))
    rolling = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    mark = lambda seed: F.bit_xor(F.xxhash64(F.lit(seed), F.col("k"), F.col("role"), F.col("text"))).over(rolling)
    return numbered.select("conv_id", "k", mark(0).alias("a"), mark(1).alias("b"), F.lead("k").over(order).isNull().alias("last"))


def collapse_and_render(conversations: DataFrame) -> DataFrame:
    """One row per distinct maximal conversation: conv_id (of any type), n_turns, n_copies, text.

    Turns are ordered by turn, role and text, so ties, rows that repeat and gaps in turn numbers do no harm; a null role or
    text is empty, a null turn comes first, rows with a null conv_id are one conversation. Of conversations with equal turns
    the smallest conv_id stays (null only if no other has one) and n_copies counts them. A conversation whose turns begin a
    longer one goes. Turn numbers are not compared; other columns are not read. A rendered conversation is one value of one
    row, so its turns meet in one task and a conversation can have 2 GB at most. An empty table gives an empty result.
    """
    turns = conversations.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    marks = pin(prefix_marks(turns))
    whole = marks.where("last").groupBy("k", "a", "b").agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("n_copies"))
    begun = marks.where("not last").select("k", "a", "b").distinct()
    maximal = pin(whole.join(begun, ["k", "a", "b"], "left_anti").select("conv_id", F.col("k").cast("long").alias("n_turns"), "n_copies"))
    named = maximal.withColumnRenamed("conv_id", "_conv")
    chosen = turns.join(named.select("_conv"), F.col("conv_id").eqNullSafe(F.col("_conv")), "left_semi")
    said = F.sort_array(F.collect_list(F.struct("turn", "role", "text")))
    lines = F.transform("said", lambda t: F.concat(F.lit("<|"), t["role"], F.lit("|>\n"), t["text"], F.lit("<|end|>\n")))
    rendered = chosen.groupBy("conv_id").agg(said.alias("said")).select("conv_id", F.array_join(lines, "").alias("text"))
    return rendered.join(named, F.col("conv_id").eqNullSafe(F.col("_conv"))).select("conv_id", "n_turns", "n_copies", "text")
