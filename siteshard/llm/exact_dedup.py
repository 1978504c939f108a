"""Exact deduplication by two-pass Bloom filtering.

Pass 1 counts how many rows hit each slot and keeps the slots hit twice or more as a Bloom filter.
Pass 2 probes it: rows that hit only once-hit slots are unique and pass straight through; only the rest shuffle.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from siteshard.llm.common import bloom, bloom_slots, filter_bits, one_each, pin, probe, without


def normalised(text: Column) -> Column:
    """Null as empty, A-Z lower-cased and nothing else. lower() is used where every character is ASCII, as it is much faster."""
    text = F.coalesce(text, F.lit(""))
    return F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, string.ascii_uppercase, string.ascii_lowercase))


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256.

    Of equal texts the row with the largest doc_id stays. Null texts are empty texts. A null doc_id stays only where its
    group has no other id. Rows that repeat both id and text count in group_size and are judged alike. An empty table
    gives an empty result.
    """
    keyed = pin(docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.sha2(normalised(F.col(f"`{text_col}`")), 256).alias("text_sha256")))
    bits = filter_bits(keyed.count())
    sha = [F.col("text_sha256")]
    hit_again = keyed.select(F.explode(bloom_slots(sha, bits)).alias("slot")).groupBy("slot").agg(F.count("*").alias("hits")).where("hits > 1").select("slot")
    probed = probe(keyed, bloom(hit_again), sha, bits, "_maybe")
    alone = probed.where("not _maybe").select("doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), "text_sha256")
    maybe = probed.where("_maybe").drop("_maybe")
    groups = pin(maybe.groupBy("text_sha256").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size")).where("group_size > 1"))
    # Groups are pinned so that both sides of this join are plain exchanges, whose hot partitions Spark can split.
    judged = maybe.join(groups, "text_sha256", "left").select(
        "doc_id",
        F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        (F.col("group_size").isNull() | F.col("doc_id").eqNullSafe(F.col("keep_id"))).alias("kept"),
        "text_sha256",
    )
    return alone.unionByName(judged)


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one row of each group of equal texts, that of the largest id; of rows that repeat id and text any one.

    Decisions go by id and text, so rows whose id is null or repeats with another text are judged for themselves. Texts
    shuffle only for rows that a filter cannot clear.
    """
    judged = exact_groups(docs, id_col, text_col)
    gone = pin(judged.where("not kept").select("doc_id", "text_sha256").distinct())
    repeated = pin(judged.where("kept and group_size > 1").groupBy("doc_id", "text_sha256").agg(F.count("*").alias("n")).where("n > 1").drop("n"))
    keys = [F.col(f"`{id_col}`"), F.sha2(normalised(F.col(f"`{text_col}`")), 256)]
    return one_each(without(docs, keys, gone), keys, repeated)
