"""Line deduplication over overlapping windows of three lines.

Consecutive lines are hashed, windows that occur more than once in the corpus are found by one aggregation, and every
occurrence but the first (by doc_id, then position) has its three lines removed; overlapping windows merge.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.llm.common import bloom, bloom_slots, filter_bits, pin, probe, text_mark

LINES = 3


def _lines(text: str = "text"):
    return F.split(F.coalesce(F.col(text), F.lit("")), "\n", -1)


def windows(docs: DataFrame) -> DataFrame:
    """(doc_id, mark, pos, k1, k2) for each window of docs(doc_id, mark, text): position of its first line, 128 bits of hash."""
    hashes = F.transform(_lines(), lambda x: F.struct(F.xxhash64(F.lit(0), x).alias("a"), F.xxhash64(F.lit(1), x).alias("b")))
    # arrays_zip takes each shifted array once: no indexing inside a lambda, which would make long documents quadratic.
    held = docs.select("doc_id", "mark", hashes.alias("h")).where(F.size("h") >= LINES)
    shifted = F.arrays_zip(*[F.slice(F.col("h"), F.lit(k + 1), F.size("h") - (LINES - 1)).alias(f"h{k}") for k in range(LINES)])
    rows = held.select("doc_id", "mark", F.posexplode(shifted).alias("pos", "w"))
    return rows.select("doc_id", "mark", "pos", *[F.xxhash64(*[F.col(f"w.h{k}.{half}") for k in range(LINES)]).alias(name) for half, name in (("a", "k1"), ("b", "k2"))])


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, text (the lines that stay), n_lines, n_removed.

    Null texts are empty, an empty text is one empty line, documents of under three lines stay whole. The first occurrence is
    that of the smallest id (nulls first), then place, then hash of the text. Ids may be null or repeat with other texts: each
    row goes by its own lines; rows that repeat id and text are one document listed again, and the same windows go from each.
    Columns of docs beside the two named are not read. An empty table gives an empty result.
    """
    docs = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text")).withColumn("mark", text_mark(F.col("text")))
    found = pin(windows(docs))
    place = F.struct("doc_id", "pos", "mark")
    # Pinned, so that the join has plain exchanges on both sides and Spark can split a hot window's partition.
    first = pin(found.groupBy("k1", "k2").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1").drop("n"))
    later = found.join(first, ["k1", "k2"]).where(~place.eqNullSafe(F.col("first")))
    covered = pin(later.groupBy(F.col("doc_id").alias("_doc"), F.col("mark").alias("_mark")).agg(F.collect_set("pos").alias("starts")))
    bits = filter_bits(covered.count())
    marks = bloom(covered.select(F.explode(bloom_slots([F.col("_mark")], bits)).alias("slot")))
    probed = probe(docs, marks, [F.col("mark")], bits, "_maybe")
    untouched = probed.where("not _maybe").select("doc_id", F.coalesce("text", F.lit("")).alias("text"), F.size(_lines()).cast("long").alias("n_lines"), F.lit(0).cast("long").alias("n_removed"))
    # Lines are split below the join, so that picking one by its number does not split the text again.
    split = probed.where("_maybe").select("doc_id", "mark", _lines().alias("lines"))
    own = F.col("doc_id").eqNullSafe(F.col("_doc")) & (F.col("mark") == F.col("_mark"))
    touched = split.join(covered, own, "left").select("doc_id", "lines", F.coalesce("starts", F.array().cast("array<int>")).alias("starts"))
    gone = F.array_distinct(F.flatten(F.transform("starts", lambda s: F.array(*[s + k for k in range(LINES)]))))
    stay = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), gone)
    cut = touched.select(
        "doc_id",
        F.array_join(F.transform(stay, lambda at: F.element_at("lines", at + 1)), "\n").alias("text"),
        F.size("lines").cast("long").alias("n_lines"),
        F.size(gone).cast("long").alias("n_removed"),
    )
    return untouched.unionByName(cut)
