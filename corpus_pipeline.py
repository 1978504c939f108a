"""Corpus preparation: five stages over the documents, each written as Parquet and read again by the next.

A stage begins with the executors' garbage given back: their memory is then what the stage takes, not what those before it left.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from siteshard.llm.common import Scratch, settle, settle_executors, table
from siteshard.llm.decontaminate import decontaminate
from siteshard.llm.exact_dedup import exact_dedup
from siteshard.llm.near_dedup import near_dedup
from siteshard.llm.packing import pack_documents
from siteshard.llm.quality import good_documents
from siteshard.llm.registry import tokenizer_file


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, learned from the labels of those given, rejects go.

    Each row goes by its own text, also where its id is null or repeats; a null text is an empty one. Columns stay as they are.
    """
    settle_executors(spark)
    return good_documents(docs, table(spark, sf_dir, "labels"))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts (A-Z lower-cased; null is empty) the row of largest doc_id stays, one row where id and text repeat."""
    settle_executors(spark)
    return exact_dedup(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near-duplicates the row of smallest doc_id stays (nulls last), one row where id and text repeat."""
    settle_executors(spark)
    return near_dedup(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a benchmark item, whole or in other words, go; each row by its own text. Without items none goes."""
    settle_executors(spark)
    return decontaminate(docs, table(spark, sf_dir, "benchmark"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row per piece of a document, with its place in a sequence; each row of docs is packed for itself, an empty text as one id."""
    settle_executors(spark)
    return pack_documents(docs, tokenizer_file("word_bpe_49k.json"))


STAGES = [("quality classifier", quality), ("exact dedup", exact), ("MinHash near-dedup", near), ("benchmark decontamination", benchmark), ("best-fit packing", packing)]
#: SQL cannot express the classifier, the sketches, the retrieval or the packing; tests/llm hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; what the stages before it wrote is dropped when the next has read it."""
    docs = table(spark, sf_dir, "documents")
    before = None
    for _, stage in STAGES:
        scratch = Scratch(spark)
        docs = scratch.keep(stage(spark, docs, sf_dir))
        settle(spark)
        if before is not None:
            before.drop()
        before = scratch
    return docs
