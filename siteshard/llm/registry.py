"""The thin queries of the operators and their SQL, as __spark_entry__.py registers them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from siteshard.llm.chat_format import collapse_and_render
from siteshard.llm.common import table
from siteshard.llm.decontaminate import contaminated
from siteshard.llm.exact_dedup import exact_groups
from siteshard.llm.line_dedup import dedup_lines
from siteshard.llm.near_dedup import near_classes
from siteshard.llm.packing import pack_documents
from siteshard.llm.quality import classify
from siteshard.llm.repeated_bytes import remove_repeated
from siteshard.llm.token_counts import count_tokens
from siteshard.llm.url_filter import judge


def tokenizer_file(name: str) -> str:
    from siteshard import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents"))


OP1_SQL = """
WITH d AS (
  SELECT doc_id, sha256(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS text_sha256
  FROM documents
), g AS (
  SELECT text_sha256, max(doc_id) AS keep_id, CAST(count(*) AS BIGINT) AS group_size FROM d GROUP BY 1
)
SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id IS NOT DISTINCT FROM g.keep_id AS kept, d.text_sha256
FROM d JOIN g USING (text_sha256)
"""


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(table(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_removed", F.sha2("text", 256).alias("kept_sha256"))


OP4_SQL = """
WITH l AS (
  SELECT doc_id, i, line, lead(line, 1) OVER w AS l1, lead(line, 2) OVER w AS l2
  FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
               unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS i FROM documents)
  WINDOW w AS (PARTITION BY doc_id ORDER BY i)
), win AS (
  SELECT doc_id, i, row_number() OVER (PARTITION BY line, l1, l2 ORDER BY doc_id, i) AS nth FROM l WHERE l2 IS NOT NULL
), gone AS (
  SELECT DISTINCT doc_id, i + k AS i FROM win, (SELECT unnest([0, 1, 2]) AS k) WHERE nth > 1
)
SELECT l.doc_id, CAST(count(*) AS BIGINT) AS n_lines, CAST(count(gone.i) AS BIGINT) AS n_removed,
       sha256(coalesce(string_agg(l.line, chr(10) ORDER BY l.i) FILTER (gone.i IS NULL), '')) AS kept_sha256
FROM l LEFT JOIN gone ON l.doc_id = gone.doc_id AND l.i = gone.i GROUP BY l.doc_id
"""


def op5_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return collapse_and_render(table(spark, sf_dir, "conversations")).select("conv_id", "n_turns", "n_copies", F.length("text").cast("long").alias("n_chars"), F.sha2("text", 256).alias("text_sha256"))


OP5_SQL = """
WITH t AS (
  SELECT conv_id, turn, '<|' || coalesce(role, '') || '|>' || chr(10) || coalesce(text, '') || '<|end|>' || chr(10) AS part,
         row_number() OVER w AS k, lead(1) OVER w IS NULL AS last
  FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)
), p AS (
  SELECT conv_id, k, last, string_agg(part, '') OVER (PARTITION BY conv_id ORDER BY k ROWS UNBOUNDED PRECEDING) AS said FROM t
), whole AS (
  SELECT k, said, min(conv_id) AS conv_id, count(*) AS n_copies FROM p WHERE last GROUP BY 1, 2
)
SELECT conv_id, CAST(k AS BIGINT) AS n_turns, CAST(n_copies AS BIGINT) AS n_copies, CAST(length(said) AS BIGINT) AS n_chars, sha256(said) AS text_sha256
FROM whole WHERE NOT EXISTS (SELECT 1 FROM p WHERE NOT p.last AND p.k = whole.k AND p.said = whole.said)
"""


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"), tokenizer_file("word_bpe_49k.json"))


def op7_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_classes(table(spark, sf_dir, "documents"))


def op8_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))


def op10_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeated(table(spark, sf_dir, "documents"), with_bytes=False)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_exact_dedup": op1_exact_dedup,
    "op2_quality_classifier": op2_quality_classifier,
    "op3_token_counts": op3_token_counts,
    "op4_line_dedup": op4_line_dedup,
    "op5_chat_format": op5_chat_format,
    "op6_best_fit_packing": op6_best_fit_packing,
    "op7_minhash_near_dedup": op7_minhash_near_dedup,
    "op8_benchmark_decontamination": op8_benchmark_decontamination,
    "op9_url_filter": op9_url_filter,
    "op10_suffix_array_dedup": op10_suffix_array_dedup,
}

ORACLE_SQL: dict[str, str] = {
    "op1_exact_dedup": OP1_SQL,
    "op4_line_dedup": OP4_SQL,
    "op5_chat_format": OP5_SQL,
}
