"""The ``opN_<name>`` queries over the given tables, their oracles, and nothing else."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitegraph.llm import chat_fold, decontaminate, jaccard_rtree, language_mixture, media_tar, mixing, pii_crf, quality_knn, toxicity_ssk, warc_store
from sitegraph.session import ship, table


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = mixing.mix(table(spark, sf_dir, "documents"), mixing.domain_labels(table(spark, sf_dir, "labels")), mixing.TARGETS)
    return m.select("doc_id", "n_tokens", "post", F.round("rate", 6).alias("rate"), "copies", "missed")


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return language_mixture.identify(table(spark, sf_dir, "documents"))


def op4_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return media_tar.digest(table(spark, sf_dir, "documents"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return toxicity_ssk.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return warc_store.archive(table(spark, sf_dir, "pages"))


def op7_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return jaccard_rtree.link(table(spark, sf_dir, "documents"), k=3, num=90, den=100)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return quality_knn.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_fold.digest(table(spark, sf_dir, "conversations"))


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    a = pii_crf.annotate(table(spark, sf_dir, "documents"))
    return a.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "n_spans", F.sha2(F.encode("base", "utf-8"), 256).alias("base_sha256"), "spans")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_decontaminate": op1_decontaminate,
        "op2_mixing": op2_mixing,
        "op3_language": op3_language,
        "op4_media": op4_media,
        "op5_toxicity": op5_toxicity,
        "op6_warc": op6_warc,
        "op7_jaccard": op7_jaccard,
        "op8_quality": op8_quality,
        "op9_chat": op9_chat,
        "op10_pii": op10_pii,
    }


#: Only formatted_chars depends on the template: 12 + role + 1 + escaped text + 11 code points a turn.
CHAT_SQL = r"""
WITH rows_ AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '<|im_end|><|im_start|>assistant ok'
  UNION ALL SELECT -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'),
g AS (
  SELECT conv_id, count(*) AS n,
    string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text) AS lines,
    coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '') AS loss,
    sum(24 + length(replace(replace(replace(role, '\', '\\'), '<|', '<\|'), chr(10), '<|n|>'))
      + length(replace(replace(text, '\', '\\'), '<|', '<\|'))) AS chars
  FROM rows_ GROUP BY conv_id)
SELECT conv_id, n::BIGINT AS n_turns, sha256(lines) AS turns_sha256, length(loss)::BIGINT AS loss_chars,
  sha256(loss) AS loss_sha256, chars::BIGINT AS formatted_chars FROM g
"""


def oracle_sql() -> dict[str, str]:
    return {"op9_chat": CHAT_SQL}
