"""Corpus pipeline: language ID, similarity join, decontamination, personal data, mixing.

Each stage gets what its predecessor kept and returns the columns of ``documents``; the last adds tokens, rate and copies to them. ``run``
writes every stage as Parquet in the shared folder, reads it again and deletes the table before. SQL cannot express the stages (models,
R-tree), so there is no oracle; ``tests/llm/test_pipeline.py`` compares them with brute force and runs odd rows through each.

Rows are told apart by doc_id where a stage says so; other columns may be null or of other tables' names (extra columns go)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitegraph.llm import decontaminate, jaccard_rtree, language_mixture, mixing, pii_crf
from sitegraph.session import discard, materialize, ship, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
ORACLE_SQL = None


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected: texts in no language (null, or without a letter). Without any row whose language is known nothing is rejected."""
    ship(spark)
    model = language_mixture.fit(docs)
    if not model.langs:
        return docs.select(*COLUMNS)
    return language_mixture.predict(docs, model, COLUMNS).filter("lang_pred <> 'und'").select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts linked by a Jaccard similarity of 0.8 on five words, the one with the smallest id stays. A text without an id stays
    (it cannot be named); rows that repeat id and text become one; of rows that share an id all stay or go, by their smallest group."""
    ship(spark)
    scratch: list[DataFrame] = []
    c = materialize(jaccard_rtree.link(docs, k=5, num=80, den=100, scratch=scratch).select("doc_id", "component_id"), "pipeline-groups")
    discard(*scratch)
    ids = c.filter("doc_id is not null").groupBy("doc_id").agg(F.min("component_id").alias("first"), F.count("*").alias("rows"))
    ids = materialize(ids, "pipeline-ids")
    kept = docs.join(ids.filter("first = doc_id").select("doc_id"), "doc_id", "left_semi").select(*COLUMNS)
    if not ids.filter("rows > 1 and first = doc_id").isEmpty():
        kept = kept.dropDuplicates(["doc_id", "text"])
    return kept.unionByName(docs.filter("doc_id is null").select(*COLUMNS))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected: texts that hold a benchmark item, row by row, whatever their ids."""
    ship(spark)
    return decontaminate.clean(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced by its kind in square brackets."""
    ship(spark)
    a = pii_crf.annotate(docs, keep=["doc_id", "lang", "source", "n_chars"], redact=True)
    changed = F.col("spans") != ""
    return a.select("doc_id", F.col("redacted").alias("text"), "lang", "source", F.when(changed, F.length("redacted").cast("long")).otherwise(F.col("n_chars")).alias("n_chars"))


def mixing_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rates that bring the expected tokens of the label domains to their targets; every document with its tokens, rate and copies."""
    m = mixing.mix(docs, mixing.domain_labels(table(spark, sf_dir, "labels")), mixing.TARGETS, keep=COLUMNS)
    return m.select(*COLUMNS, "n_tokens", F.round("rate", 6).alias("rate"), "copies")


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("mixing", mixing_weights),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        before, docs = docs, materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
        discard(before)
    return docs
