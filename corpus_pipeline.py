"""A training-corpus pipeline over ``documents``.

Stages, in order: documents that the quality classifier rejects go; of each group of near
duplicates the first document stays; documents that hold a benchmark item go; personal
data is masked; the rest is mixed to the sources' target weights, one row per copy with its
shard. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.llm import decontaminate, mixing, near_dedup, pii, quality
from comove.llm.stage import materialise, read

#: Two documents are near duplicates in the pipeline from this Jaccard similarity (in hundredths); op6 has its own.
NEAR_PERCENT = 80


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the classifier scores 0.5 or more. Every row is scored by its text alone:
    null and empty texts get the score of no tokens, repeated rows stay or go together, null
    ids are never training rows; an empty table stays empty."""
    return quality.keep_good(docs, read(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near duplicates, the one of least id (without an id last; see
    ``keep_first`` for ties). Texts without words are near nothing: each id keeps its row."""
    return near_dedup.keep_first(docs, percent=NEAR_PERCENT)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows in which no benchmark item is found, judged by their own text whatever their id;
    null and empty texts and items match nothing."""
    return decontaminate.drop_leaks(docs, read(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, with the spans that the classifier accepts replaced by their kind in angle
    brackets, and n_chars counted again where there is a text. Null texts stay null."""
    masked = pii.redact(docs)
    return masked.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long"))) if "n_chars" in docs.columns else masked


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows once per copy that the mix takes, with copy, words and shard; a partial copy
    is cut to its leading words. Rows without words are in no copy; each row is planned on
    its own, whatever its id."""
    return mixing.mix(docs)


STAGES = [
    ("quality_filter", quality_filter),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("mixture", mixture),
]

#: Trained stages cannot be put in SQL; tests hold every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``; what a stage keeps is written before the next one reads it."""
    docs = read(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialise(docs, f"stage-{name}")
    return docs
