"""Corpus pipeline: quality, near duplicates, benchmark leaks, secrets, mix.

Every stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return
the columns of documents. ``run`` writes each stage's rows to the shared folder and reads them for the next.

Every stage takes nulls in any column, empty and very long texts, repeated rows, empty tables and columns of any name, as
its operator's docstring states: null and empty texts are scored, are no copies of each other, overlap nothing and hold no
secrets, but have no words for the mix, which does not take them. An empty table stays empty. Of rows that repeat each
other one is left after the second stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from headmod.llm import decontaminate, mixing, near_duplicates, quality_classifier, secrets
from headmod.llm.common import read_table, saved


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts; it learns from the labels of the folds that are not held out."""
    return quality_classifier.accepted(docs, quality_classifier.quality_model(docs, read_table(spark, sf_dir, "labels")))


def near_duplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near and exact copies."""
    return near_duplicates.keep_one(docs)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without an overlap with a benchmark item."""
    return decontaminate.without_overlaps(docs, read_table(spark, sf_dir, "benchmark"))


def secret_marks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with every secret replaced by a mark; their length follows."""
    out = secrets.redact(docs, secrets.train(secrets.labelled_samples(spark)))
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in out.columns else out


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents cut to the blocks that the mix draws, with size, source_size, target, taken (words, repeats counted) and draws."""
    out = mixing.mixed_rows(docs)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in out.columns else out


STAGES = [
    ("quality_classifier", quality),
    ("ngram_jaccard_join", near_duplicate),
    ("benchmark_decontamination", benchmark_leaks),
    ("secret_scan", secret_marks),
    ("source_mixing", mix),
]

#: No SQL twin: a trained network, hashed bands and seeded draws are not SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = saved(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
