"""Corpus pipeline: quality, exact dedup, near dedup, decontamination and mixing over ``documents``.

Each stage takes (spark, docs, sf_dir) and all but the last return the columns of ``documents``; ``run`` writes what a
stage returns as Parquet in the shared folder and hands it on as the next one's documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.decontaminate import drop_contaminated
from tierflow.llm.exact_dedup import keep_first
from tierflow.llm.mixing import mix_schedule
from tierflow.llm.ngram_join import ngram_jaccard_components
from tierflow.llm.quality import keep_quality
from tierflow.llm.shared import DOCUMENT_COLUMNS, Scratch

#: Near copies share five-word shingles to this percentage, as an exact Jaccard similarity.
NEAR_WORDS, NEAR_PERCENT = 5, 80


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose perplexity is usual for trusted text of their language."""
    return keep_quality(docs.select(*DOCUMENT_COLUMNS), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts, the smallest id."""
    return keep_first(docs.select(*DOCUMENT_COLUMNS))


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies, the smallest id."""
    docs = docs.select(*DOCUMENT_COLUMNS)
    groups = ngram_jaccard_components(docs, NEAR_WORDS, NEAR_PERCENT)
    gone = groups.filter("doc_id <> component_id").select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone, F.col("doc_id") == F.col("_gone"), "left_anti").select(*DOCUMENT_COLUMNS)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of a benchmark item."""
    return drop_contaminated(docs.select(*DOCUMENT_COLUMNS), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What the mix takes: ``doc_id, source, size, source_size, target, taken`` of each document with a copy in it."""
    plan = mix_schedule(docs.select(*DOCUMENT_COLUMNS)).filter("taken > 0")
    return plan.select("doc_id", "source", "size", "source_size", "target", "taken")


STAGES = [("quality", quality), ("exact", exact), ("near", near), ("decontaminate", decontaminate), ("mix", mix)]

#: The quality model and the alignment are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
