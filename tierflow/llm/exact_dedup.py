"""Exact deduplication against a persistent digest index, with built-in expressions only."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import SPACE, Scratch, join_groups, partitions, shared_root


def normalised(text: Column) -> Column:
    """Null as empty, each run of ASCII white space as one space."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE, " ")


def digest(text: Column) -> Column:
    return F.sha2(normalised(text), 256)


class DigestIndex:
    """Digests seen so far: ``(text_sha256, keep_id, batch_size)``, bucketed and sorted by digest.

    The table lives at ``path`` in a shared folder and is registered under
    ``name``; opening it again with the same path and number of buckets goes on
    with what it holds. ``buckets`` is fixed when the index is first made.
    """

    def __init__(self, spark: SparkSession, path: str, buckets: int | None = None):
        self.spark, self.path = spark, path
        self.name = "digest_index_" + uuid.uuid4().hex
        spark.sql(
            f"CREATE TABLE {self.name} (text_sha256 STRING, keep_id BIGINT, batch_size BIGINT) USING parquet "
            f"CLUSTERED BY (text_sha256) SORTED BY (text_sha256) INTO {buckets or partitions(spark)} BUCKETS LOCATION '{path}'"
        )

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def append(self, batch: DataFrame) -> DataFrame:
        """Add the digests of ``batch(doc_id, text_sha256)`` that the index lacks.

        Returns ``(text_sha256, keep_id, group_size)`` for the digests of the
        batch: the smallest id of the batch where the digest is new, else the id
        that the index already keeps.
        """
        scratch = Scratch(self.spark, "digest-batch")
        found = scratch.keep(
            batch.groupBy("text_sha256").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("group_size")), "groups"
        )
        known = self.rows().select("text_sha256", "keep_id")
        fresh = found.join(known.hint("merge"), "text_sha256", "left_anti")
        fresh.select("text_sha256", F.col("first_id").alias("keep_id"), F.col("group_size").alias("batch_size")).repartition(
            partitions(self.spark), "text_sha256"
        ).write.insertInto(self.name)
        return found.join(self.rows().select("text_sha256", "keep_id").hint("merge"), "text_sha256").select(
            "text_sha256", "keep_id", "group_size"
        )


def exact_dedup(docs: DataFrame, index: DigestIndex | None = None) -> DataFrame:
    """One row per document of ``docs(doc_id, text, ...)``: what its group of equal texts keeps.

    Returns ``doc_id, keep_id, group_size, kept, text_sha256``. A null text is
    an empty one; empty texts equal each other. Rows that repeat both id and
    text each get a row, marked alike. A null id is kept only where its group
    has no other. Columns other than these two are not read. An empty input gives no rows. With ``index`` the documents are one
    more batch: digests that it holds keep the id of the earlier batch.
    """
    spark = docs.sparkSession
    index = index or DigestIndex(spark, f"{shared_root(spark)}/digest-index-{uuid.uuid4().hex}")
    scratch = Scratch(spark, "digests")
    batch = scratch.keep(docs.select(F.col("doc_id").cast("long").alias("doc_id"), digest(F.col("text")).alias("text_sha256")), "batch")
    groups = scratch.keep(index.append(batch), "groups")
    joined = join_groups(batch, groups, "text_sha256", "group_size")
    return joined.select(
        "doc_id",
        "keep_id",
        "group_size",
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
        "text_sha256",
    )


def keep_first(docs: DataFrame, index: DigestIndex | None = None) -> DataFrame:
    """The documents that ``exact_dedup`` keeps, with their columns; of rows equal in id and text, one."""
    own = "_kept_sha256"
    marked = exact_dedup(docs, index).filter("kept").groupBy("doc_id", "text_sha256").count()
    kept = Scratch(docs.sparkSession, "kept").keep(marked, "kept")
    pairs = docs.withColumn(own, digest(F.col("text"))).join(
        kept.select(F.col("doc_id").alias("_kept_id"), F.col("text_sha256").alias("_kept_of")),
        F.col("doc_id").eqNullSafe(F.col("_kept_id")) & (F.col(own) == F.col("_kept_of")),
        "left_semi",
    )
    if kept.filter("count > 1").head(1):
        pairs = pairs.dropDuplicates(["doc_id", own])
    return pairs.select(docs.columns)


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


OP10_SQL = r"""
WITH d AS (
  SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents
), g AS (SELECT text_sha256, min(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY 1)
SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id AS kept, d.text_sha256 FROM d JOIN g USING (text_sha256)
"""
