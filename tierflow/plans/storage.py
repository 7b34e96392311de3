"""Shared storage, lineage cuts and plan settings that every multi-round method uses."""

from __future__ import annotations

import re
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, Observation, SparkSession

#: A side of a join is broadcast only below so many rows of a few integers each (about 64 MB), as counted.
BROADCAST_ROWS = 2_000_000
#: Rows that a part of a multi-round method has at least; small inputs get few parts, as adaptive planning would coalesce them.
PART_ROWS = 1 << 18


def shared_root(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. A local session without one gets a temporary folder; a cluster must name one."""
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir")
    if not context.getCheckpointDir():
        if not named and not re.fullmatch(r"local(\[.*\])?", context.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="tierflow-"))
    return (named or context.getCheckpointDir()).rstrip("/")


def delete(spark: SparkSession, where: str) -> None:
    """Remove a folder of the shared storage."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` written once as Parquet to the shared folder and read back."""
    where = f"{shared_root(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(where)
    return df.sparkSession.read.schema(df.schema).parquet(where)


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed once, its lineage cut by a reliable checkpoint; its partitioning stays known to the planner.

    The estimated size and the conditions that the planner keeps of the plan behind a checkpoint are dropped: estimates of
    joins are products, and from round to round they would grow to numbers that take longer to multiply than the round takes.
    """
    spark = df.sparkSession
    shared_root(spark)
    out = df.checkpoint(eager=True)
    plan, jvm = out._jdf.queryExecution().analyzed(), spark.sparkContext._jvm
    nothing = jvm.scala.Option.empty()
    bare = plan.copy(plan.output(), plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), plan.isStreaming(), plan.stream(), spark._jsparkSession, nothing, nothing)
    return DataFrame(jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, bare), spark)


def cut_measured(df: DataFrame, columns: list[str], **measures: Column) -> tuple[DataFrame, dict]:
    """``columns`` of ``df`` as ``cut`` gives them, and aggregates over ``df`` that the same job takes on its way."""
    seen = Observation()
    out = cut(df.observe(seen, *(c.alias(name) for name, c in measures.items())).select(*columns))
    return out, seen.get


def drop_cut(df: DataFrame) -> None:
    """Delete the files behind a table that ``cut`` made, once nothing reads it any more."""
    where = df._jdf.queryExecution().analyzed().rdd().getCheckpointFile()
    if where.isDefined():
        delete(df.sparkSession, where.get())


@contextmanager
def settings(spark: SparkSession, fixed: dict[str, str]):
    """Session settings for a while; those that had no value get none again."""
    before = {name: spark.conf.get(name, None) for name in fixed}
    for name, value in fixed.items():
        spark.conf.set(name, value)
    try:
        yield
    finally:
        for name, value in before.items():
            if value is None:
                spark.conf.unset(name)
            else:
                spark.conf.set(name, value)


@contextmanager
def steady_partitioning(spark: SparkSession, rows: int | None = None):
    """Adaptive re-planning off: a state that is checkpointed under it keeps its hash partitioning from round to round.

    ``rows`` to go over in a round are dealt in parts of about PART_ROWS, as many as the session shuffles to at most.
    """
    fixed = {"spark.sql.adaptive.enabled": "false"}
    if rows is not None:
        fixed["spark.sql.shuffle.partitions"] = str(max(1, min(partitions(spark), -(-rows // PART_ROWS))))
    with settings(spark, fixed):
        yield


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
