"""Array primitives over DataFrames: scan, reduce, filter, semisort, runs, first touch, least write, pack."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tierflow.plans.storage import partitions, stored


def exclusive_scan(df: DataFrame, value: str, order_by: Sequence[str], op: str = "sum", identity=0, by: Sequence[str] = (), out: str = "scan") -> DataFrame:
    """Each row with the combination of ``value`` over the rows before it, from ``identity`` on.

    With ``by`` each group has its own scan in a window. A scan over all rows
    takes two passes instead: rows are range-partitioned by ``order_by``, each
    partition's total is combined to an offset, and partitions scan on their
    own; no task sorts all rows.
    """
    combine, join = {"sum": (F.sum, lambda a, b: a + b), "max": (F.max, F.greatest), "min": (F.min, F.least)}[op]
    start = F.lit(identity)

    def before(window):
        return F.coalesce(combine(value).over(window.rowsBetween(Window.unboundedPreceding, -1)), start)

    if by:
        return df.withColumn(out, join(before(Window.partitionBy(*by).orderBy(*order_by)), start))
    spark = df.sparkSession
    ranged = stored(df.repartitionByRange(partitions(spark), *order_by).withColumn("_part", F.spark_partition_id()), "scan")
    # One row a partition.
    totals = ranged.groupBy("_part").agg(combine(value).alias("_total"))
    offsets = totals.select("_part", before_total(totals, combine, start).alias("_before"))
    own = before(Window.partitionBy("_part").orderBy(*order_by))
    return ranged.join(F.broadcast(offsets), "_part").withColumn(out, join(own, F.col("_before"))).drop("_part", "_before")


def before_total(totals: DataFrame, combine, start: Column) -> Column:
    """The combination of the partitions before; there are as many rows as partitions."""
    return F.coalesce(combine("_total").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), start)


def reduce_all(df: DataFrame, *exprs: Column) -> DataFrame:
    return df.agg(*exprs)


def keep(df: DataFrame, predicate: Column) -> DataFrame:
    return df.filter(predicate)


def semisort(df: DataFrame, key: str, parts: int | None = None) -> DataFrame:
    """Equal keys stand together; keys have no order among each other."""
    return df.repartition(parts or partitions(df.sparkSession), key).sortWithinPartitions(key)


def run_offsets(df: DataFrame, key: str) -> DataFrame:
    """``key, start, count`` of each group, as it lies when groups stand one after the other by key."""
    sizes = df.groupBy(key).agg(F.count(F.lit(1)).alias("count"))
    return exclusive_scan(sizes, "count", [key], out="start").select(key, "start", "count")


def first_touch(df: DataFrame, key: str, order: str, ties: Sequence[str] = ()) -> DataFrame:
    """One winner for each key: the touch that is least by ``order``, of equal ones the least by ``ties``, which are no columns of the result."""
    rest = [c for c in df.columns if c != key and c not in ties]
    return df.groupBy(key).agg(F.min_by(F.struct(*rest), F.struct(order, *ties)).alias("_w")).select(key, *(F.col(f"_w.{c}").alias(c) for c in rest))


def write_min(state: DataFrame, touches: DataFrame, key: str, value: str) -> DataFrame:
    """``state(key, value)`` with the least of its value and those of its touches, and whether that changed it."""
    least = touches.groupBy(key).agg(F.min(value).alias("_new"))
    lower = F.col("_new").isNotNull() & (F.col(value).isNull() | (F.col("_new") < F.col(value)))
    return state.join(least, key, "left").select(key, F.when(lower, F.col("_new")).otherwise(F.col(value)).alias(value), lower.alias("changed"))


def pack_indices(df: DataFrame, flag: str, order: Sequence[str]) -> DataFrame:
    """The rows with a true flag, numbered from 0 in order."""
    kept = df.filter(F.col(flag)).withColumn("_one", F.lit(1).cast("long"))
    return exclusive_scan(kept, "_one", order, out="position").drop("_one")
