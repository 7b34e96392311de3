"""Mixing sources to target weights by weighted fair queueing."""

from __future__ import annotations

from bisect import bisect_right
from itertools import accumulate

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierflow.llm.shared import WORD, Scratch, documents, partitions

#: Sources in code-point order weigh these, repeating; the mix has this share of all sizes and at most this many copies of a source.
WEIGHTS = (3, 1, 2)
SHARE = 1.5
COPIES = 2
#: A source is shuffled in 16 ** HEX slices of its hash order, and virtual time is cut in slices of 1 / TICKS.
HEX = 3
TICKS = 4096


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, copies: int = COPIES) -> DataFrame:
    """``no_source, src, source_size, target`` for ``sizes(no_source, src, source_size)``, a row per source.

    Budget goes to the sources by weight; none gets more than ``copies`` times
    its size, and what that leaves is dealt to the others by weight. In order of
    limit over weight the limited sources come first, so one pass over the
    sources settles all.
    """
    order = Window.orderBy("no_source", "src")
    ranked = sizes.withColumn("place", F.row_number().over(order) - 1).withColumn(
        "weight", F.element_at(F.array(*map(F.lit, weights)), (F.col("place") % len(weights) + 1).cast("int"))
    )
    budget = F.sum("source_size").over(Window.partitionBy()) * F.lit(float(share))
    by_ratio = Window.orderBy(F.col("source_size") * float(copies) / F.col("weight"), "place")
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    level = (F.col("budget") - F.coalesce(F.sum("limit").over(before), F.lit(0.0))) / F.sum("weight").over(by_ratio.rowsBetween(0, Window.unboundedFollowing))
    full = F.sum(F.when(F.col("full"), F.col("limit")).otherwise(0.0)).over(Window.partitionBy())
    open_weight = F.sum(F.when(~F.col("full"), F.col("weight")).otherwise(0)).over(Window.partitionBy())
    return (
        ranked.withColumn("budget", budget)
        .withColumn("limit", F.col("source_size") * float(copies))
        .withColumn("full", level * F.col("weight") >= F.col("limit"))
        .withColumn("target", F.when(F.col("full"), F.col("limit")).otherwise((F.col("budget") - full) * F.col("weight") / open_weight))
        .select("no_source", "src", "source_size", "target")
    )


def mix_schedule(docs: DataFrame, weights=WEIGHTS, share: float = SHARE) -> DataFrame:
    """One row per document of ``docs(doc_id, text, source, ...)``: how much of it the mix takes, and when.

    Returns ``doc_id, source, size, source_size, target, taken, finish_1, finish_2``. The documents of a
    source stand in the order of a hash of their ids. The k-th copy of a document ends at the virtual time
    (words of its source up to it) / target, and copies are served in order of that time until the words
    served would pass the budget. A null or empty text has size 0 and takes nothing; null is a source of its own;
    a null id counts as an empty one; rows equal in id and size are taken together or not at all.
    Other columns are not read; an empty table gives no rows.

    Running sums are taken in slices of a source's hash order, whose totals are summed first; the budget's
    cut is found in a histogram of virtual time and then within one slice of it. No source, however
    large, is in one task.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "mix")
    key = ["no_source", "src", "slice"]
    sized = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.col("source").isNull().alias("no_source"),
        F.coalesce("source", F.lit("")).alias("src"),
        word_count(F.col("text")).alias("size"),
        F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")).alias("h"),
    ).withColumn("slice", F.conv(F.substring("h", 1, HEX), 16, 10).cast("int"))
    sized = scratch.keep(sized, "sized")
    slices = scratch.keep(sized.groupBy(*key).agg(F.sum("size").alias("words")), "slices")
    goal = targets(slices.groupBy("no_source", "src").agg(F.sum("words").alias("source_size")), weights, share)
    earlier = Window.partitionBy("no_source", "src").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = slices.withColumn("before", F.coalesce(F.sum("words").over(earlier), F.lit(0))).join(goal, ["no_source", "src"])
    within = Window.partitionBy(*key).orderBy("h", "doc_id", "size")
    finish = lambda k: F.when(F.col("target") > 0, (F.col("upto") + F.col("source_size") * (k - 1)) / F.col("target"))
    timed = (
        sized.repartition(partitions(spark), *key)
        .withColumn("within", F.sum("size").over(within))
        .join(offsets.repartition(partitions(spark), *key).hint("merge"), key)
        .withColumn("upto", F.col("before") + F.col("within"))
        .select("doc_id", "no_source", "src", "size", "source_size", "target", "h", finish(1).alias("finish_1"), finish(2).alias("finish_2"))
    )
    timed = scratch.keep(timed, "timed")
    scratch.drop_all_but("timed")
    last = _cut(timed, share)
    taken = F.lit(0).cast("long")
    if last:
        for k in (1, 2):
            mine = F.struct(F.col(f"finish_{k}").alias("f"), F.col("h"), F.coalesce("doc_id", F.lit(-1)).alias("i"), F.lit(k).alias("k"))
            bound = F.struct(F.lit(last[0]).alias("f"), F.lit(last[1]).alias("h"), F.lit(last[2]).cast("long").alias("i"), F.lit(last[3]).alias("k"))
            taken = taken + F.when(F.col(f"finish_{k}").isNotNull() & (mine <= bound), F.col("size")).otherwise(0)
    return timed.select(
        "doc_id",
        F.when(~F.col("no_source"), F.col("src")).alias("source"),
        "size",
        "source_size",
        "target",
        taken.alias("taken"),
        "finish_1",
        "finish_2",
    )


def _cut(timed: DataFrame, share: float) -> tuple | None:
    """The last copy served: (finish, hash, id, copy)."""
    tick = F.least(F.floor(F.col("finish") * TICKS), F.lit(2 * TICKS)).cast("int")
    copies = (
        timed.filter("target > 0")
        .select("h", F.coalesce("doc_id", F.lit(-1)).alias("doc_id"), "size", F.explode(F.array(*(F.struct(F.col(f"finish_{k}").alias("finish"), F.lit(k).alias("copy")) for k in (1, 2)))).alias("c"))
        .select("h", "doc_id", "size", "c.*")
        .withColumn("tick", tick)
    )
    # At most 2 * TICKS + 1 rows come to the driver.
    ticks = copies.groupBy("tick").agg(F.sum("size").alias("words")).orderBy("tick").collect()
    if not ticks:
        return None
    budget = float(share) * (timed.agg(F.sum("size")).first()[0] or 0)
    ends = list(accumulate(r.words for r in ticks))
    at = bisect_right(ends, budget)
    order = Window.orderBy("finish", "h", "doc_id", "copy")
    for k in range(min(at, len(ticks) - 1), -1, -1):
        inside = copies.filter(F.col("tick") == ticks[k].tick).withColumn("upto", F.sum("size").over(order) + (ends[k - 1] if k else 0))
        row = inside.filter(F.col("upto") <= budget).agg(F.max(F.struct("finish", "h", "doc_id", "copy")).alias("m")).first().m
        if row:
            return tuple(row)
    return None


def serve(docs: DataFrame, weights=WEIGHTS, share: float = SHARE) -> DataFrame:
    """The mix itself: a row of ``docs`` for each copy taken, with ``mix_copy`` and ``mix_finish``, range-sorted by virtual time.

    Rows equal in id, source and size are taken alike, each as often as the schedule says.
    """
    plan = mix_schedule(docs, weights, share).filter("taken > 0").dropDuplicates(["doc_id", "source", "size"])
    times = F.expr("slice(array(struct(1 AS k, finish_1 AS f), struct(2 AS k, finish_2 AS f)), 1, cast(taken div size AS int))")
    copies = plan.select(F.col("doc_id").alias("_id"), F.col("source").alias("_of"), F.col("size").alias("_size"), F.explode(times).alias("_c"))
    own = docs.withColumn("_words", word_count(F.col("text")))
    same = F.col("doc_id").cast("long").eqNullSafe(F.col("_id")) & F.col("source").eqNullSafe(F.col("_of")) & (F.col("_words") == F.col("_size"))
    rows = own.join(copies, same).select(*docs.columns, F.col("_c.k").alias("mix_copy"), F.col("_c.f").alias("mix_finish"))
    return rows.repartitionByRange(partitions(docs.sparkSession), "mix_finish", "doc_id").sortWithinPartitions("mix_finish", "doc_id")


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_schedule(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


OP2_SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS h
  FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         row_number() OVER (ORDER BY (source IS NULL), source COLLATE "C") - 1 AS place
  FROM d GROUP BY source
), w AS (
  SELECT *, CASE place % 3 WHEN 0 THEN 3 WHEN 1 THEN 1 ELSE 2 END AS weight, source_size * 2.0::DOUBLE AS lim,
         sum(source_size) OVER ()::DOUBLE * 1.5::DOUBLE AS budget FROM s
), l AS (
  SELECT *, (budget - coalesce(sum(lim) OVER (ORDER BY lim / weight, place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))
            / sum(weight) OVER (ORDER BY lim / weight, place ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)::DOUBLE * weight >= lim AS is_full
  FROM w
), t AS (
  SELECT source, source_size, CASE WHEN is_full THEN lim ELSE (budget - sum(CASE WHEN is_full THEN lim ELSE 0.0 END) OVER ())
         * weight / sum(CASE WHEN is_full THEN 0 ELSE weight END) OVER ()::DOUBLE END AS target
  FROM l
), c AS (
  SELECT d.doc_id, d.h, d.size, t.source_size, t.target,
         sum(d.size) OVER (PARTITION BY d.source ORDER BY d.h, d.doc_id, d.size)::BIGINT AS upto
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), q AS (
  SELECT *, (upto + source_size * (k - 1))::DOUBLE / target AS finish FROM c, (VALUES (1), (2)) AS copies(k) WHERE target > 0
), g AS (
  SELECT *, sum(size) OVER (ORDER BY finish, h, doc_id, k) AS served FROM q
), m AS (
  SELECT doc_id, sum(size)::BIGINT AS taken FROM g WHERE served <= (SELECT 1.5 * sum(size) FROM d) GROUP BY doc_id
)
SELECT c.doc_id, c.size, c.source_size, c.target, coalesce(m.taken, 0)::BIGINT AS taken FROM c LEFT JOIN m USING (doc_id)
"""
