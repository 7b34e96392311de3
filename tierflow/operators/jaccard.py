"""All pairs of sets with a Jaccard similarity from a bound on, exactly."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierflow.plans.storage import stored

#: Similarities are rounded to so many places before they are compared with the bound.
PLACES = 6
#: Two sets must meet at one element more for each STEP elements of the smaller one, at MOST_MET at most.
STEP, MOST_MET = 64, 16


def _meetings(n: Column) -> Column:
    """At how many elements sets must meet, the smaller of which has ``n``; it rises with ``n``."""
    return F.least(F.lit(MOST_MET), F.lit(1) + F.floor(n / STEP))


def jaccard_pairs(given: DataFrame, least: float) -> DataFrame:
    """``src, dst, w``: each pair ``src < dst`` of sets in ``given(set_id, elems)`` whose similarity, rounded, is ``least`` or more, with copies listed out."""
    near, listed = jaccard_classes(given, least)
    other = listed.select(F.col("rep").alias("dst"), F.col("set_id").alias("b"))
    apart = near.join(listed.withColumnRenamed("rep", "src"), "src").join(other, "dst").select(F.least("set_id", "b").alias("src"), F.greatest("set_id", "b").alias("dst"), "w")
    same = listed.join(other, F.col("rep") == F.col("dst")).filter("set_id < b").select(F.col("set_id").alias("src"), F.col("b").alias("dst"), F.lit(1.0).alias("w"))
    return apart.unionByName(same)


def jaccard_classes(given: DataFrame, least: float) -> tuple[DataFrame, DataFrame]:
    """``src, dst, w`` of the pairs of different sets, as the least id of each stands for its copies, and ``rep, set_id`` of all ids.

    ``elems`` is an array without repeats, one row a set. Elements are numbered from the rarest on. Equal sets are one
    class, compared once. Two classes meet at elements that lie in the first places of both,
    as many as a pair of that similarity can't avoid, and only if what is left of both behind that element is enough. No
    element is too frequent to meet at. One such element is weak evidence between large sets, so their first places go further, by as
    many as they must meet at besides: the first k elements that a pair with at least s shared ones has in common have s - k + 1 or more
    behind them, themselves included, in both sets. Only pairs that met so often have their whole sets compared.
    """
    bound = least - 0.5 * 10.0**-PLACES
    rows = given.filter("set_id IS NOT NULL").select("set_id", F.size("elems").cast("long").alias("n"), F.explode("elems").alias("elem"))
    # Numbers rise with the frequency; an element of one set alone comes before all others and can't be shared.
    numbered = stored(rows.groupBy("elem").agg(F.count(F.lit(1)).alias("df")).filter("df > 1").orderBy("df", "elem").select("elem", F.monotonically_increasing_id().alias("num")), "elements")
    every = stored(rows.join(numbered, "elem", "left").groupBy("set_id").agg(F.first("n").alias("n"), F.array_sort(F.collect_list("num")).alias("nums")), "sets")
    # A set with an element of its own equals no other.
    key = F.struct(F.sha2(F.col("nums").cast("string"), 256).alias("nums"), F.when(F.col("n") > F.size("nums"), F.col("set_id")).alias("own"))
    named = stored(every.select(key.alias("key"), "set_id"), "keys")
    listed = stored(named.join(named.groupBy("key").agg(F.min("set_id").alias("rep")), "key").select("rep", "set_id"), "classes")
    twins = listed.filter("rep <> set_id").select("set_id")
    sets = every.join(twins, "set_id", "left_anti").withColumnRenamed("set_id", "rep")

    met = _met(sets, bound)
    b = sets.select(F.col("rep").alias("rep_b"), F.col("n").alias("n_b"), F.col("nums").alias("nums_b"))
    both = met.join(sets, "rep").join(b, "rep_b").select("rep", "rep_b", "n", "n_b", F.size(F.array_intersect("nums", "nums_b")).alias("both"))
    near = both.select("rep", "rep_b", F.round(F.col("both") / (F.col("n") + F.col("n_b") - F.col("both")), PLACES).alias("w")).filter(F.col("w") >= least)

    pairs = near.select(F.least("rep", "rep_b").alias("src"), F.greatest("rep", "rep_b").alias("dst"), "w")
    return pairs, listed


def _met(sets: DataFrame, bound: float) -> DataFrame:
    """``rep, rep_b``: the pairs of ``sets(rep, n, nums)`` that meet often enough to be of that similarity, the smaller set first."""
    placed = sets.select("rep", "n", (F.col("n") - F.size("nums")).alias("alone"), F.posexplode("nums").alias("at", "num")).select("rep", "n", "num", (F.col("n") - F.col("at") - F.col("alone")).alias("left"))
    # The shared elements of a pair are at least these of the smaller set, and of the larger one; meetings are never more than they are.
    least_few = lambda n: F.ceil(n * (2 * bound / (1 + bound)) - 1e-9)
    needed = lambda n: F.greatest(F.lit(1), F.least(_meetings(n), least_few(n)))
    few = placed.filter(F.col("left") > least_few(F.col("n")) - needed(F.col("n")))
    many = placed.filter(F.col("left") > F.ceil(F.col("n") * bound - 1e-9) - _meetings(F.col("n"))).select(F.col("rep").alias("rep_b"), F.col("n").alias("n_b"), "num", F.col("left").alias("left_b"))
    ordered = (F.col("n") < F.col("n_b")) | ((F.col("n") == F.col("n_b")) & (F.col("rep") < F.col("rep_b")))
    sizes = F.col("n") >= F.col("n_b") * bound - 1e-9
    enough = F.least("left", "left_b") + needed(F.col("n")) - 1 >= (F.col("n") + F.col("n_b")) * (bound / (1 + bound)) - 1e-9
    met = few.join(many, "num").filter(ordered & sizes & enough).groupBy("rep", "rep_b").agg(F.count(F.lit(1)).alias("times"), F.first("n").alias("n"))
    return met.filter(F.col("times") >= needed(F.col("n"))).select("rep", "rep_b")
