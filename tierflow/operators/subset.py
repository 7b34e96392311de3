"""Subsets of vertices, with or without a value, and maps and filters over them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class VertexSubset:
    """``df(id[, val])`` with distinct ids; ``val`` may have any type."""

    df: DataFrame

    @classmethod
    def of(cls, spark, ids) -> VertexSubset:
        return cls(spark.createDataFrame([(int(i),) for i in ids], "id long"))

    def size(self) -> int:
        return self.df.count()

    def is_empty(self) -> bool:
        return not self.df.head(1)

    def contains(self, v: int) -> bool:
        return bool(self.df.filter(F.col("id") == v).head(1))

    def pairs(self) -> DataFrame:
        """``id, val``; without values ``val`` is null."""
        return self.df if "val" in self.df.columns else self.df.withColumn("val", F.lit(None))

    def ids(self) -> DataFrame:
        return self.df.select("id")

    def union(self, other: VertexSubset) -> VertexSubset:
        return VertexSubset(self.ids().union(other.ids()).distinct())

    def intersect(self, other: VertexSubset) -> VertexSubset:
        return VertexSubset(self.df.join(other.ids(), "id", "left_semi"))

    def minus(self, other: VertexSubset) -> VertexSubset:
        return VertexSubset(self.df.join(other.ids(), "id", "left_anti"))


def vertex_map(state: DataFrame, subset: VertexSubset, updates: dict[str, Column], keep: Column) -> tuple[DataFrame, VertexSubset]:
    """A new state with ``updates`` made for the subset's rows, and those rows of it where ``keep`` holds, judged before."""
    inside = subset.ids().withColumn("_in", F.lit(True))
    joined = state.join(inside, "id", "left")
    changed = joined.select(*(F.when(F.col("_in"), updates[c]).otherwise(F.col(c)).alias(c) if c in updates else F.col(c) for c in state.columns))
    return changed, VertexSubset(state.join(subset.ids(), "id", "left_semi").filter(keep).select("id"))


def vertex_filter(subset: VertexSubset, predicate: Column) -> VertexSubset:
    return VertexSubset(subset.df.filter(predicate))
