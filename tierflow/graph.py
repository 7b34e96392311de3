"""Graphs and set systems as DataFrames."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.functions.primitives import exclusive_scan
from tierflow.functions.weights import HEAVY, log_bound, symmetric_weight
from tierflow.plans.storage import steady_partitioning


class GraphError(ValueError):
    """Input that a method can't work on."""


@dataclass(frozen=True)
class Graph:
    """``edges(src, dst[, w])`` without self or duplicate edges; undirected graphs hold both directions."""

    edges: DataFrame
    vertices: DataFrame
    directed: bool = False
    #: Where edges have been packed away: the edges as they are stored, and a log of those that are dead.
    base: DataFrame | None = None
    dead: DataFrame | None = None

    @classmethod
    def of(cls, edges: DataFrame, vertices: DataFrame | None = None, directed: bool = False) -> Graph:
        """A graph with all ends of ``edges`` and the isolated ids of ``vertices``."""
        ends = edges.select(F.col("src").alias("id")).union(edges.select(F.col("dst").alias("id")))
        if vertices is not None:
            ends = ends.union(vertices.select("id"))
        return cls(edges, ends.distinct(), directed)

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    @property
    def weighted(self) -> bool:
        return "w" in self.edges.columns

    def validate(self) -> Graph:
        """Raises GraphError for null ends, self edges, duplicates and one-way edges of an undirected graph."""
        bad = self.edges.agg(
            F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("null ends"), F.count_if(F.col("src") == F.col("dst")).alias("self edges")
        ).first()
        faults = {k: n for k, n in bad.asDict().items() if n}
        if n := self.edges.groupBy("src", "dst").count().filter("count > 1").count():
            faults["duplicate edges"] = n
        if not self.directed:
            back = self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
            if n := self.edges.select("src", "dst").join(back, ["src", "dst"], "left_anti").count():
                faults["one-way edges"] = n
        if faults:
            raise GraphError(f"not a graph of this kind: {faults}")
        return self

    def _with(self, edges: DataFrame) -> Graph:
        return replace(self, edges=edges, base=None, dead=None)

    def n(self) -> int:
        return self.vertices.count()

    def steady(self):
        """Settings for rounds over this graph, in as many parts as its edges need."""
        return steady_partitioning(self.spark, self.edges.count())

    def out_degrees(self) -> DataFrame:
        """``id, d`` with 0 for isolated vertices."""
        return self._degrees("src")

    def in_degrees(self) -> DataFrame:
        return self._degrees("dst")

    def _degrees(self, end: str) -> DataFrame:
        counted = self.edges.groupBy(F.col(end).alias("id")).agg(F.count(F.lit(1)).alias("d"))
        return self.vertices.join(counted, "id", "left").select("id", F.coalesce("d", F.lit(0)).cast("long").alias("d"))

    def neighbours(self, v: int) -> DataFrame:
        return self.edges.filter(F.col("src") == v).select(F.col("dst").alias("id"))

    def reversed(self) -> Graph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return self._with(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def simplified(self) -> Graph:
        """Without self edges and duplicates; of weighted duplicates the lightest stays."""
        some = self.edges.filter("src <> dst")
        return self._with(some.groupBy("src", "dst").agg(F.min("w").alias("w")) if self.weighted else some.distinct())

    def symmetrized(self) -> Graph:
        both = self.edges.unionByName(self.reversed().edges)
        return replace(self._with(both).simplified(), directed=False)

    def induced(self, ids: DataFrame) -> Graph:
        """The subgraph of ``ids(id)``."""
        ids = ids.select("id")
        some = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return replace(self._with(some.select(self.edges.columns)), vertices=ids)

    def relabel(self) -> tuple[Graph, DataFrame]:
        """Dense ids from 0 in the order of the old ones, and the dictionary ``id, new_id``."""
        names = exclusive_scan(self.vertices.withColumn("_one", F.lit(1).cast("long")), "_one", ["id"], out="new_id").drop("_one")
        edges = self.edges
        for end in ("src", "dst"):
            edges = edges.join(names.withColumnRenamed("id", end), end).drop(end).withColumnRenamed("new_id", end)
        return replace(self._with(edges.select(self.edges.columns)), vertices=names.select(F.col("new_id").alias("id"))), names

    def with_log_weights(self) -> Graph:
        """Integer weights below log2 of the number of vertices."""
        return self._weighted(log_bound(self.n()))

    def with_heavy_weights(self, bound: int = HEAVY) -> Graph:
        return self._weighted(bound)

    def _weighted(self, bound: int) -> Graph:
        return self._with(self.edges.select("src", "dst", symmetric_weight("src", "dst", bound).alias("w")))


@dataclass(frozen=True)
class SetSystem:
    """``edges(set_id, elem_id)``, distinct; the universe is what the sets hold."""

    edges: DataFrame

    @classmethod
    def of(cls, edges: DataFrame, universe: DataFrame | None = None) -> SetSystem:
        """Checks that the sets hold all of ``universe(elem_id)``."""
        if universe is not None and universe.select("elem_id").join(edges, "elem_id", "left_anti").head(1):
            raise GraphError("an element is in no set")
        return cls(edges.select("set_id", "elem_id").distinct())

    @classmethod
    def from_graph(cls, graph: Graph) -> SetSystem:
        """Every vertex is a set, of its neighbours, and an element."""
        return cls(graph.edges.select(F.col("src").alias("set_id"), F.col("dst").alias("elem_id")))

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession
