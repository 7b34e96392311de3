"""Frontier methods: breadth-first search, bounded reach, components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierflow.graph import Graph, GraphError
from tierflow.operators.buckets import make_buckets
from tierflow.operators.store import EdgeStore


def require_vertex(graph: Graph, source: int) -> None:
    if not graph.vertices.filter(F.col("id") == source).head(1):
        raise GraphError(f"vertex {source} is not in the graph")


def bfs(graph: Graph, source: int) -> DataFrame:
    """``id, level, parent``: null level where there is no path; the parent is the least of the level before. Levels are buckets."""
    require_vertex(graph, source)
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst")) as store:
        at_source = F.when(F.col("id") == source, F.lit(0)).cast("long")
        b = make_buckets(graph.vertices.select("id", at_source.alias("level"), F.lit(None).cast("long").alias("parent")), F.col("level"), impl="exact")
        while True:
            level, front = b.next_bucket()
            if level is None:
                return b.rows().select("id", "level", "parent")
            edges, read = store.out_of(front.df, b.size)
            touches = edges.groupBy(F.col("dst").alias("id")).agg(F.min("src").alias("by"))
            new, below = F.col("level").isNull(), F.lit(level + 1).cast("long")
            b.revise(touches, F.when(new, below), {"level": F.when(new, below).otherwise(F.col("level")), "parent": F.when(new, F.col("by")).otherwise(F.col("parent"))}, edges_read=read)


def reach_sql(graph: Graph, source: int, hops: int) -> DataFrame:
    """``id, hops``: the vertices within so many edges, by a recursive query."""
    graph.edges.select("src", "dst").createOrReplaceTempView("tierflow_reach_edges")
    return graph.spark.sql(
        f"""WITH RECURSIVE walk(id, hops) AS (
              SELECT CAST({int(source)} AS BIGINT), 0
              UNION ALL
              SELECT e.dst, w.hops + 1 FROM walk w JOIN (SELECT DISTINCT src, dst FROM tierflow_reach_edges) e ON e.src = w.id WHERE w.hops < {int(hops)}
            ) SELECT id, min(hops) AS hops FROM walk GROUP BY id"""
    )


def connected_components(graph: Graph) -> DataFrame:
    """``id, component``, the least id of each; vertices whose label changed are one bucket and pass it on."""
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst")) as store:
        b = make_buckets(graph.vertices.select("id", F.col("id").alias("component")), F.lit(0), impl="exact")
        while True:
            cur, front = b.next_bucket()
            if cur is None:
                return b.rows().select("id", "component")
            edges, read = store.out_of(front.df, b.size, keep=("component",))
            touches = edges.groupBy(F.col("dst").alias("id")).agg(F.min("component").alias("lower"))
            lower = F.col("lower") < F.col("component")
            b.revise(touches, F.when(lower, F.lit(0).cast("long")), {"component": F.least("lower", "component")}, edges_read=read)
