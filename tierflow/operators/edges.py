"""Edge map and its relatives: traversals from a subset of the vertices."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierflow.graph import Graph
from tierflow.operators.subset import VertexSubset
from tierflow.plans.storage import BROADCAST_ROWS, stored

#: A subset with more than this share of all edges (and itself) is pulled, a smaller one pushes.
DENSE_SHARE = 1 / 20


def small(df: DataFrame, rows: int | None) -> DataFrame:
    """Marked for broadcast if it has a counted number of rows below the bound."""
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_ROWS else df


def choose_mode(graph: Graph, subset: VertexSubset) -> tuple[str, int]:
    """``push`` or ``pull`` by the out-degrees of the subset, and its size."""
    size = subset.size()
    out = graph.edges.join(small(subset.ids().withColumnRenamed("id", "src"), size), "src", "left_semi").count()
    return ("pull" if out + size > DENSE_SHARE * graph.edges.count() else "push"), size


def edges_from(graph: Graph, subset: VertexSubset, mode: str = "auto", keep_value: bool = False) -> DataFrame:
    """The edges out of a subset, with ``val`` of their source if asked.

    ``push`` broadcasts a small subset to where edges lie; ``pull`` deals both
    by the joined key. Both give the same rows.
    """
    size = None
    if mode == "auto":
        mode, size = choose_mode(graph, subset)
    elif mode == "push":
        size = subset.size()
    side = (subset.pairs() if keep_value else subset.ids()).withColumnRenamed("id", "src")
    side = small(side, size) if mode == "push" else side.hint("shuffle_hash")
    return graph.edges.join(side, "src", "inner" if keep_value else "left_semi")


def edge_map(graph: Graph, subset: VertexSubset, apply: Column, targets: DataFrame | None = None, cond: Column | None = None, mode: str = "auto", state: DataFrame | None = None) -> VertexSubset:
    """Targets of edges out of the subset for which ``apply`` holds; only those in ``targets``, or with ``cond`` on ``state(id, ...)``, are tried."""
    if mode == "auto":
        mode, _ = choose_mode(graph, subset)
    if mode == "pull":
        return _pull(graph, subset, apply, targets, cond, state)
    edges = edges_from(graph, subset, mode)
    if state is not None and cond is not None:
        edges = edges.join(state.filter(cond).select(F.col("id").alias("dst")), "dst", "left_semi")
    if targets is not None:
        edges = edges.join(targets.select(F.col("id").alias("dst")), "dst", "left_semi")
    return VertexSubset(edges.filter(apply).select(F.col("dst").alias("id")).distinct())


def _pull(graph: Graph, subset: VertexSubset, apply: Column, targets: DataFrame | None, cond: Column | None, state: DataFrame | None) -> VertexSubset:
    """The dense form: targets look for one edge from the subset and stop at the first, so nothing is aggregated; edges are dealt by target."""
    tried = graph.vertices.select("id") if state is None else state.filter(cond).select("id") if cond is not None else state.select("id")
    if targets is not None:
        tried = tried.join(targets.select("id"), "id", "left_semi")
    hits = edges_from(graph, subset, "pull").filter(apply).select(F.col("dst").alias("id"))
    return VertexSubset(tried.join(hits.hint("shuffle_hash"), "id", "left_semi"))


def edge_map_reduce(graph: Graph, subset: VertexSubset, mapped: Column, reduce_with, update: Column, mode: str = "auto") -> VertexSubset:
    """Each target with ``update`` of the reduction (column ``red``) of ``mapped`` over its edges out of the subset; a null update drops it."""
    edges = edges_from(graph, subset, mode, keep_value="val" in subset.df.columns)
    reduced = edges.groupBy(F.col("dst").alias("id")).agg(reduce_with(mapped).alias("red"))
    return VertexSubset(reduced.select("id", update.alias("val")).filter("val IS NOT NULL"))


def edge_map_sum(graph: Graph, subset: VertexSubset, update: Column | None = None, mode: str = "auto") -> VertexSubset:
    """How many edges out of the subset lead to each target."""
    return edge_map_reduce(graph, subset, F.lit(1).cast("long"), F.sum, F.col("red") if update is None else update, mode)


#: Edges are rewritten when more than this share of them has been packed away.
PACK_SHARE = 0.5


def edge_map_filter(graph: Graph, subset: VertexSubset, wanted: DataFrame, pack: bool = False) -> tuple[VertexSubset, Graph]:
    """For each vertex of the subset the number of its neighbours in ``wanted(id)``, 0 included.

    With ``pack`` the second result lacks the edges of the subset to other neighbours; the given graph stays as it is. Only those
    edges are written: a log of dead edges stands beside the edges and is taken off when they are read, until more than PACK_SHARE are dead.
    """
    mine = edges_from(graph, subset)
    good = mine.join(wanted.select(F.col("id").alias("dst")), "dst", "left_semi")
    counted = good.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("val"))
    counts = subset.ids().join(counted, "id", "left").select("id", F.coalesce("val", F.lit(0)).cast("long").alias("val"))
    if pack:
        bad = mine.join(wanted.select(F.col("id").alias("dst")), "dst", "left_anti").select("src", "dst")
        dead = stored(bad if graph.dead is None else graph.dead.unionByName(bad), "dead-edges")
        base = graph.edges if graph.base is None else graph.base
        live = base.join(dead.hint("shuffle_hash"), ["src", "dst"], "left_anti").select(base.columns)
        if dead.count() > PACK_SHARE * base.count():
            graph = replace(graph, edges=stored(live, "packed"), base=None, dead=None)
        else:
            graph = replace(graph, edges=live, base=base, dead=dead)
    return VertexSubset(counts), graph
