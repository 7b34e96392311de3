"""Coreness by peeling in bulk, its baselines, and what follows from cores."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tierflow.graph import Graph, GraphError
from tierflow.operators.buckets import OPEN_BUCKETS, make_buckets
from tierflow.operators.kernels import Csr, in_one_task, over_sources, peel, peel_one_by_one, tagged
from tierflow.operators.rounds import Ledger, Run
from tierflow.operators.store import EdgeStore
from tierflow.plans.storage import cut, cut_measured, drop_cut, stored

#: With a tail, a residual graph of at most so many edges is finished in one task.
TAIL_EDGES = 5_000_000


def _undirected(graph: Graph) -> None:
    if graph.directed:
        raise GraphError("coreness needs an undirected graph")


def coreness(graph: Graph, impl: str = "windowed", open_buckets: int = OPEN_BUCKETS, tail: str = "never", tail_edges: int = TAIL_EDGES) -> Run:
    """``id, core``: vertices wait in buckets by remaining degree; each round takes the least bucket out.

    A round counts the edges that lead from the bucket to each neighbour and moves these down by so many, to the current core at
    least. Edges of vertices that are done with are dropped from the table once they are most of it. With ``tail`` = auto
    the rounds end when at most ``tail_edges`` edges are left, after one round at least, and one task finishes the rest.
    """
    _undirected(graph)
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst")) as store:
        b = make_buckets(_with_degrees(graph, store), F.col("degree"), open_buckets=open_buckets, impl=impl)
        while True:
            k, front = b.next_bucket()
            if k is None:
                break
            edges, read = store.out_of(front.df, b.size)
            lost = edges.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("lost"))
            lower = F.greatest(F.lit(k), F.col("bucket") - F.col("lost")).cast("long")
            found = b.revise(lost, F.when(F.col("bucket") > k, lower), settle={"core": F.lit(k).cast("long")}, looks="degree", edges_read=read)
            if tail == "auto" and store.rows - found["looked"] <= tail_edges:
                return Run(_finish(b.rows(), store.everything(), b.ledger), b.ledger)
            store.settle(found["looked"], b.alive())
        return Run(b.rows().select("id", "core"), b.ledger)


def _with_degrees(graph: Graph, store: EdgeStore) -> DataFrame:
    """``id, degree, core`` of every vertex, no core being known."""
    state = graph.vertices.select("id").join(store.degrees(), "id", "left")
    return state.select("id", F.coalesce("d", F.lit(0)).cast("long").alias("degree"), F.lit(None).cast("long").alias("core"))


def _finish(state: DataFrame, edges: DataFrame, ledger: Ledger) -> DataFrame:
    """The cores of ``state(id, bucket, core)``: those known, and by one task those of the ids that still wait."""
    alive = state.filter("bucket IS NOT NULL").select("id", "bucket")
    ids = alive.select("id")
    inner = edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")

    def kernel(rows: pd.DataFrame) -> pd.DataFrame:
        v, e = rows[rows.kind == 0], rows[rows.kind == 1]
        graph = Csr(v.a.to_numpy(np.int64), e.a.to_numpy(np.int64), e.b.to_numpy(np.int64))
        degree = np.zeros(len(graph), np.int64)
        degree[np.searchsorted(graph.ids, v.a.to_numpy(np.int64))] = v.b.to_numpy(np.int64)
        core, steps = peel(graph, degree)
        kinds = np.r_[np.zeros(len(core), np.int64), np.ones(len(steps), np.int64)]
        table = np.array(steps, np.int64).reshape(-1, 4)
        blank = np.zeros(len(core), np.int64)
        return pd.DataFrame({"kind": kinds, "id": np.r_[graph.ids, table[:, 1]], "core": np.r_[core, table[:, 0]], "moved": np.r_[blank, table[:, 2]], "edges": np.r_[blank, table[:, 3]], "step": np.r_[blank, np.arange(len(steps))]})

    done = stored(in_one_task(tagged(alive, inner), kernel, "kind long, id long, core long, moved long, edges long, step long"), "cores")
    for r in done.filter("kind = 1").orderBy("step").collect():  # a row a step
        ledger.add(r.core, r.id, r.moved, r.edges, r.id, r.edges)
    known = stored(state.filter("bucket IS NULL").select("id", "core"), "cores")
    return known.unionByName(done.filter("kind = 0").select("id", "core"))


def coreness_scan_all(graph: Graph) -> Run:
    """Baseline: every step looks at all remaining vertices, once for each core number even if none has it."""
    _undirected(graph)
    ledger = Ledger()
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst")) as store:
        columns = ["id", "d", "degree", "core"]
        state = cut(_with_degrees(graph, store).withColumn("d", F.col("degree")).select(columns).repartition(store.parts, "id"))
        k, left, size = 0, None, None
        while left is None or left:
            here = F.col("core").isNull() & (F.col("d") <= k)
            if size is None:
                left, size = state.agg(F.count_if(F.col("core").isNull()), F.count_if(here)).first()
            if not size:
                # The step found nothing at this core number; the next one looks at all again.
                ledger.add(k, scanned=left)
                k, size = k + 1, None
                continue
            edges, read = store.out_of(state.filter(here), size)
            lost = edges.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("lost"))
            merged = state.join(lost.hint("shuffle_hash"), "id", "left").withColumn("_here", here)
            new = merged.select(
                "id",
                F.when(F.col("core").isNull() & ~F.col("_here"), F.col("d") - F.coalesce("lost", F.lit(0))).otherwise(F.col("d")).alias("d"),
                "degree",
                F.when(F.col("_here"), F.lit(k).cast("long")).otherwise(F.col("core")).alias("core"),
                "_here",
            )
            still = F.col("core").isNull()
            fresh, found = cut_measured(new, columns, left=F.count_if(still), size=F.count_if(still & (F.col("d") <= k)), looked=F.coalesce(F.sum(F.when(F.col("_here"), F.col("degree"))), F.lit(0)), rows=F.count(F.lit(1)))
            ledger.add(k, size, 0, found["looked"], 2 * found["rows"] + left, read, found["rows"])
            drop_cut(state)
            state, left, size = fresh, found["left"], found["size"]
            if not size:
                k, size = k + 1, None
    return Run(state.select("id", "core"), ledger)


def coreness_sequential(graph: Graph) -> DataFrame:
    """Baseline: one vertex at a time from a bucket array, in one task; edges lie on its disk."""
    _undirected(graph)
    schema = pa.schema([("id", pa.int64()), ("core", pa.int64())])
    return over_sources(graph.vertices, graph.edges, lambda g: (g.ids, peel_one_by_one(g)), schema)


def coreness_hindex(graph: Graph, most_rounds: int | None = None, start: DataFrame | None = None) -> Run:
    """Fixpoint: a vertex's bound becomes the h-index of its neighbours' bounds; few rounds where peeling takes many.

    ``start(id, core)`` has bounds that are no lower than the cores; else degrees are. The loop runs until nothing moves; if
    that takes more than ``most_rounds``, peeling finishes the graph instead, so the cores are right in either case.
    """
    _undirected(graph)
    ledger = Ledger()
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst"), key="dst") as store:
        degrees = graph.vertices.select("id").join(store.degrees(), "id", "left").select("id", F.coalesce("d", F.lit(0)).cast("long").alias("core"))
        if start is not None:
            degrees = degrees.join(start.select("id", F.col("core").alias("bound")), "id", "left").select("id", F.least("core", "bound").alias("core"))
        state, found = cut_measured(degrees.repartition(store.parts, "id"), ["id", "core"], rows=F.count(F.lit(1)))
        n, moved = found["rows"], 1
        while moved:
            if most_rounds is not None and ledger.rounds >= most_rounds:
                rest = coreness(graph, tail="auto")
                for r in rest.ledger.rows:
                    ledger.add(*r[1:-1])
                return Run(rest.df, ledger)
            seen, read = store.out_of(state, keep=("core",))
            # Counts by value first: a row for each (vertex, value), however many neighbours share it.
            counts = seen.groupBy("src", "core").agg(F.count(F.lit(1)).alias("n"))
            above = F.sum("n").over(Window.partitionBy("src").orderBy(F.desc("core")))
            bound = counts.withColumn("above", above).groupBy(F.col("src").alias("id")).agg(F.max(F.least("above", "core")).alias("h"))
            joined = state.join(bound.hint("shuffle_hash"), "id", "left").withColumn("h", F.coalesce("h", F.lit(0)))
            new = joined.select("id", F.least("core", "h").cast("long").alias("core"), (F.col("h") < F.col("core")).alias("_moved"))
            fresh, found = cut_measured(new, ["id", "core"], moved=F.count_if("_moved"))
            moved = found["moved"]
            ledger.add(None, n, moved, read, 2 * n, read, n)
            drop_cut(state)
            state = fresh
    return Run(state, ledger)


def peeling_complexity(run: Run) -> int:
    return run.ledger.rounds


def core_histogram(cores: DataFrame) -> DataFrame:
    return cores.groupBy("core").agg(F.count(F.lit(1)).alias("n"))


def core_summary(cores: DataFrame) -> DataFrame:
    return cores.agg(F.max("core").alias("k_max"), F.sum("core").alias("total"), F.count(F.lit(1)).alias("n"))


def kcore_edges(graph: Graph, cores: DataFrame, k: int) -> DataFrame:
    """Edges of the largest subgraph whose vertices all have core ``k`` at least."""
    return graph.induced(cores.filter(F.col("core") >= k)).edges


def kcore_components(graph: Graph, cores: DataFrame, k: int) -> DataFrame:
    """``id, component`` of the vertices of the k-cores; each component is one."""
    from tierflow.operators.traverse import connected_components

    return connected_components(graph.induced(cores.filter(F.col("core") >= k)))


def has_kcore(graph: Graph, k: int) -> bool:
    """Whether anything is left when vertices of degree below ``k`` go, again and again, in any order."""
    with graph.steady():
        edges, found = cut_measured(graph.edges, ["src", "dst"], n=F.count(F.lit(1)))
        size, before = found["n"], None
        while size and size != before:
            good = edges.groupBy("src").count().filter(F.col("count") >= k).select("src")
            inner = edges.join(good, "src", "left_semi").join(good.withColumnRenamed("src", "dst"), "dst", "left_semi")
            fresh, found = cut_measured(inner, ["src", "dst"], n=F.count(F.lit(1)))
            drop_cut(edges)
            edges, before, size = fresh, size, found["n"]
        drop_cut(edges)
    return size > 0 or k <= 0
