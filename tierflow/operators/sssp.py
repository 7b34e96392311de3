"""Shortest paths from one vertex: annuli of bounded width, weighted breadth-first search, and the baselines."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierflow.graph import Graph, GraphError
from tierflow.operators.buckets import OPEN_BUCKETS, Buckets, make_buckets
from tierflow.operators.kernels import DiskCsr, over_sources, shortest
from tierflow.operators.rounds import Ledger, Run
from tierflow.operators.store import EdgeStore
from tierflow.operators.traverse import require_vertex
from tierflow.plans.storage import cut, cut_measured, drop_cut, partitions


def _weights(graph: Graph, negative: bool = False) -> str:
    """The type of the weights; raises for weights that the method can't take."""
    if not graph.weighted:
        raise GraphError("edges have no weights")
    nulls, least = graph.edges.agg(F.count_if(F.col("w").isNull()), F.min("w")).first()
    if nulls or (least is not None and least < 0 and not negative):
        raise GraphError("weights must be known" if nulls else "weights must not be negative")
    kind = dict(graph.edges.dtypes)["w"]
    return "long" if kind in ("bigint", "int", "smallint", "tinyint") else kind


def _way() -> Column:
    """The least of the ways that lead to a vertex, and by which neighbour."""
    return F.min(F.struct((F.col("dist") + F.col("w")).alias("dist"), F.col("src").alias("by"))).alias("way")


def _better() -> Column:
    return F.col("way").isNotNull() & (F.col("dist").isNull() | (F.col("way.dist") < F.col("dist")))


def _state(graph: Graph, store: EdgeStore, source: int, kind: str, **more: Column) -> DataFrame:
    """``id, dist, parent, out``: only the source has a distance."""
    here = F.col("id") == source
    out = store.degrees().withColumnRenamed("d", "out")
    rows = graph.vertices.select("id").join(out, "id", "left")
    return rows.select("id", F.when(here, F.lit(0)).cast(kind).alias("dist"), F.lit(None).cast("long").alias("parent"), F.coalesce("out", F.lit(0)).alias("out"), *(c.alias(n) for n, c in more.items()))


def _relax(b: Buckets, store: EdgeStore, front: DataFrame, size: int | None, bucket: Callable[[Column], Column], looks: str | None, settle=None, where=None) -> dict:
    """Offers each neighbour of ``front`` its least new distance once; ids that improve go to the ``bucket`` of theirs."""
    edges, read = store.out_of(front, size, keep=("dist",), where=where)
    ways = edges.groupBy(F.col("dst").alias("id")).agg(_way())
    better = _better()
    sets = {"dist": F.when(better, F.col("way.dist")).otherwise(F.col("dist")), "parent": F.when(better, F.col("way.by")).otherwise(F.col("parent"))}
    return b.revise(ways, F.when(better, bucket(F.col("way.dist"))), sets, settle, looks, read)


def delta_stepping(graph: Graph, source: int, delta: float | None, light_heavy: bool = False, impl: str = "windowed", open_buckets: int = OPEN_BUCKETS) -> Run:
    """``id, dist, parent``: ids wait in buckets of width ``delta`` by tentative distance; a null distance is no path.

    A round takes out the ids of the nearest bucket, offers each neighbour its
    least new distance once, and puts improved ids back, also into the same
    bucket. ``delta`` None has one bucket for all. With ``light_heavy``
    edges longer than ``delta`` are relaxed once, when their annulus is done.
    """
    if delta is not None and delta <= 0:
        raise GraphError("delta must be positive")
    kind = _weights(graph)
    require_vertex(graph, source)
    split = light_heavy and delta is not None
    bucket = (lambda d: F.when(d.isNotNull(), F.lit(0)).cast("long")) if delta is None else (lambda d: F.floor(d / F.lit(delta)).cast("long"))
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst", "w")) as store:
        state = _state(graph, store, source, kind)
        looks, light = "out", None
        if split:
            light = F.col("w") <= delta
            parts = store.everything().groupBy(F.col("src").alias("id")).agg(F.count_if(light).alias("light"))
            state = state.join(parts, "id", "left").select("*", F.lit(None).cast("long").alias("settled")).fillna(0, ["light"])
            looks = "light"
        b = make_buckets(state, bucket(F.col("dist")), open_buckets=open_buckets, impl=impl)
        while True:
            if split and b.cur is not None and b.upcoming() != b.cur:
                # The annulus is done: its ids relax their long edges, once.
                ready = b.rows().filter(F.col("settled") == b.cur)
                b.ledger.add(b.cur, edges=ready.agg(F.coalesce(F.sum(F.col("out") - F.col("light")), F.lit(0))).first()[0])
                _relax(b, store, ready, None, bucket, None, where=~light)
            k, front = b.next_bucket()
            if k is None:
                break
            _relax(b, store, front.df, b.size, bucket, looks, {"settled": F.lit(k).cast("long")} if split else None, light)
        return Run(b.rows().select("id", "dist", "parent"), b.ledger)


def weighted_bfs(graph: Graph, source: int, impl: str = "windowed", open_buckets: int = OPEN_BUCKETS) -> Run:
    """Levels of integer distance, one round each."""
    if _weights(graph) != "long":
        raise GraphError("levels need integer weights")
    return delta_stepping(graph, source, 1, impl=impl, open_buckets=open_buckets)


def bellman_ford(graph: Graph, source: int, active: str = "changed", start: DataFrame | None = None) -> Run:
    """Baseline: every round relaxes the edges of all reached vertices (``all``) or of those that changed, which are one bucket.

    Weights may be negative; a negative cycle that the source reaches raises GraphError. ``start(id, dist, changed)`` has
    distances that are no shorter than the right ones, for a graph that has grown.
    """
    kind = _weights(graph, negative=True)
    require_vertex(graph, source)
    one = lambda d: F.when(d.isNotNull(), F.lit(0)).cast("long")
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst", "w")) as store:
        state, first = _state(graph, store, source, kind), one(F.col("dist"))
        if start is not None:
            known = start.select("id", F.col("dist").cast(kind).alias("known"), "changed")
            state = state.join(known, "id", "left").withColumn("dist", F.coalesce("known", "dist")).drop("known")
            first = F.when(F.col("changed"), F.lit(0))
        b = make_buckets(state.drop("changed") if start is None else state, first, impl="exact")
        n = b.seen["rows"]
        while True:
            k, front = b.next_bucket()
            if k is None:
                break
            if b.ledger.rounds > n:
                raise GraphError("a cycle of negative length")
            if active == "changed":
                _relax(b, store, front.df, b.size, one, "out")
            else:
                reached = F.col("dist").isNotNull()
                everyone = b.hot.filter(reached)
                at_work = everyone.agg(F.count(F.lit(1)), F.sum("out")).first()
                _relax(b, store, everyone, at_work[0], one, "out")
                b.ledger.amend(edges=at_work[1] - b.seen["looked"], extracted=at_work[0] - b.seen["extracted"])
        return Run(b.rows().select("id", "dist", "parent"), b.ledger)


def priority_bellman_ford(graph: Graph, source: int, delta: float, soft: int = 4) -> Run:
    """Baseline: nearest first, but without a barrier after each annulus. ``id, dist``.

    In a round every part takes its ids of the ``soft`` nearest annuli and follows their edges over as many hops as stay
    within the part, nearest or not settled yet; offers to other parts are handed on at its end. A part's edges pass through one Arrow task.
    """
    kind = _weights(graph)
    require_vertex(graph, source)
    number = np.int64 if kind == "long" else np.float64
    far = np.iinfo(np.int64).max // 4 if kind == "long" else np.inf
    with graph.steady():
        spark = graph.spark
        parts = partitions(spark)
        near = graph.edges.groupBy(F.col("src").alias("id")).agg(F.collect_list(F.struct("dst", F.col("w").cast(kind).alias("w"))).alias("near"))
        ids = graph.vertices.select("id").join(near, "id", "left").select("id", F.coalesce("near.dst", F.array().cast("array<bigint>")).alias("dsts"), F.coalesce("near.w", F.array().cast(f"array<{kind}>")).alias("ws"))
        adjacent = cut(ids.repartition(parts, "id"))
        here = F.col("id") == source
        state = cut(adjacent.select("id", F.when(here, F.lit(0)).cast(kind).alias("dist"), here.alias("pending")))
        ledger, least, n = Ledger(), 0, graph.n()
        edges = graph.edges.count()
        while least is not None:
            limit = (least // delta + soft) * delta

            def relax(batches: Iterator[pa.RecordBatch], limit=limit) -> Iterator[pa.RecordBatch]:
                held = [b for b in batches if b.num_rows]
                if not held:
                    return
                rows = pa.Table.from_batches(held).combine_chunks()
                own = rows.column(0).to_numpy()
                order = np.argsort(own)
                rows, own = rows.take(pa.array(order)), own[order]
                dist = rows.column(1).fill_null(far).to_numpy().astype(number)
                lists, weights = rows.column(3).combine_chunks(), rows.column(4).combine_chunks()
                size = lists.value_lengths().fill_null(0).to_numpy()
                to, w = lists.flatten().to_numpy(), weights.flatten().to_numpy()
                starts = np.r_[0, np.cumsum(size)[:-1]]
                pending = rows.column(2).to_numpy(zero_copy_only=False).astype(bool)
                spot = np.minimum(np.searchsorted(own, to), len(own) - 1)
                local = own[spot] == to
                before, done = dist.copy(), np.zeros(len(own), bool)
                offers: list[tuple[np.ndarray, np.ndarray]] = []
                looked = 0
                while (front := np.flatnonzero(pending & (dist < limit))).size:
                    pending[front], done[front] = False, True
                    at = np.repeat(starts[front] - np.r_[0, np.cumsum(size[front])[:-1]], size[front]) + np.arange(size[front].sum())
                    way = np.repeat(dist[front], size[front]) + w[at]
                    looked += len(at)
                    mine = local[at]
                    offers.append((to[at[~mine]], way[~mine]))
                    old = dist.copy()
                    np.minimum.at(dist, spot[at[mine]], way[mine])
                    better = dist < old
                    pending |= better
                    done &= ~better
                changed = np.flatnonzero(done | (dist < before))
                if offers:
                    ends, ways = (np.concatenate(x) for x in zip(*offers, strict=True))
                    first = np.lexsort((ways, ends))
                    ends, ways = ends[first], ways[first]
                    head = np.r_[True, ends[1:] != ends[:-1]][: len(ends)]
                    ends, ways = ends[head], ways[head]
                else:
                    ends, ways = own[:0], dist[:0]
                total = len(changed) + len(ends)
                counts = np.zeros(total, np.int64)
                if total:
                    counts[0] = looked
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.r_[own[changed], ends]), pa.array(np.r_[dist[changed], ways].astype(number)), pa.array(np.r_[done[changed], np.zeros(len(ends), bool)]), pa.array(counts)],
                    names=["id", "offer", "done", "looked"],
                )

            joined = state.join(adjacent.hint("shuffle_hash"), "id").select("id", "dist", "pending", "dsts", "ws")
            offers = joined.mapInArrow(relax, f"id long, offer {kind}, done boolean, looked long")
            least_of = offers.groupBy("id").agg(F.min("offer").alias("offer"), F.min(F.when(F.col("done"), F.col("offer"))).alias("done"), F.sum("looked").alias("looked"))
            lower = F.col("offer").isNotNull() & (F.col("dist").isNull() | (F.col("offer") < F.col("dist")))
            new = state.join(least_of.hint("shuffle_hash"), "id", "left").withColumn("_lower", lower)
            now = F.when(F.col("_lower"), F.col("offer")).otherwise(F.col("dist"))
            waits = (F.col("pending") | F.col("_lower")) & ~F.coalesce(F.col("done") <= now, F.lit(False))
            new = new.select("id", now.alias("dist"), waits.alias("pending"), F.col("done").isNotNull().alias("_done"), "_lower", "looked")
            fresh, found = cut_measured(new, ["id", "dist", "pending"], least=F.min(F.when(F.col("pending"), F.col("dist"))), taken=F.count_if("_done"), moved=F.count_if("_lower"), looked=F.sum("looked"))
            ledger.add(int(least // delta), found["taken"], found["moved"], found["looked"], 2 * n, edges, n)
            drop_cut(state)
            state, least = fresh, found["least"]
        drop_cut(adjacent)
    return Run(state.select("id", "dist"), ledger)


def dijkstra_sequential(graph: Graph, source: int) -> DataFrame:
    """Baseline: a heap in one task, whose edges lie on its disk; ``id, dist`` in the type of the weights."""
    kind = _weights(graph)
    require_vertex(graph, source)
    number = pa.int64() if kind == "long" else pa.float64()

    def kernel(g: DiskCsr) -> tuple[np.ndarray, np.ndarray]:
        found = shortest(g, int(np.searchsorted(g.ids, source)))
        return g.ids, np.ma.masked_array(found, found < 0)

    return over_sources(graph.vertices, graph.edges, kernel, pa.schema([("id", pa.int64()), ("dist", number)]), kind)


def delta_stepping_local_bins(graph: Graph, source: int, delta: float) -> Run:
    """Baseline without a shared bucket structure: every vertex's task keeps the bins that it was put in, and nothing is moved.

    An improved id is put in one bin more. A round takes the least bin of all tasks, drops the entries of ids that have
    settled in a nearer one since, and relaxes the others, also those that stand in a bin again. ``id, dist``.
    """
    if delta <= 0:
        raise GraphError("delta must be positive")
    kind = _weights(graph)
    require_vertex(graph, source)
    ledger = Ledger()
    number = lambda d: F.floor(d / F.lit(delta)).cast("long")
    with graph.steady(), EdgeStore(graph.edges.select("src", "dst", "w")) as store:
        columns = ["id", "dist", "bins", "out"]
        state = _state(graph, store, source, kind)
        bins = F.when(F.col("id") == source, F.array(F.lit(0).cast("long"))).otherwise(F.array().cast("array<bigint>"))
        state = cut(state.withColumn("bins", bins).select(columns).repartition(store.parts, "id"))
        n, least = graph.n(), 0
        while least is not None:
            here = F.array_contains("bins", F.lit(least).cast("long"))
            live = here & (number(F.col("dist")) >= least)
            edges, read = store.out_of(state.filter(live), keep=("dist",))
            offers = edges.groupBy(F.col("dst").alias("id")).agg(F.min(F.col("dist") + F.col("w")).alias("offer"))
            lower = F.col("offer").isNotNull() & (F.col("dist").isNull() | (F.col("offer") < F.col("dist")))
            new = state.join(offers.hint("shuffle_hash"), "id", "left").withColumns({"_live": live, "_lower": lower})
            left = F.filter("bins", lambda x: x != F.lit(least))
            bins = F.when(F.col("_lower"), F.concat(left, F.array(number(F.col("offer"))))).otherwise(left)
            new = new.select("id", F.when(F.col("_lower"), F.col("offer")).otherwise(F.col("dist")).alias("dist"), bins.alias("bins"), "out", "_live", "_lower")
            fresh, found = cut_measured(new, columns, least=F.min(F.array_min("bins")), taken=F.count_if("_live"), moved=F.count_if("_lower"), looked=F.coalesce(F.sum(F.when(F.col("_live"), F.col("out"))), F.lit(0)))
            ledger.add(least, found["taken"], found["moved"], found["looked"], 2 * n, read, n)
            drop_cut(state)
            state, least = fresh, found["least"]
    return Run(state.select("id", "dist"), ledger)


def eccentricity(run_df: DataFrame) -> DataFrame:
    return run_df.agg(F.max("dist").alias("eccentricity"), F.count("dist").alias("reached"))


def suggest_delta(graph: Graph) -> int:
    """The largest weight over the average degree, 1 at least."""
    most, m = graph.edges.agg(F.max("w"), F.count(F.lit(1))).first()
    return max(1, int((most or 1) * graph.n() / max(m, 1)))


def tree_faults(graph: Graph, found: DataFrame, source: int) -> DataFrame:
    """How many reached vertices lack a parent edge that explains their distance, and how many edges could still shorten one."""
    d = found.select("id", "dist", "parent")
    a, b = (d.select(F.col("id").alias(end), F.col("dist").alias(f"{end}_dist"), *([F.col("parent")] if end == "dst" else [])) for end in ("src", "dst"))
    seen = graph.edges.join(a, "src").join(b, "dst")
    tight = seen.filter((F.col("src") == F.col("parent")) & (F.col("src_dist") + F.col("w") == F.col("dst_dist"))).select(F.col("dst").alias("id")).distinct()
    lacking = d.filter((F.col("id") != source) & F.col("dist").isNotNull()).join(tight, "id", "left_anti").agg(F.count(F.lit(1)).alias("without_parent"))
    slack = seen.filter(F.col("src_dist").isNotNull() & (F.col("dst_dist").isNull() | (F.col("src_dist") + F.col("w") < F.col("dst_dist")))).agg(F.count(F.lit(1)).alias("improvable"))
    return lacking.crossJoin(slack)  # one row each
