"""One-task kernels: exact finishes of small residual graphs, and sequential baselines."""

from __future__ import annotations

import heapq
import os
import tempfile
from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierflow.plans.storage import partitions, stored

#: Rows of one batch that a kernel over a graph on disk gives.
OUT_ROWS = 1 << 16


def in_one_task(rows: DataFrame, kernel: Callable[[pd.DataFrame], pd.DataFrame], schema: str) -> DataFrame:
    """``kernel`` over all ``rows`` in one task. Callers check the number of rows first."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = list(batches)
        if held:
            yield kernel(pd.concat(held, ignore_index=True))

    return rows.repartition(1).mapInPandas(run, schema)


def tagged(*parts: DataFrame, last: str = "long") -> DataFrame:
    """Tables of up to three integer columns as one: ``kind, a, b, c``; ``last`` is the type of ``c``."""
    out = None
    for kind, part in enumerate(parts):
        cols = [F.col(c).cast("long" if k < 2 else last) for k, c in enumerate(part.columns)]
        cols += [F.lit(None).cast("long" if k < 2 else last) for k in range(len(cols), 3)]
        rows = part.select(F.lit(kind).alias("kind"), *(c.alias(n) for c, n in zip(cols, "abc", strict=True)))
        out = rows if out is None else out.unionByName(rows)
    return out


class Csr:
    """Adjacency of dense numbers ``0..n-1`` in place of ids."""

    def __init__(self, ids: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray | None = None):
        self.ids = np.unique(np.concatenate([ids, src, dst]))
        s, d = np.searchsorted(self.ids, src), np.searchsorted(self.ids, dst)
        order = np.lexsort((d, s))
        self.to, self.w = d[order], None if w is None else w[order]
        self.start = np.r_[0, np.cumsum(np.bincount(s, minlength=len(self.ids)))]

    def __len__(self) -> int:
        return len(self.ids)

    def degrees(self) -> np.ndarray:
        return np.diff(self.start)

    def out_of(self, v: int) -> tuple[np.ndarray, np.ndarray | None]:
        """Ends and weights of the edges out of one vertex."""
        at = slice(self.start[v], self.start[v + 1])
        return self.to[at], None if self.w is None else self.w[at]

    def edges_of(self, rows: np.ndarray) -> np.ndarray:
        """Places of the edges out of ``rows``."""
        size = self.start[rows + 1] - self.start[rows]
        return np.repeat(self.start[rows] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(size.sum())


class DiskCsr:
    """The same over a file of the task's own: memory holds a few numbers a vertex, and edges are read a source at a time.

    ``batches`` of ``src, dst[, w]``, those of a source together; a null ``dst`` names a vertex. ``record`` is the type of
    an edge in the file, ``low`` the least id. A source whose edges come in several runs is read run by run.
    """

    def __init__(self, batches: Iterator[pa.RecordBatch], record: np.dtype, low: int):
        self.record, self.low = record, low
        folder = os.environ.get("SPARK_LOCAL_DIRS", "").split(",")[0]
        self.file = tempfile.TemporaryFile(dir=folder if os.path.isdir(folder) else None, buffering=1 << 20)
        named, heads, sizes = [], [], []
        for b in batches:
            has = b.column(1).is_valid().to_numpy(zero_copy_only=False)
            src = b.column(0).to_numpy()
            named.append(src[~has])
            src = src[has]
            if not len(src):
                continue
            rows = np.empty(len(src), record)
            rows["to"] = b.column(1).drop_null().to_numpy() - low
            if "w" in record.names:
                rows["w"] = b.column(2).to_numpy(zero_copy_only=False)[has]
            rows.tofile(self.file)
            at = np.flatnonzero(np.r_[True, src[1:] != src[:-1]])
            heads.append(src[at])
            sizes.append(np.diff(np.r_[at, len(src)]))
        self.file.flush()
        head, size = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (heads, sizes))
        self.ids = np.unique(np.concatenate([*named, head]))
        order = np.argsort(head, kind="stable")
        self.size, self.at = size[order], (np.cumsum(size) - size)[order]
        self.run = np.searchsorted(head[order], np.r_[self.ids, np.iinfo(np.int64).max])
        self.table = None
        if len(self.ids) and self.ids[-1] - low <= 8 * len(self.ids):
            self.table = np.full(self.ids[-1] - low + 1, -1, np.int32 if len(self.ids) < 2**31 else np.int64)
            self.table[self.ids - low] = np.arange(len(self.ids))

    def __len__(self) -> int:
        return len(self.ids)

    def degrees(self) -> np.ndarray:
        total = np.r_[0, np.cumsum(self.size)]
        return total[self.run[1:]] - total[self.run[:-1]]

    def out_of(self, v: int) -> tuple[np.ndarray, np.ndarray | None]:
        wide = self.record.itemsize
        held = [os.pread(self.file.fileno(), int(self.size[r]) * wide, int(self.at[r]) * wide) for r in range(self.run[v], self.run[v + 1])]
        rows = np.frombuffer(held[0] if len(held) == 1 else b"".join(held), self.record)
        to = self.table[rows["to"]] if self.table is not None else np.searchsorted(self.ids, rows["to"].astype(np.int64) + self.low)
        return to, rows["w"] if "w" in self.record.names else None


def over_sources(vertices: DataFrame, edges: DataFrame, kernel: Callable[[DiskCsr], tuple[np.ndarray, ...]], schema: pa.Schema, kind: str | None = None) -> DataFrame:
    """``kernel`` in one task over a graph of any number of edges: they are sorted by source in parallel, and the task spools them to its disk.

    ``kernel`` gives the columns of ``schema``; the task's memory grows with the vertices alone. ``kind``: the type of the weights ``w``, if any.
    """
    low, high = vertices.agg(F.min("id"), F.max("id")).first()
    low, high = (0, 0) if low is None else (low, high)
    fields = [("to", np.min_scalar_type(high - low))]
    rows = edges.select("src", "dst", *([F.col("w").cast(kind).alias("w")] if kind else []))
    if kind:
        fields.append(("w", np.min_scalar_type(max(0, edges.agg(F.max("w")).first()[0] or 0)) if kind == "long" else np.dtype(np.float64)))
    none = [F.lit(None).cast(t).alias(c) for c, t in rows.dtypes[1:]]
    every = rows.unionByName(vertices.select(F.col("id").cast("long").alias("src"), *none))
    every = stored(every.repartition(partitions(edges.sparkSession), "src").sortWithinPartitions("src"), "by-source")
    record = np.dtype(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph = DiskCsr(batches, record, low)
        columns = kernel(graph)
        for at in range(0, len(graph), OUT_ROWS):
            part = [c[at : at + OUT_ROWS] for c in columns]
            yield pa.RecordBatch.from_arrays([pa.array(np.ma.getdata(c), t.type, mask=np.ma.getmaskarray(c)) for c, t in zip(part, schema, strict=True)], schema=schema)

    return every.coalesce(1).mapInArrow(run, ", ".join(f"{f.name} {'long' if f.type == pa.int64() else 'double'}" for f in schema))


def peel(graph: Csr, degree: np.ndarray) -> tuple[np.ndarray, list[tuple]]:
    """Cores by peeling all vertices of least degree at once, and (k, taken out, moved, edges) of each step."""
    d, core = degree.astype(np.int64).copy(), np.full(len(graph), -1, np.int64)
    steps, k = [], 0
    alive = np.arange(len(graph))
    while len(alive):
        k = max(k, int(d[alive].min()))
        out = alive[d[alive] <= k]
        core[out] = k
        at = graph.edges_of(out)
        touched = np.bincount(graph.to[at], minlength=len(graph))
        lower = (touched > 0) & (core < 0) & (d > k)
        d[lower] = np.maximum(k, d[lower] - touched[lower])
        steps.append((k, len(out), int(lower.sum()), len(at)))
        alive = alive[core[alive] < 0]
    return core, steps


def peel_one_by_one(graph: Csr | DiskCsr) -> np.ndarray:
    """Cores by a bucket array with one position for each vertex, one vertex at a time."""
    n, degree = len(graph), graph.degrees().astype(np.int64)
    ranked = np.argsort(degree, kind="stable")
    where = np.empty(n, np.int64)
    where[ranked] = np.arange(n)
    heads = np.searchsorted(degree[ranked], np.arange(degree.max(initial=0) + 2)).astype(np.int64)
    order, place, first, d = (array("q", x.tobytes()) for x in (ranked, where, heads, degree))
    now = np.frombuffer(d, np.int64)
    for i in range(n):
        v = order[i]
        to, _ = graph.out_of(v)
        for u in to[now[to] > d[v]].tolist():
            at, head = place[u], first[d[u]]
            other = order[head]
            order[at], order[head], place[other], place[u] = other, u, at, head
            first[d[u]] += 1
            d[u] -= 1
    return now.copy()


def shortest(graph: Csr | DiskCsr, source: int) -> np.ndarray:
    """Distances by a heap of tentative ones in the type of the weights, -1 where there is none."""
    _, w = graph.out_of(source)
    kind = np.dtype(np.float64 if np.issubdtype(w.dtype, np.floating) else np.int64)
    best = np.full(len(graph), np.inf if kind.kind == "f" else np.iinfo(np.int64).max, kind)
    dist = np.full(len(graph), -1, kind)
    heap = [(0, source)]
    while heap:
        d, v = heapq.heappop(heap)
        if dist[v] >= 0:
            continue
        dist[v] = d
        to, w = graph.out_of(v)
        way = w.astype(kind) + d
        nearer = way < best[to]
        to, way = to[nearer], way[nearer]
        best[to] = way
        for pair in zip(way.tolist(), to.tolist(), strict=True):
            heapq.heappush(heap, pair)
    return dist


def greedy_cover(pairs: pd.DataFrame, costs: dict[int, float] | None = None) -> pd.DataFrame:
    """Sets in the order taken: the largest number of new elements for its cost, then the least id; a lazy heap of stale sizes."""
    members = {int(s): set(g.tolist()) for s, g in pairs.groupby("a")["b"]}
    price = (lambda s: costs[s]) if costs else lambda s: 1.0
    covered: set[int] = set()
    heap = [(price(s) / len(m), s, len(m)) for s, m in members.items()]
    heapq.heapify(heap)
    rows = []
    while heap:
        _, s, size = heapq.heappop(heap)
        new = members[s] - covered
        if len(new) < size:
            if new:
                heapq.heappush(heap, (price(s) / len(new), s, len(new)))
            continue
        covered |= new
        rows.append((s, len(rows) + 1, len(new)))
    return pd.DataFrame(rows, columns=["set_id", "round", "won"])


class SequentialBuckets:
    """Buckets as lists with lazy deletion: an id stays where it was and is dropped when its bucket is taken out."""

    def __init__(self, assignment: dict[int, int | None], increasing: bool = True):
        self.at = dict(assignment)
        self.sign = 1 if increasing else -1
        self.lists: dict[int, list[int]] = {}
        self.cur: int | None = None
        self.work = len(self.at)
        for i, b in self.at.items():
            if b is not None:
                self.lists.setdefault(b, []).append(i)

    def dest(self, i: int, to: int | None) -> int | None:
        if to is None or (self.cur is not None and self.sign * to < self.sign * self.cur) or self.at.get(i) == to:
            return None
        return to

    def update(self, moves: list[tuple[int, int | None]]) -> int:
        """Moves ids; null destinations are passed over. Returns how many moved."""
        moved = 0
        for i, b in moves:
            if b is not None:
                self.at[i] = b
                self.lists.setdefault(b, []).append(i)
                moved += 1
        self.work += moved
        return moved

    def forget(self, ids) -> None:
        for i in ids:
            self.at[i] = None

    def next_bucket(self) -> tuple[int | None, list[int]]:
        while self.lists:
            self.cur = b = min(self.lists, key=lambda x: self.sign * x)
            found = self.lists.pop(b)
            self.work += len(found)
            live = sorted({i for i in found if self.at[i] == b})
            if live:
                self.forget(live)
                return b, live
        return None, []
