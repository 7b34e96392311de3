"""Edges at rest: a table bucketed and sorted by source, which a round joins without moving it."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierflow.plans.storage import PART_ROWS, delete, partitions, shared_root

#: A source with more edges than this, and than its share of a bucket, is a hub.
HUB_EDGES = 1 << 20
#: A frontier of at most this many ids, and of a quarter of the buckets, is looked up by literal ids.
LOOKUP = 1000
#: Edges of settled sources are dropped when they are more than this share of the table.
DEAD_SHARE = 0.5


class EdgeStore:
    """``edges(key, ...)`` in as many buckets as the session shuffles to, by the hash that also deals states by id.

    A state that is dealt by id meets the edges of its ids in place: neither side is shuffled. A small frontier reads
    only its own buckets, and of these the pages that hold its ids. Hubs (fewer than there are buckets) lie in a table of
    their own that is split like any file; their few frontier rows are broadcast. Use it as a context: the tables go at its end.
    """

    def __init__(self, edges: DataFrame, key: str = "src", hub_edges: int = HUB_EDGES):
        self.spark, self.key = edges.sparkSession, key
        self.columns = edges.columns
        self.parts = partitions(self.spark)
        self.kinds = ", ".join(f"{c} {t}" for c, t in edges.dtypes)
        self.made: list[tuple[str, str]] = []
        self.hubs: DataFrame | None = None
        self.hub_ids: DataFrame | None = None
        self.table = self._bucketed(edges)
        most = max(hub_edges, 1)
        sizes = self.degrees().agg(F.coalesce(F.sum("d"), F.lit(0)).alias("m"), F.count_if(F.col("d") > most).alias("large")).first()
        self.rows = self.stored_rows = sizes.m
        if sizes.large:
            self._split_hubs(max(most, self.rows // self.parts))

    def __enter__(self) -> EdgeStore:
        return self

    def __exit__(self, *_) -> None:
        while self.made:
            self._drop(*self.made.pop())

    def _drop(self, name: str, where: str) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        delete(self.spark, where)

    def _bucketed(self, edges: DataFrame, dealt: bool = False) -> DataFrame:
        name = f"edges_{uuid.uuid4().hex}"
        where = f"{shared_root(self.spark)}/{name}"
        self.spark.sql(f"CREATE TABLE {name} ({self.kinds}) USING parquet CLUSTERED BY ({self.key}) SORTED BY ({self.key}) INTO {self.parts} BUCKETS LOCATION '{where}'")
        rows = edges.select(*self.columns)
        (rows if dealt else rows.repartition(self.parts, self.key)).write.insertInto(name)
        self.made.append((name, where))
        return self.spark.table(name)

    def _split_hubs(self, most: int) -> None:
        ids = [r[0] for r in self.degrees().filter(F.col("d") > most).select("id").collect()]  # fewer than there are buckets
        if not ids:
            return
        self.hub_ids = self.spark.createDataFrame([(i,) for i in ids], "id long")
        mine = F.broadcast(self.hub_ids.withColumnRenamed("id", self.key))
        where = f"{shared_root(self.spark)}/hubs-{uuid.uuid4().hex}"
        self.table.join(mine, self.key, "left_semi").select(*self.columns).repartition(self.parts).write.parquet(where)
        self.hubs = self.spark.read.schema(self.kinds).parquet(where)
        before = self.made.pop()
        self.table = self._bucketed(self.table.join(mine, self.key, "left_anti"), dealt=True)
        self._drop(*before)
        self.made.append((f"hubs_{uuid.uuid4().hex}", where))

    def everything(self) -> DataFrame:
        return self.table if self.hubs is None else self.table.unionByName(self.hubs)

    def degrees(self) -> DataFrame:
        """``id, d`` of the sources that have edges."""
        return self.everything().groupBy(F.col(self.key).alias("id")).agg(F.count(F.lit(1)).alias("d"))

    def out_of(self, front: DataFrame, size: int | None = None, keep: tuple[str, ...] = (), where=None) -> tuple[DataFrame, int]:
        """The edges out of ``front(id, ...)`` with its columns ``keep``, and how many rows of edges the plan reads.

        ``size``: how many ids, if known. ``where`` filters the edges.
        """
        table, read = self.table, self.stored_rows
        side = front.select(F.col("id").alias(self.key), *keep)
        if where is not None:
            table = table.filter(where)
        if size is not None and size <= min(LOOKUP, self.parts // 4):
            ids = [r[0] for r in front.select("id").collect()]  # at most LOOKUP
            table = table.filter(F.col(self.key).isin(ids))
            read = read * min(len(ids), self.parts) // self.parts
        out = table.join(side.hint("shuffle_hash"), self.key, "inner" if keep else "left_semi")
        if self.hubs is not None:
            few = side.join(F.broadcast(self.hub_ids.withColumnRenamed("id", self.key)), self.key, "left_semi")
            hubs = self.hubs if where is None else self.hubs.filter(where)
            out = out.unionByName(hubs.join(F.broadcast(few), self.key, "inner" if keep else "left_semi").select(out.columns))
        return out, read

    def settle(self, dead: int, alive: DataFrame) -> None:
        """``dead`` further edges are not needed any more: their sources are not in ``alive(id)``. A table of more than one part is rewritten when most of it is dead."""
        self.rows -= dead
        if self.stored_rows > PART_ROWS and self.rows < (1 - DEAD_SHARE) * self.stored_rows and self.hubs is None:
            before = self.made.pop()
            live = self.table.join(alive.select(F.col("id").alias(self.key)).hint("shuffle_hash"), self.key, "left_semi")
            self.table = self._bucketed(live, dealt=True)
            self._drop(*before)
            self.stored_rows = self.rows


