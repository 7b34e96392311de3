"""State that lives in a stream: buckets by shard, and cores and distances kept up to date."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tierflow.graph import Graph
from tierflow.operators.coreness import coreness_hindex
from tierflow.operators.sssp import bellman_ford
from tierflow.plans.storage import stored

TAKEN = "shard long, bucket long, id long"


def bucket_events(events: DataFrame) -> DataFrame:
    """A bucket structure for each shard, driven by ``events(shard, seq, call, id, bucket)``: ``update`` puts an id in a bucket
    (null takes it out), ``next`` emits the ids of the least bucket and takes them out. The state of a shard is its ids by bucket."""

    def handle(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        ids, where = (list(x) for x in state.get) if state.exists else ([], [])
        at = dict(zip(ids, where, strict=True))
        rows = pd.concat(list(batches)).sort_values("seq")
        out = []
        for call, i, bucket in zip(rows["call"], rows["id"], rows["bucket"], strict=True):
            if call == "update":
                at.pop(i, None)
                if not pd.isna(bucket):
                    at[int(i)] = int(bucket)
            elif at:
                least = min(at.values())
                for v in sorted(v for v, b in at.items() if b == least):
                    out.append((key[0], least, v))
                    del at[v]
        state.update((list(at), list(at.values())))
        yield pd.DataFrame(out, columns=["shard", "bucket", "id"]).astype("int64")

    return events.groupBy("shard").applyInPandasWithState(handle, TAKEN, "ids array<long>, buckets array<long>", "append", GroupStateTimeout.NoTimeout)


class IncrementalCores:
    """Cores of a growing undirected graph. An edge more raises a core by one at most, so the fixpoint starts from the old
    cores plus the number of edges that a batch adds, or from degrees where those are lower."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.edges = spark.createDataFrame([], "src long, dst long")
        self.cores: DataFrame | None = None
        self.rounds = 0

    def add(self, batch: DataFrame, _: int = 0) -> None:
        """For ``foreachBatch``: merge ``batch(src, dst)`` and bring the cores up to date."""
        pairs = batch.select("src", "dst").filter("src <> dst")
        both = pairs.unionByName(pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
        fresh = stored(both.join(self.edges, ["src", "dst"], "left_anti"), "stream-batch")
        added = fresh.count() // 2
        if not added and self.cores is not None:
            return
        self.edges = stored(self.edges.unionByName(fresh), "stream-edges")
        start = None if self.cores is None else self.cores.select("id", (F.col("core") + added).alias("core"))
        run = coreness_hindex(Graph.of(self.edges), start=start)
        self.rounds = run.ledger.rounds
        self.cores = stored(run.df, "stream-cores")


class IncrementalDistances:
    """Distances from one vertex of a growing weighted graph: new edges only shorten them, so only the ends of new edges start again."""

    def __init__(self, spark: SparkSession, source: int):
        self.spark, self.source = spark, source
        self.edges = spark.createDataFrame([], "src long, dst long, w long")
        self.distances = spark.createDataFrame([(source, 0)], "id long, dist long")
        self.relaxed = 0

    def add(self, batch: DataFrame, _: int = 0) -> None:
        """For ``foreachBatch``: merge ``batch(src, dst, w)``, of which the lightest of equal edges counts, and bring the distances up to date."""
        fresh = stored(batch.select("src", "dst", "w").filter("src <> dst"), "stream-batch")
        self.edges = stored(self.edges.unionByName(fresh).groupBy("src", "dst").agg(F.min("w").alias("w")), "stream-edges")
        again = fresh.select(F.col("src").alias("id")).distinct().withColumn("changed", F.lit(True))
        start = self.distances.filter("dist IS NOT NULL").join(again, "id", "left").withColumn("changed", F.coalesce("changed", F.lit(False)))
        graph = Graph.of(self.edges, self.spark.createDataFrame([(self.source,)], "id long"), directed=True)
        run = bellman_ford(graph, self.source, start=start)
        self.relaxed = run.ledger.total("edges")
        self.distances = stored(run.df.select("id", "dist"), "stream-distances")
