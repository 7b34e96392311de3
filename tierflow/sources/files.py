"""Edge lists and adjacency in files, and the compressed graph store."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.graph import Graph
from tierflow.plans.storage import partitions

EDGE, WEIGHTED = "src long, dst long", "src long, dst long, w long"
#: Neighbours in one adjacency block; a hub has many blocks.
BLOCK = 65_536


def read_edges(spark: SparkSession, path: str, fmt: str, weighted: bool = False) -> DataFrame:
    """``src, dst[, w]`` from parquet, orc, json, csv, or text lines with the numbers between blanks; ``adjacency`` is JSON with an array of targets."""
    schema = WEIGHTED if weighted else EDGE
    if fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        names = schema.replace(" long", "").split(", ")
        lines = spark.read.text(path).filter("trim(value) <> '' AND value NOT LIKE '#%'")
        return lines.select(*(parts[k].cast("long").alias(c) for k, c in enumerate(names)))
    if fmt == "adjacency":
        return spark.read.schema("src long, dsts array<long>").json(path).select("src", F.explode("dsts").alias("dst"))
    return spark.read.schema(schema).format(fmt).load(path)


def write_edges(edges: DataFrame, path: str, fmt: str) -> None:
    if fmt == "adjacency":
        edges.groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("dsts")).write.mode("overwrite").json(path)
    elif fmt == "text":
        edges.select(F.concat_ws(" ", *edges.columns).alias("value")).write.mode("overwrite").text(path)
    else:
        edges.write.mode("overwrite").format(fmt).save(path)


def write_graph(graph: Graph, path: str, parts: int | None = None) -> None:
    """Edges by ``part`` of their source, sorted, so deltas are small and a set of sources prunes files."""
    parts = parts or partitions(graph.spark)
    rows = graph.edges.withColumn("part", F.pmod(F.hash("src"), F.lit(parts)))
    rows.repartition(parts, "part").sortWithinPartitions("part", "src", "dst").write.mode("overwrite").option("compression", "zstd").partitionBy("part").parquet(f"{path}/edges")
    graph.vertices.write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/vertices")


def open_graph(spark: SparkSession, path: str, directed: bool = False) -> Graph:
    edges = spark.read.parquet(f"{path}/edges")
    return Graph(edges.drop("part"), spark.read.parquet(f"{path}/vertices"), directed)


def edges_of(spark: SparkSession, path: str, frontier: DataFrame, parts: int, most: float = 0.2) -> DataFrame:
    """The stored edges out of ``frontier(id)``: only the parts that hold one of them are read, unless those are many."""
    edges = spark.read.parquet(f"{path}/edges")
    hit = [r[0] for r in frontier.select(F.pmod(F.hash("id"), F.lit(parts)).alias("p")).distinct().collect()]  # at most `parts` numbers
    if len(hit) <= most * parts:
        edges = edges.filter(F.col("part").isin(hit))
    return edges.join(frontier.select(F.col("id").alias("src")), "src", "left_semi").drop("part")


def adjacency_blocks(graph: Graph, size: int = BLOCK) -> DataFrame:
    """``src, block_no, dsts``: neighbours in blocks of bounded size."""
    blocks = graph.edges.groupBy("src").agg(F.ceil(F.count(F.lit(1)) / size).alias("blocks"))
    rows = graph.edges.join(blocks, "src").withColumn("block_no", F.pmod(F.xxhash64("dst"), F.col("blocks")).cast("int"))
    return rows.groupBy("src", "block_no").agg(F.sort_array(F.collect_list("dst")).alias("dsts"))


def write_result(df: DataFrame, target: str, fmt: str) -> None:
    """To parquet, csv, json or orc files, to ``noop``, or to a temporary view named ``target``."""
    if fmt == "view":
        df.createOrReplaceTempView(target)
    elif fmt == "noop":
        df.write.format("noop").mode("overwrite").save()
    else:
        df.write.mode("overwrite").format(fmt).save(target)
