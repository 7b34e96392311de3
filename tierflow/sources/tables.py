"""Tables, and the graphs and set systems that they hold."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierflow.graph import Graph, SetSystem
from tierflow.plans.storage import BROADCAST_ROWS, partitions, stored


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def _both_ways(pairs: DataFrame) -> Graph:
    """An undirected graph of pairs ``src, dst``, made once: methods count, bucket and traverse it several times."""
    both = pairs.unionByName(pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).filter("src <> dst").distinct()
    return Graph.of(stored(both, "graph"))


def supply(spark: SparkSession, sf_dir: str) -> Graph:
    """Part p and supplier (number of parts + s) if a line item has both."""
    parts = load(spark, sf_dir, "part").count()
    return _both_ways(load(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), (F.col("l_suppkey") + parts).alias("dst")).distinct())


def _ordered_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey")
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    return items.join(orders, items.l_orderkey == orders.o_orderkey).select("l_partkey", "o_custkey").distinct()


def purchase(spark: SparkSession, sf_dir: str) -> Graph:
    """Part p and customer (number of parts + c) if an order has both."""
    parts = load(spark, sf_dir, "part").count()
    return _both_ways(_ordered_parts(spark, sf_dir).select(F.col("l_partkey").alias("src"), (F.col("o_custkey") + parts).alias("dst")))


def copart(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts of the same order."""
    one = load(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("src")).distinct()
    return _both_ways(one.join(one.withColumnRenamed("src", "dst"), "l_orderkey").filter("src < dst").select("src", "dst").distinct())


def handoff(spark: SparkSession, sf_dir: str) -> Graph:
    """User to the user of the next event; directed. The order is by range partitions, their borders stitched."""
    rows = load(spark, sf_dir, "events", "ts", "event_id", "user_id").repartitionByRange(partitions(spark), "ts", "event_id")
    rows = stored(rows.withColumn("part", F.spark_partition_id()), "handoff")
    order = Window.partitionBy("part").orderBy("ts", "event_id")
    heads = rows.groupBy("part").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("head"))  # a row a partition
    heads = heads.select((F.lag("part").over(Window.orderBy("part"))).alias("part"), "head")
    nexts = rows.withColumn("next", F.lead("user_id").over(order)).join(F.broadcast(heads), "part", "left")
    pairs = nexts.select(F.col("user_id").alias("src"), F.coalesce("next", "head").alias("dst"))
    return Graph.of(stored(pairs.filter("dst IS NOT NULL AND src <> dst").distinct(), "graph"), directed=True)


def successive(spark: SparkSession, sf_dir: str) -> Graph:
    """Customer to the customer of the order with the next number; directed."""
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    nexts = orders.select((F.col("o_orderkey") - 1).alias("o_orderkey"), F.col("o_custkey").alias("dst"))
    pairs = orders.join(nexts, "o_orderkey").select(F.col("o_custkey").alias("src"), "dst")
    return Graph.of(stored(pairs.filter("src <> dst").distinct(), "graph"), directed=True)


def orderpart(spark: SparkSession, sf_dir: str) -> Graph:
    """Part p and order (number of parts + o)."""
    parts = load(spark, sf_dir, "part").count()
    return _both_ways(load(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), (F.col("l_orderkey") + parts).alias("dst")).distinct())


def userkey(spark: SparkSession, sf_dir: str) -> Graph:
    """User u and (1,000,000 + k) of the events' JSON."""
    keys = load(spark, sf_dir, "events").select(F.col("user_id").alias("src"), (F.get_json_object("props", "$.k").cast("long") + 1_000_000).alias("dst"))
    return _both_ways(keys.filter("dst IS NOT NULL").distinct())


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``src, dst``: the url of a page and the target of a link on it, as strings."""
    pages = load(spark, sf_dir, "pages", "url", "html")
    return pages.select(F.col("url").alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), 1)).alias("dst")).distinct()


def _named(pairs: DataFrame) -> Graph:
    """Strings as dense numbers in their order."""
    graph, _ = _both_ways(pairs).relabel()
    return Graph.of(stored(graph.edges, "graph"))


def page_link(spark: SparkSession, sf_dir: str) -> Graph:
    return _named(page_links(spark, sf_dir))


def host_link(spark: SparkSession, sf_dir: str) -> Graph:
    return _named(page_links(spark, sf_dir).select(F.regexp_extract("src", "^[a-z]+://([^/]+)", 1).alias("src"), "dst"))


def geo(spark: SparkSession, sf_dir: str) -> Graph:
    """A forest: region r, nation 100 + n, supplier 1000 + s."""
    nation = load(spark, sf_dir, "nation").select((F.col("n_nationkey") + 100).cast("long").alias("src"), F.col("n_regionkey").cast("long").alias("dst"))
    supplier = load(spark, sf_dir, "supplier").select((F.col("s_suppkey") + 1000).alias("src"), (F.col("s_nationkey") + 100).cast("long").alias("dst"))
    return _both_ways(nation.unionByName(supplier))


def supplier_part(spark: SparkSession, sf_dir: str) -> SetSystem:
    return SetSystem(stored(load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("set_id"), F.col("l_partkey").alias("elem_id")).distinct(), "sets"))


def customer_part(spark: SparkSession, sf_dir: str) -> SetSystem:
    return SetSystem(stored(_ordered_parts(spark, sf_dir).select(F.col("o_custkey").alias("set_id"), F.col("l_partkey").alias("elem_id")), "sets"))


#: A word between ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``doc_id, words``: the distinct words between ASCII white space."""
    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    return docs.select("doc_id", F.array_distinct(F.regexp_extract_all("text", F.lit(WORD), 0)).alias("words"))


def doc_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``doc_id, token``: the distinct words between ASCII white space."""
    return doc_words(spark, sf_dir).select("doc_id", F.explode("words").alias("token"))


def doc_token(spark: SparkSession, sf_dir: str) -> SetSystem:
    """Documents as sets of words; a word's element id is a hash of it. Only ids that several documents have are made distinct by a shuffle."""
    number = lambda word: F.conv(F.substring(F.md5(word), 1, 15), 16, 10).cast("long")
    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    twice = stored(docs.groupBy("doc_id").count().filter("count > 1").select("doc_id"), "repeated")
    mine = docs.select("doc_id", F.array_distinct(F.transform(F.regexp_extract_all("text", F.lit(WORD), 0), number)).alias("elems"))
    flag = F.broadcast(twice.withColumn("again", F.lit(True))) if (n := twice.count()) <= BROADCAST_ROWS else twice.withColumn("again", F.lit(True))
    if not n:
        pairs = mine.select(F.col("doc_id").alias("set_id"), F.explode("elems").alias("elem_id"))
    else:
        rows = mine.withColumnRenamed("doc_id", "set_id").join(flag.withColumnRenamed("doc_id", "_id"), F.col("set_id").eqNullSafe(F.col("_id")), "left").drop("_id")
        rows = rows.select("set_id", "again", F.explode("elems").alias("elem_id"))
        pairs = rows.filter("again IS NULL").select("set_id", "elem_id").unionByName(rows.filter("again").select("set_id", "elem_id").distinct())
    return SetSystem(stored(pairs, "sets"))
