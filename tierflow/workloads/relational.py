"""Queries of the relational, function and streaming surface around the methods."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierflow.functions import udfs
from tierflow.functions.weights import pair_hash, pair_hash_sql
from tierflow.operators import coreness as K
from tierflow.operators import sssp as S
from tierflow.operators.jaccard import jaccard_classes
from tierflow.sources import tables as T
from tierflow.streaming import windows as W
from tierflow.workloads import sql as Q

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, f: Query, oracle: str | None = None) -> None:
    QUERIES[name] = f
    if oracle is not None:
        ORACLES[name] = oracle


count = lambda: F.count(F.lit(1))
SUPPLY = Q.edges("supply")
DEG = "deg AS (SELECT src AS id, count(*) AS d FROM edges GROUP BY 1)"
degrees = lambda s, d: T.supply(s, d).out_degrees()
cores = lambda s, d: K.coreness(T.supply(s, d), tail="auto").df

# Projections, filters
add("edge_project", lambda s, d: T.supply(s, d).with_heavy_weights().edges.select("src", (F.col("dst") * 2).alias("dst2"), "w"), f"WITH {Q.weighted('supply', 'heavy')} SELECT src, dst * 2 AS dst2, w FROM wedges")
add(
    "filter_predicates",
    lambda s, d: T.load(s, d, "part", "p_partkey", "p_brand", "p_type", "p_size").filter(
        F.col("p_size").between(5, 40) & ~F.col("p_brand").isin("Brand#11", "Brand#12") & F.col("p_type").like("%A%") & F.col("p_brand").rlike("[0-9]+") & ~F.col("p_type").eqNullSafe(F.lit(None).cast("string"))
    ).select("p_partkey", F.when(F.col("p_size") > 20, "large").otherwise("small").alias("size_class")),
    "SELECT p_partkey, CASE WHEN p_size > 20 THEN 'large' ELSE 'small' END AS size_class FROM part WHERE p_size BETWEEN 5 AND 40 AND p_brand NOT IN ('Brand#11', 'Brand#12') AND p_type LIKE '%A%' AND regexp_matches(p_brand, '[0-9]+') AND p_type IS NOT NULL",
)

# Joins
add(
    "join_inner_revenue",
    lambda s, d: T.load(s, d, "lineitem", "l_orderkey", "l_extendedprice", "l_discount").join(T.load(s, d, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    .groupBy("o_custkey").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue")),
    "SELECT o_custkey, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
)
add("join_semi_frontier", lambda s, d: (g := T.supply(s, d)).edges.join(g.vertices.filter("id < 50").withColumnRenamed("id", "src"), "src", "left_semi"), f"WITH {SUPPLY} SELECT src, dst FROM edges WHERE src < 50")
add(
    "join_anti_unvisited",
    lambda s, d: (g := T.supply(s, d)).vertices.join(g.edges.filter("src < 5").select(F.col("dst").alias("id")), "id", "left_anti"),
    f"WITH {SUPPLY}, {Q.VERTICES} SELECT id FROM vertices WHERE id NOT IN (SELECT dst FROM edges WHERE src < 5)",
)
add(
    "join_outer_degree0",
    lambda s, d: T.load(s, d, "customer", "c_custkey").join(T.load(s, d, "orders", "o_custkey").groupBy("o_custkey").agg(count().alias("n")), F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n")),
    "SELECT c_custkey, count(o_custkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1",
)
BANDS = [(0, 0, 30), (1, 30, 50), (2, 50, 200), (3, 200, 2**63 - 1)]
add(
    "join_range_bucket",
    lambda s, d: degrees(s, d).join(F.broadcast(s.createDataFrame(BANDS, "band int, low long, high long")), (F.col("d") >= F.col("low")) & (F.col("d") < F.col("high"))).groupBy("band").agg(count().alias("n")),
    f"WITH {SUPPLY}, {DEG}, bands(band, low, high) AS (VALUES {', '.join(map(str, BANDS))}) SELECT band, count(*) AS n FROM deg JOIN bands ON d >= low AND d < high GROUP BY 1",
)


def _asof(s, d):
    """The last order at or before each event, of the customer with the user's number: one window over the union of both."""
    events = T.load(s, d, "events").select(F.col("user_id").alias("k"), F.col("ts").alias("t"), "event_id", F.lit(None).cast("long").alias("o"), F.lit(1).alias("side"))
    orders = T.load(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderkey").alias("o"), F.lit(0).alias("side"))
    order = Window.partitionBy("k").orderBy("t", "side", "o").rowsBetween(Window.unboundedPreceding, 0)
    return events.unionByName(orders).withColumn("last", F.last("o", ignorenulls=True).over(order)).filter("side = 1").select("event_id", F.col("last").alias("order_id"))


add(
    "join_asof_events",
    _asof,
    "SELECT event_id, (SELECT o_orderkey FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts ORDER BY o_orderdate DESC, o_orderkey DESC LIMIT 1) AS order_id FROM events",
)
add(
    "join_interval_events",
    lambda s, d: (e := T.load(s, d, "events", "event_id", "ts", "user_id", "event_type")).join(
        e.select(F.col("event_id").alias("other"), F.col("ts").alias("ts2"), F.col("user_id").alias("u2"), F.col("event_type").alias("k2")),
        (F.col("user_id") == F.col("u2")) & (F.col("event_type") == F.col("k2")) & (F.col("ts2") > F.col("ts")) & (F.col("ts2") <= F.col("ts") + F.expr("INTERVAL 30 MINUTES")),
    ).select("event_id", "other"),
    "SELECT a.event_id, b.event_id AS other FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = b.event_type AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTES",
)
add(
    "join_full",
    lambda s, d: T.load(s, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(count().alias("customers")).join(T.load(s, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(count().alias("suppliers")), "k", "full"),
    "SELECT k, customers, suppliers FROM (SELECT c_nationkey AS k, count(*) AS customers FROM customer GROUP BY 1) FULL JOIN (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier GROUP BY 1) USING (k)",
)
for _hint in ("broadcast", "merge", "shuffle_hash"):
    add(
        f"join_hint_{_hint}",
        lambda s, d, h=_hint: T.load(s, d, "supplier").join(T.load(s, d, "nation").hint(h), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(count().alias("n")),
        "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1",
    )

# Aggregates
CORES = Q.peel("supply")
add(
    "agg_degree_by_nation",
    lambda s, d: T.supply(s, d).out_degrees().join(T.load(s, d, "supplier").crossJoin(F.broadcast(T.load(s, d, "part").agg(count().alias("np")))).select((F.col("s_suppkey") + F.col("np")).alias("id"), "s_nationkey"), "id").groupBy("s_nationkey").agg(F.sum("d").alias("total"), F.max("d").alias("top"), F.count_if(F.col("d") > 500).alias("large")),
    f"WITH {SUPPLY}, {DEG} SELECT s_nationkey, CAST(sum(d) AS BIGINT) AS total, max(d) AS top, count(*) FILTER (WHERE d > 500) AS large FROM deg JOIN supplier ON id = s_suppkey + {Q.PARTS} GROUP BY 1",
)
add(
    "agg_cube_core_segment",
    lambda s, d: K.coreness(T.purchase(s, d), tail="auto").df.join(T.load(s, d, "customer").crossJoin(F.broadcast(T.load(s, d, "part").agg(count().alias("np")))).select((F.col("c_custkey") + F.col("np")).alias("id"), "c_mktsegment"), "id").cube("core", "c_mktsegment").agg(count().alias("n")),
    f"WITH RECURSIVE {Q.peel('purchase')} SELECT core, c_mktsegment, count(*) AS n FROM cores JOIN customer ON id = c_custkey + {Q.PARTS} GROUP BY CUBE (core, c_mktsegment)",
)
add(
    "agg_rollup_dist",
    lambda s, d: S.dijkstra_sequential(T.supply(s, d).with_log_weights(), 0).withColumn("even", F.col("id") % 2 == 0).rollup("dist", "even").agg(count().alias("n")),
    Q.distance_query("supply", "log", "SELECT dist, even, count(*) AS n FROM (SELECT dist, id % 2 = 0 AS even FROM found) GROUP BY ROLLUP (dist, even)"),
)
GROUPING = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"
add("agg_grouping_sets", lambda s, d: T.load(s, d, "lineitem").groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(count().alias("n")), GROUPING)
add("agg_distinct_neighbors", lambda s, d: T.load(s, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_orderkey").alias("orders")), "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY 1")
KINDS = ["click", "view", "purchase", "login", "logout"]
add(
    "agg_pivot_event_types",
    lambda s, d: T.load(s, d, "events").groupBy("user_id").pivot("event_type", KINDS).agg(count()).select("user_id", *(F.coalesce(k, F.lit(0)).alias(k) for k in KINDS)),
    "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{k}') AS {k}" for k in KINDS) + " FROM events GROUP BY 1",
)
add("agg_approx", lambda s, d: T.load(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median")))
add("agg_min_max_by", lambda s, d: T.load(s, d, "orders").groupBy("o_orderstatus").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"), F.bool_or(F.col("o_totalprice") > 400000).alias("any_dear")),
    "SELECT o_orderstatus, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, bool_or(o_totalprice > 400000) AS any_dear FROM orders GROUP BY 1")

# Windows
add("win_rank_core", lambda s, d: cores(s, d).withColumn("band", F.col("id") % 10).select("id", F.rank().over(w := Window.partitionBy("band").orderBy(F.desc("core"))).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense")),
    f"WITH RECURSIVE {CORES} SELECT id, rank() OVER w AS rank, dense_rank() OVER w AS dense FROM cores WINDOW w AS (PARTITION BY id % 10 ORDER BY core DESC)")
add("win_handoff_lead", lambda s, d: T.load(s, d, "events", "event_id", "ts", "user_id").select("event_id", F.lead("event_id").over(w := Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("following"), F.lag("event_id").over(w).alias("previous")),
    "SELECT event_id, lead(event_id) OVER w AS following, lag(event_id) OVER w AS previous FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
add("win_running_degree", lambda s, d: degrees(s, d).select("id", F.sum("d").over(Window.partitionBy(F.col("id") % 7).orderBy("id").rowsBetween(Window.unboundedPreceding, 0)).alias("running")),
    f"WITH {SUPPLY}, {DEG} SELECT id, CAST(sum(d) OVER (PARTITION BY id % 7 ORDER BY id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM deg")
add("win_ntile_dist", lambda s, d: S.dijkstra_sequential(T.supply(s, d).with_log_weights(), 0).select("id", F.ntile(4).over(Window.partitionBy(F.col("id") % 5).orderBy("dist", "id")).cast("long").alias("quarter")),
    Q.distance_query("supply", "log", "SELECT id, ntile(4) OVER (PARTITION BY id % 5 ORDER BY dist, id) AS quarter FROM found"))
add("win_range_frame", lambda s, d: degrees(s, d).select("id", F.count(F.lit(1)).over(Window.partitionBy(F.col("id") % 3).orderBy("d").rangeBetween(-2, 2)).alias("near")),
    f"WITH {SUPPLY}, {DEG} SELECT id, count(*) OVER (PARTITION BY id % 3 ORDER BY d RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM deg")

# Order and limits
add("topk_core_parts", lambda s, d: cores(s, d).orderBy(F.desc("core"), "id").limit(20), f"WITH RECURSIVE {CORES} SELECT id, core FROM cores ORDER BY core DESC, id LIMIT 20")
add("topk_per_nation", lambda s, d: T.load(s, d, "customer").withColumn("k", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).filter("k <= 3").select("c_nationkey", "c_custkey", F.col("k").cast("long").alias("k")),
    "SELECT c_nationkey, c_custkey, k FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS k FROM customer) WHERE k <= 3")
add("limit_offset", lambda s, d: T.load(s, d, "part", "p_partkey", "p_size").orderBy(F.desc("p_size"), "p_partkey").offset(10).limit(15), "SELECT p_partkey, p_size FROM part ORDER BY p_size DESC, p_partkey LIMIT 15 OFFSET 10")

# Sets of rows
add("set_union_edges", lambda s, d: T.supply(s, d).edges.union(T.purchase(s, d).edges).distinct().groupBy("src").agg(count().alias("n")), f"WITH a AS ({Q.PAIRS['supply']}), b AS ({Q.PAIRS['purchase']}), e AS (SELECT a, b FROM a UNION SELECT b, a FROM a UNION SELECT a, b FROM b UNION SELECT b, a FROM b) SELECT a AS src, count(*) AS n FROM e GROUP BY 1")
add("set_intersect_neighbors", lambda s, d: (g := T.supply(s, d)).neighbours(2000).intersect(g.neighbours(2001)), f"WITH {SUPPLY} SELECT dst AS id FROM edges WHERE src = 2000 INTERSECT SELECT dst FROM edges WHERE src = 2001")
add("set_except_edges", lambda s, d: (g := T.supply(s, d)).edges.exceptAll(g.edges.filter("src % 2 = 0")), f"WITH {SUPPLY} SELECT src, dst FROM edges WHERE src % 2 <> 0")

# Functions
add("fn_string_hosts", lambda s, d: T.load(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1)).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), 1)).cast("long").alias("links")),
    "SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/]+)', 1)) AS host, len(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS links FROM pages")
add("fn_date_trunc_orders", lambda s, d: T.load(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month(F.date_trunc("quarter", "o_orderdate")).cast("long").alias("m")).agg(count().alias("n"), F.max(F.datediff(F.lit("2000-01-01").cast("date"), F.col("o_orderdate").cast("date"))).cast("long").alias("oldest")),
    "SELECT year(o_orderdate) AS y, month(date_trunc('quarter', o_orderdate)) AS m, count(*) AS n, CAST(max(date_diff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01')) AS BIGINT) AS oldest FROM orders GROUP BY 1, 2")
add("fn_math_bucketnum", lambda s, d: degrees(s, d).select("id", F.floor(F.log(F.col("d").cast("double")) / F.log(F.lit(1.1)) + 1e-9).alias("b"), F.greatest("d", F.lit(30)).alias("g"), F.pmod(F.col("d") - 40, F.lit(7)).alias("p")),
    f"WITH {SUPPLY}, {DEG} SELECT id, CAST(floor(ln(CAST(d AS DOUBLE)) / ln(CAST(1.1 AS DOUBLE)) + 1e-9) AS BIGINT) AS b, greatest(d, 30) AS g, ((d - 40) % 7 + 7) % 7 AS p FROM deg")
add("fn_array_adjacency", lambda s, d: T.supply(s, d).edges.groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("n")).select("src", F.size("n").cast("long").alias("size"), F.size(F.filter("n", lambda x: x % 2 == 0)).cast("long").alias("even"), F.aggregate("n", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.element_at("n", 1).alias("first")),
    f"WITH {SUPPLY} SELECT src, count(*) AS size, count(*) FILTER (WHERE dst % 2 = 0) AS even, CAST(sum(dst) AS BIGINT) AS total, min(dst) AS first FROM edges GROUP BY 1")
add("fn_map_core_hist", lambda s, d: K.core_histogram(cores(s, d)).groupBy().agg(F.map_from_entries(F.collect_list(F.struct("core", "n"))).alias("m")).select(F.explode("m").alias("core", "n")), f"WITH RECURSIVE {CORES} SELECT core, count(*) AS n FROM cores GROUP BY 1")
add("fn_json_props", lambda s, d: T.load(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long").getField("k").alias("k2")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k2 FROM events")


# Queries in SQL
def _sql(text):
    def run(s, d):
        for name in ("nation", "customer", "orders", "lineitem", "part", "supplier"):
            T.load(s, d, name).createOrReplaceTempView(f"tf_{name}")
        return s.sql(text)

    return run


for _name, _text in {
    "sql_exists_edge": "SELECT p_partkey FROM {part} p WHERE EXISTS (SELECT 1 FROM {lineitem} l WHERE l.l_partkey = p.p_partkey AND l.l_quantity > 49)",
    "sql_lateral_topk": "SELECT n_name, t.c_custkey FROM {nation} n, LATERAL (SELECT c_custkey FROM {customer} c WHERE c.c_nationkey = n.n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t",
    "sql_scalar_max_core": "WITH d AS (SELECT l_suppkey AS id, count(DISTINCT l_partkey) AS d FROM {lineitem} GROUP BY l_suppkey) SELECT id, d FROM d WHERE d = (SELECT max(d) FROM d)",
}.items():
    _names = {n: n for n in ("nation", "customer", "orders", "lineitem", "part", "supplier")}
    add(_name, _sql(_text.format(**{n: f"tf_{n}" for n in _names})), _text.format(**_names))

# Vectors and texts
#: Vectors of one block of queries.
QUERY_BLOCK = 4096


def _knn(s, d):
    """For every vector whose id is divisible by 100, all others within a cosine distance of 0.9; exact.

    Queries go in blocks of a bounded size to where the vectors lie, one pass a block; no vector is moved.
    """
    vectors = T.load(s, d, "embeddings", "vec_id", "embedding").filter("embedding IS NOT NULL").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    out = s.createDataFrame([], "src long, dst long, w double")

    def search(batches, block):
        ids, q = block.value
        for b in batches:
            if not b.num_rows:
                continue
            mine = b.column(0).to_numpy()
            v = np.stack(b.column(1).to_numpy(zero_copy_only=False))
            v /= np.linalg.norm(v, axis=1, keepdims=True)
            far = np.round(1 - q @ v.T, 4)
            at, to = np.nonzero((far <= 0.9) & (ids[:, None] != mine[None, :]))
            yield pa.RecordBatch.from_pydict({"src": ids[at], "dst": mine[to], "w": far[at, to]})

    def blocks():
        held = []
        for r in vectors.filter("vec_id % 100 = 0").orderBy("vec_id").toLocalIterator():
            held.append((r.vec_id, r.e))
            if len(held) == QUERY_BLOCK:
                yield held
                held = []
        if held:
            yield held

    for held in blocks():
        q = np.array([e for _, e in held], float)
        shared = s.sparkContext.broadcast((np.array([i for i, _ in held], np.int64), q / np.linalg.norm(q, axis=1, keepdims=True)))
        out = out.unionByName(vectors.mapInArrow(lambda batches, block=shared: search(batches, block), "src long, dst long, w double"))
    return out


_DOT = "list_sum(list_transform(range(1, 65), lambda i: CAST({}[i] AS DOUBLE) * CAST({}[i] AS DOUBLE)))"
add("knn_edges", _knn, f"SELECT src, dst, w FROM (SELECT a.vec_id AS src, b.vec_id AS dst, round(1 - {_DOT.format('a.embedding', 'b.embedding')} / (sqrt({_DOT.format('a.embedding', 'a.embedding')}) * sqrt({_DOT.format('b.embedding', 'b.embedding')})), 4) AS w FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id AND a.vec_id % 100 = 0) WHERE w <= 0.9")
TOKENS = r"tokens AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) AS token FROM documents)"
add("doc_token_edges", lambda s, d: T.doc_tokens(s, d), f"WITH {TOKENS} SELECT doc_id, token FROM tokens")


# Pairs of word sets that share half their words or more; equal sets are one class, which its least document stands for.
CLASSES = f"WITH {TOKENS}, keys AS (SELECT doc_id, string_agg(token, ' ' ORDER BY token) AS k, count(*) AS n FROM tokens GROUP BY 1), classes AS (SELECT k, n, min(doc_id) AS rep, count(*) AS size FROM keys GROUP BY 1, 2)"
_sets = lambda s, d: T.doc_words(s, d).filter(F.size("words") > 0).select(F.col("doc_id").alias("set_id"), F.col("words").alias("elems"))
add(
    "near_doc_edges",
    lambda s, d: jaccard_classes(_sets(s, d), 0.5)[0],
    f"{CLASSES}, held AS (SELECT rep, n, token FROM classes JOIN tokens ON doc_id = rep), c AS (SELECT a.rep AS src, b.rep AS dst, a.n AS x, b.n AS y, count(*) AS common FROM held a JOIN held b ON a.token = b.token AND a.rep < b.rep GROUP BY 1, 2, 3, 4) "
    "SELECT src, dst, w FROM (SELECT src, dst, round(common / (x + y - common), 6) AS w FROM c) WHERE w >= 0.5",
)
add("near_doc_classes", lambda s, d: jaccard_classes(_sets(s, d), 0.5)[1].select(F.col("set_id").alias("doc_id"), "rep"), f"{CLASSES} SELECT doc_id, rep FROM keys JOIN classes USING (k, n)")
add("sample_edges", lambda s, d: T.supply(s, d).edges.filter(pair_hash("src", "dst") % 10 == 0), f"WITH {SUPPLY} SELECT src, dst FROM edges WHERE {pair_hash_sql('src', 'dst')} % 10 = 0")


# Python functions
def _functions(f):
    def run(s, d):
        udfs.register(s)
        return f(s, d)

    return run


add("udf_bucket_of", _functions(lambda s, d: degrees(s, d).select("id", udfs.bucket_of("d", F.lit(10)).alias("bucket"))), f"WITH {SUPPLY}, {DEG} SELECT id, d // 10 AS bucket FROM deg")
add("udaf_h_index", _functions(lambda s, d: (g := T.handoff(s, d).symmetrized()).edges.join(g.out_degrees().withColumnRenamed("id", "dst"), "dst").groupBy("src").agg(udfs.h_index("d").alias("h"))),
    f"WITH {Q.edges('handoff')}, {DEG}, r AS (SELECT src, d, row_number() OVER (PARTITION BY src ORDER BY d DESC) AS k FROM edges JOIN deg ON id = dst) SELECT src, max(least(d, k)) AS h FROM r GROUP BY 1")
def _neighbours(s, d):
    T.load(s, d, "customer").createOrReplaceTempView("tf_customer")
    n = T.load(s, d, "customer").count()
    return s.sql(f"SELECT c_custkey AS id, n.slot, n.neighbour FROM tf_customer, LATERAL random_neighbours(c_custkey, 8, {n}) n")


add("udtf_random_neighbors", _functions(_neighbours), f"SELECT c_custkey AS id, CAST(j AS INTEGER) AS slot, {pair_hash_sql('c_custkey', 'j')} % (SELECT count(*) FROM customer) AS neighbour FROM customer, range(8) AS u(j)")


def _core_table(s, d):
    T.handoff(s, d).symmetrized().edges.createOrReplaceTempView("tf_handoff_edges")
    return s.sql("SELECT id, core FROM core_table(TABLE(tf_handoff_edges) WITH SINGLE PARTITION)")


add("udtf_core_table", _functions(_core_table), Q.core_query("handoff", "SELECT id, core FROM cores"))

# Streams, drained
START = "CAST(epoch(time_bucket(INTERVAL {}, ts, TIMESTAMP '1970-01-01')) AS BIGINT)"
add("stream_tumbling", lambda s, d: W.drained(W.tumbling(W.event_stream(s, d))), f"SELECT {START.format('6 HOURS')} AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("stream_sliding", lambda s, d: W.drained(W.sliding(W.event_stream(s, d))),
    f"SELECT start, count(*) AS n, max(event_id) AS last FROM (SELECT event_id, unnest([b, b - 10800]) AS start FROM (SELECT event_id, {START.format('3 HOURS')} AS b FROM events)) GROUP BY 1")
add("stream_session", lambda s, d: W.drained(W.sessions(W.event_stream(s, d)), "complete"),
    "SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM (SELECT *, sum(brk) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS brk FROM events)) GROUP BY user_id, g")
add("stream_dedup", lambda s, d: W.drained(W.deduplicated(W.event_stream(s, d)).select("event_id", "user_id"), "append"), "SELECT DISTINCT event_id, user_id FROM events")
add("stream_static_join", lambda s, d: W.drained(W.enriched(W.event_stream(s, d), T.load(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")).groupBy("c_mktsegment").agg(count().alias("n"))),
    "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
