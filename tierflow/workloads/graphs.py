"""Queries of the graph methods."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.functions import primitives as P
from tierflow.functions.weights import pair_hash, pair_hash_sql
from tierflow.graph import Graph, SetSystem
from tierflow.operators import buckets as B
from tierflow.operators import coreness as K
from tierflow.operators import edges as E
from tierflow.operators import measures as M
from tierflow.operators import setcover as C
from tierflow.operators import sssp as S
from tierflow.operators import traverse as V
from tierflow.operators.subset import VertexSubset, vertex_filter, vertex_map
from tierflow.plans.storage import stored
from tierflow.sources import tables as T
from tierflow.sources.generated import neighbours_of_table
from tierflow.workloads import sql as Q

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return add


def handoff_sym(s: SparkSession, d: str) -> Graph:
    """Both ways, made once: methods count, bucket and traverse it several times."""
    graph = T.handoff(s, d).symmetrized()
    return replace(graph, edges=stored(graph.edges, "graph"))


def every_third(g: Graph) -> VertexSubset:
    return VertexSubset(g.vertices.filter("id % 3 = 0"))


SUB = "sub AS (SELECT id FROM vertices WHERE id % 3 = 0)"


# Array primitives
def _counts(s, d):
    return T.load(s, d, "lineitem", "l_partkey", "l_orderkey", "l_linenumber").groupBy(F.col("l_partkey").alias("key")).agg(F.count(F.lit(1)).alias("n"), F.max("l_orderkey").alias("last"))


COUNTS = "counts AS (SELECT l_partkey AS key, count(*) AS n, max(l_orderkey) AS last FROM lineitem GROUP BY 1)"
query("scan_sum", f"WITH {COUNTS} SELECT key, n, CAST(coalesce(sum(n) OVER (ORDER BY key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS scan FROM counts")(
    lambda s, d: P.exclusive_scan(_counts(s, d), "n", ["key"]).select("key", "n", "scan")
)
query("scan_max", f"WITH {COUNTS} SELECT key, last, coalesce(max(last) OVER (ORDER BY key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) AS scan FROM counts")(
    lambda s, d: P.exclusive_scan(_counts(s, d), "last", ["key"], "max", -1).select("key", "last", "scan")
)
query("reduce_minmax", "SELECT min(l_orderkey) AS lo, max(l_orderkey) AS hi, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem")(
    lambda s, d: P.reduce_all(T.load(s, d, "lineitem"), F.min("l_orderkey").alias("lo"), F.max("l_orderkey").alias("hi"), F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("total"))
)
query("filter_pack", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity >= 45 AND l_returnflag = 'R'")(
    lambda s, d: P.keep(T.load(s, d, "lineitem"), (F.col("l_quantity") >= 45) & (F.col("l_returnflag") == "R")).select("l_orderkey", "l_linenumber")
)
query("semisort_groups", "SELECT l_suppkey AS key, count(*) AS n, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")(
    lambda s, d: P.semisort(T.load(s, d, "lineitem", "l_suppkey", "l_partkey").withColumnRenamed("l_suppkey", "key"), "key").groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("l_partkey").alias("parts"))
)
query("run_offsets", "SELECT key, CAST(sum(count) OVER (ORDER BY key) - count AS BIGINT) AS start, count FROM (SELECT l_suppkey AS key, count(*) AS count FROM lineitem GROUP BY 1)")(
    lambda s, d: P.run_offsets(T.load(s, d, "lineitem", "l_suppkey").withColumnRenamed("l_suppkey", "key"), "key")
)
query("first_touch", "SELECT l_partkey AS key, min(l_orderkey * 10 + l_linenumber) AS touch, arg_min(l_suppkey, l_orderkey * 10 + l_linenumber) AS winner FROM lineitem GROUP BY 1")(
    # Of equal touches the row that stands first in the table wins.
    lambda s, d: P.first_touch(T.load(s, d, "lineitem").select(F.col("l_partkey").alias("key"), (F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("touch"), F.col("l_suppkey").alias("winner"), F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row")), "key", "touch", ("file", "row"))
)
query(
    "write_min",
    "WITH t AS (SELECT l_partkey AS id, min(l_orderkey) AS v FROM lineitem GROUP BY 1) SELECT p_partkey AS id, least(p_size * 10, coalesce(t.v, p_size * 10)) AS v, coalesce(t.v < p_size * 10, false) AS changed FROM part LEFT JOIN t ON t.id = p_partkey",
)(
    lambda s, d: P.write_min(T.load(s, d, "part").select(F.col("p_partkey").alias("id"), (F.col("p_size") * 10).cast("long").alias("v")), T.load(s, d, "lineitem").select(F.col("l_partkey").alias("id"), F.col("l_orderkey").alias("v")), "id", "v")
)
query("pack_indices", "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey) - 1 AS position FROM orders WHERE o_orderstatus = 'F'")(
    lambda s, d: P.pack_indices(T.load(s, d, "orders").select("o_orderkey", (F.col("o_orderstatus") == "F").alias("f")), "f", ["o_orderkey"]).select("o_orderkey", "position")
)


# Vertex and edge operators
DEG = "deg AS (SELECT src AS id, count(*) AS d FROM edges GROUP BY 1)"


@query("vmap_degree_band", f"WITH {Q.edges('supply')}, {DEG} SELECT id, CASE WHEN id % 3 = 0 THEN d * 2 ELSE d END AS d, (id % 3 = 0 AND d BETWEEN 20 AND 60) AS kept FROM deg")
def _(s, d):
    g = T.supply(s, d)
    state, kept = vertex_map(g.out_degrees(), every_third(g), {"d": F.col("d") * 2}, F.col("d").between(20, 60))
    return state.join(kept.ids().withColumn("k", F.lit(True)), "id", "left").select("id", "d", F.coalesce("k", F.lit(False)).alias("kept"))


query("vfilter", f"WITH {Q.edges('supply')}, {DEG} SELECT id, d AS val FROM deg WHERE d >= 50 AND id % 2 = 0")(
    lambda s, d: vertex_filter(VertexSubset(T.supply(s, d).out_degrees().withColumnRenamed("d", "val")), (F.col("val") >= 50) & (F.col("id") % 2 == 0)).pairs()
)
STEP = f"WITH {Q.edges('supply')}, {Q.VERTICES}, {SUB} SELECT DISTINCT dst AS id FROM edges JOIN sub ON src = sub.id WHERE dst NOT IN (SELECT id FROM sub) AND dst % 2 = 0"


def _step(mode):
    def run(s, d):
        g = T.supply(s, d)
        return E.edge_map(g, every_third(g), F.lit(True), state=g.vertices, cond=(F.col("id") % 3 != 0) & (F.col("id") % 2 == 0), mode=mode).ids()

    return run


for _name, _mode in (("emap_bfs_step", "push"), ("emap_pull_step", "pull"), ("emap_auto_equals", "auto")):
    query(_name, STEP)(_step(_mode))
WSUB = f"{Q.weighted('supply', 'heavy')}, {SUB}"


def _emr(reduce_with, update):
    def run(s, d):
        g = T.supply(s, d).with_heavy_weights()
        return E.edge_map_reduce(g, every_third(g), F.col("w"), reduce_with, update()).pairs()

    return run


query("emr_min", f"WITH {WSUB} SELECT dst AS id, min(w) AS val FROM wedges JOIN sub ON src = sub.id GROUP BY 1")(_emr(F.min, lambda: F.col("red")))
query("emr_max", f"WITH {WSUB} SELECT dst AS id, max(w) AS val FROM wedges JOIN sub ON src = sub.id GROUP BY 1 HAVING max(w) > 90000")(_emr(F.max, lambda: F.when(F.col("red") > 90000, F.col("red"))))
query("emr_avg_weight", f"WITH {WSUB} SELECT dst AS id, round(avg(w), 4) AS val FROM wedges JOIN sub ON src = sub.id GROUP BY 1")(_emr(F.avg, lambda: F.round("red", 4)))
query("ems_touches", f"WITH {Q.edges('supply')}, {Q.VERTICES}, {SUB} SELECT dst AS id, count(*) AS val FROM edges JOIN sub ON src = sub.id GROUP BY 1")(
    lambda s, d: E.edge_map_sum(g := T.supply(s, d), every_third(g)).pairs()
)
query("emf_count", f"WITH {Q.edges('supply')}, {Q.VERTICES}, {SUB} SELECT sub.id, count(*) FILTER (WHERE dst % 2 = 0) AS val FROM sub JOIN edges ON src = sub.id GROUP BY 1")(
    lambda s, d: E.edge_map_filter(g := T.supply(s, d), every_third(g), g.vertices.filter("id % 2 = 0"))[0].pairs()
)
query("emf_pack_edges", f"WITH {Q.edges('supply')} SELECT src, dst FROM edges WHERE src % 3 <> 0 OR dst % 2 = 0")(
    lambda s, d: E.edge_map_filter(g := T.supply(s, d), every_third(g), g.vertices.filter("id % 2 = 0"), pack=True)[1].edges
)


@query(
    "subset_ops",
    f"WITH {Q.edges('supply')}, {Q.VERTICES}, {SUB}, even AS (SELECT id FROM vertices WHERE id % 2 = 0) "
    "SELECT 'union' AS op, id FROM (SELECT id FROM sub UNION SELECT id FROM even) UNION ALL SELECT 'intersect', id FROM (SELECT id FROM sub INTERSECT SELECT id FROM even) UNION ALL SELECT 'minus', id FROM (SELECT id FROM sub EXCEPT SELECT id FROM even)",
)
def _(s, d):
    g = T.supply(s, d)
    a, b = every_third(g), VertexSubset(g.vertices.filter("id % 2 = 0"))
    named = [x.ids().select(F.lit(op).alias("op"), "id") for op, x in (("union", a.union(b)), ("intersect", a.intersect(b)), ("minus", a.minus(b)))]
    return named[0].unionByName(named[1]).unionByName(named[2])


query("degree_hist", f"WITH {Q.edges('purchase')}, {DEG} SELECT d, count(*) AS n FROM deg GROUP BY 1")(lambda s, d: T.purchase(s, d).out_degrees().groupBy("d").agg(F.count(F.lit(1)).alias("n")))
query("sym_edges", f"WITH {Q.edges('handoff')} SELECT src, dst FROM edges")(lambda s, d: handoff_sym(s, d).validate().edges)
query("induced_edges", f"WITH {Q.edges('supply')} SELECT src, dst FROM edges WHERE src % 2 = 0 AND dst % 2 = 0")(lambda s, d: (g := T.supply(s, d)).induced(g.vertices.filter("id % 2 = 0")).edges)
query(
    "relabel_dense",
    f"WITH {Q.edges('userkey')}, {Q.VERTICES}, n AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS new_id FROM vertices) SELECT a.new_id AS src, b.new_id AS dst FROM edges JOIN n a ON a.id = src JOIN n b ON b.id = dst",
)(lambda s, d: T.userkey(s, d).relabel()[0].edges)
query("ecc_wbfs", Q.distance_query("handoff", "log", "SELECT max(dist) AS eccentricity, count(dist) AS reached FROM found"))(lambda s, d: S.eccentricity(S.weighted_bfs(handoff_sym(s, d).with_log_weights(), 0).df))
query("reversed_in_degrees", f"WITH {Q.edges('handoff', True)}, {Q.VERTICES} SELECT id, count(src) AS d FROM vertices LEFT JOIN edges ON dst = id GROUP BY 1")(lambda s, d: T.handoff(s, d).reversed().out_degrees())


for _name in ("supply", "purchase", "copart", "orderpart", "userkey", "geo", "page_link"):
    query(f"edges_{_name}", f"WITH {Q.edges(_name)} SELECT src, dst FROM edges")(lambda s, d, g=getattr(T, _name): g(s, d).edges)
HOSTS = "h AS (SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS a, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS b FROM pages)"
query("host_link_degrees", f"WITH {HOSTS}, e AS (SELECT a, b FROM h UNION SELECT b, a FROM h), g AS (SELECT a, count(*) AS d FROM e WHERE a <> b GROUP BY a) SELECT d, count(*) AS n FROM g GROUP BY d")(
    lambda s, d: T.host_link(s, d).out_degrees().groupBy("d").agg(F.count(F.lit(1)).alias("n"))
)
query("bfs_geo", Q.levels_query("geo", "SELECT id, level FROM vertices LEFT JOIN walk ON v = id"))(lambda s, d: V.bfs(T.geo(s, d), 0).select("id", "level"))


# Buckets
SUPPLIERS = "(SELECT count(*) FROM supplier)"


def _trace(buckets=8, **how):
    return lambda s, d: B.microbenchmark(s, T.load(s, d, "supplier").count(), buckets, **how).df


def _trace_on(buckets=8, **how):
    return lambda s, d: B.microbenchmark_on(T.handoff(s, d), buckets, **how).df


for _name, _how in {"bkt_lazy_equals_eager": {"impl": "logged"}, "bkt_semisorted_trace": {"impl": "semisorted"}}.items():
    query(_name, Q.microbenchmark(SUPPLIERS, 8))(_trace(**_how))
for _name, _how in {
    "bkt_seq_trace": {"impl": "sequential"},
    "bkt_exact_trace": {"impl": "exact"},
    "bkt_window_trace": {"impl": "windowed", "open_buckets": 2},
    "bkt_window_one": {"impl": "windowed", "open_buckets": 1},
    "bkt_internal_map": {"impl": "mapped"},
}.items():
    query(_name, Q.microbenchmark_on("handoff", 8))(_trace_on(**_how))
query("bkt_decreasing_trace", Q.microbenchmark_on("handoff", 8, mirrored=True))(_trace_on(impl="windowed", open_buckets=3, order=B.Order.DECREASING))
query("ubench_trace", Q.microbenchmark_on("successive", 12))(lambda s, d: B.microbenchmark_on(T.successive(s, d), 12).df)


@query("bkt_window_sweep")
def _(s, d):
    """Ids really moved, by the number of open buckets; and with none apart, in the exact structure."""
    g = T.handoff(s, d)
    rows = [(impl, k, (run := B.microbenchmark_on(g, 8, impl=impl, open_buckets=k)).ledger.total("moved"), run.ledger.rounds) for impl, k in (("windowed", 1), ("windowed", 4), ("windowed", 128), ("exact", 1))]
    return s.createDataFrame(rows, "impl string, open_buckets long, moved long, rounds long")


@query("ablation_peel")
def _(s, d):
    """What bulk peeling, the scan-all peel and the fixpoint read, by the same count in each: rows of state and of edges that their plans scan."""
    g = handoff_sym(s, d)
    runs = {"bulk": K.coreness(g), "scan_all": K.coreness_scan_all(g), "fixpoint": K.coreness_hindex(g)}
    rows = [(name, run.ledger.rounds, *(run.ledger.total(c) for c in ("edges", "vertices_scanned", "edges_scanned", "written"))) for name, run in runs.items()]
    return s.createDataFrame(rows, "method string, rounds long, edges long, vertices_scanned long, edges_scanned long, written long")


@query("ablation_internal_map")
def _(s, d):
    """Time and rows of state read, with the previous bucket given by the caller and with a table of the structure's own."""
    g = T.handoff(s, d)
    rows = [(impl, (run := B.microbenchmark_on(g, 8, impl=impl)).ledger.total("ms"), run.ledger.total("vertices_scanned")) for impl in ("exact", "mapped")]
    return s.createDataFrame(rows, "impl string, ms long, vertices_scanned long")


@query("ablation_placement")
def _(s, d):
    """Time, and ids moved, of logged updates that are written from where they are and of those dealt by bucket first."""
    n = T.load(s, d, "supplier").count()
    runs = [(name, B.microbenchmark(s, n, 8, impl=impl).ledger) for name, impl in (("histogram", "logged"), ("semisort", "semisorted"))]
    return s.createDataFrame([(name, ledger.rounds, ledger.total("moved"), ledger.total("ms")) for name, ledger in runs], "placement string, rounds long, moved long, ms long")


def _degree_buckets(s, d):
    state = T.supply(s, d).out_degrees()
    return B.make_buckets(state.select("id", "d"), F.col("d"), impl="exact")


@query("bkt_first_bucket", f"WITH {Q.edges('supply')}, {DEG} SELECT id, d AS bucket FROM deg WHERE d = (SELECT min(d) FROM deg)")
def _(s, d):
    cur, ids = _degree_buckets(s, d).next_bucket()
    return ids.df.select("id", F.lit(cur).cast("long").alias("bucket"))


query("bkt_random_access", f"WITH {Q.edges('supply')}, {DEG} SELECT id FROM deg WHERE d = 21")(lambda s, d: _degree_buckets(s, d).peek(21).ids())


@query("bkt_edge_ids", f"WITH {Q.weighted('handoff', 'log')}, n AS (SELECT w, row_number() OVER (ORDER BY src, dst) - 1 AS id FROM wedges) SELECT id FROM n WHERE w = (SELECT min(w) FROM n)")
def _(s, d):
    edges = P.exclusive_scan(handoff_sym(s, d).with_log_weights().edges.withColumn("one", F.lit(1).cast("long")), "one", ["src", "dst"], out="id")
    return B.make_buckets(edges.select("id", "w"), F.col("w"), open_buckets=2).next_bucket()[1].ids()


def _moves(s, d):
    return T.load(s, d, "orders").select(F.col("o_orderkey").alias("id"), (pair_hash(F.col("o_orderkey"), F.col("o_custkey")) % 128).alias("slot"))


PLACED = f"SELECT slot, min(position) AS first, max(position) AS last, count(DISTINCT position) AS n FROM (SELECT {pair_hash_sql('o_orderkey', 'o_custkey')} % 128 AS slot, row_number() OVER (ORDER BY {pair_hash_sql('o_orderkey', 'o_custkey')} % 128, o_orderkey) - 1 AS position FROM orders) GROUP BY slot"
for _name, _place in (("place_semisort", B.place_semisort), ("place_histogram", B.place_histogram)):
    query(_name, PLACED)(lambda s, d, f=_place: f(_moves(s, d)).groupBy("slot").agg(F.min("position").alias("first"), F.max("position").alias("last"), F.countDistinct("position").alias("n")))


# Coreness
ALL = "SELECT id, core FROM cores"
for _name in ("supply", "purchase", "copart", "userkey", "page_link"):
    query(f"coreness_{_name}", Q.core_query(_name, ALL))(lambda s, d, g=getattr(T, _name): K.coreness(g(s, d)).df)
query("coreness_handoff", Q.core_query("handoff", ALL))(lambda s, d: K.coreness(handoff_sym(s, d)).df)
query("coreness_exact", Q.core_query("handoff", ALL))(lambda s, d: K.coreness(handoff_sym(s, d), "exact").df)
query("coreness_logged", Q.core_query("handoff", ALL))(lambda s, d: K.coreness(handoff_sym(s, d), "logged").df)
query("coreness_narrow_window", Q.core_query("handoff", ALL))(lambda s, d: K.coreness(handoff_sym(s, d), open_buckets=4).df)
query("coreness_tail", Q.core_query("purchase", ALL))(lambda s, d: K.coreness(T.purchase(s, d), tail="auto").df)
query("coreness_scan_all", Q.core_query("handoff", ALL))(lambda s, d: K.coreness_scan_all(handoff_sym(s, d)).df)
query("coreness_seq", Q.core_query("purchase", ALL))(lambda s, d: K.coreness_sequential(T.purchase(s, d)))
query("coreness_hindex", Q.core_query("purchase", ALL))(lambda s, d: K.coreness_hindex(T.purchase(s, d)).df)
query("peel_rounds", Q.core_query("purchase", "SELECT max(r) AS rounds FROM peel"))(lambda s, d: s.createDataFrame([(K.peeling_complexity(K.coreness(T.purchase(s, d))),)], "rounds long"))
query("core_hist", Q.core_query("supply", "SELECT core, count(*) AS n FROM cores GROUP BY 1"))(lambda s, d: K.core_histogram(K.coreness(T.supply(s, d), tail="auto").df))
query("core_summary", Q.core_query("supply", "SELECT max(core) AS k_max, CAST(sum(core) AS BIGINT) AS total, count(*) AS n FROM cores"))(lambda s, d: K.core_summary(K.coreness(T.supply(s, d), tail="auto").df))
query("kcore_edges_k", Q.core_query("copart", "SELECT src, dst FROM edges JOIN cores a ON a.id = src JOIN cores b ON b.id = dst WHERE a.core >= 70 AND b.core >= 70"))(lambda s, d: K.kcore_edges(g := T.copart(s, d), K.coreness(g, tail="auto").df, 70))
query(
    "kcore_components",
    f"""WITH RECURSIVE {Q.peel('page_link')}, kept AS (SELECT e.src, e.dst FROM edges e JOIN cores a ON a.id = e.src JOIN cores b ON b.id = e.dst WHERE a.core >= 3 AND b.core >= 3),
    vertices AS (SELECT id FROM cores WHERE core >= 3), walk(v, c) USING KEY (v) AS (
      SELECT id, id FROM vertices
      UNION
      SELECT e.dst, min(t.c) FROM walk t JOIN kept e ON e.src = t.v JOIN recurring.walk o ON o.v = e.dst WHERE t.c < o.c GROUP BY e.dst
    ) SELECT v AS id, c AS component FROM walk""",
)(lambda s, d: K.kcore_components(g := T.page_link(s, d), K.coreness(g).df, 3))
query("components_page_link", Q.components_query(f"{Q.edges('page_link')}, {Q.VERTICES}", "SELECT v AS id, c AS component FROM walk"))(lambda s, d: V.connected_components(T.page_link(s, d)))
query("has_kcore", Q.core_query("supply", "SELECT k, max(core) >= k AS found FROM cores, (VALUES (CAST(2 AS BIGINT)), (33), (34)) AS t(k) GROUP BY k"))(
    lambda s, d: (g := T.supply(s, d)).spark.createDataFrame([(k, K.has_kcore(g, k)) for k in (2, 33, 34)], "k long, found boolean")
)
query("coreness_ledger", Q.core_query("purchase", "SELECT CAST(r AS BIGINT) AS round, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS extracted FROM (SELECT n.r, n.core IS NOT NULL AND o.core IS NULL AS gone FROM peel n JOIN peel o ON o.id = n.id AND o.r = n.r - 1) GROUP BY 1"))(
    lambda s, d: K.coreness(T.purchase(s, d)).ledger.df(s).select("round", "extracted")
)


query("coreness_moves", Q.core_query("purchase", "SELECT CAST(r AS BIGINT) AS round, CAST(count(*) FILTER (WHERE went) AS BIGINT) AS moved FROM (SELECT n.r, n.core IS NULL AND n.d <> o.d AS went FROM peel n JOIN peel o ON o.id = n.id AND o.r = n.r - 1) GROUP BY 1"))(
    lambda s, d: K.coreness(T.purchase(s, d), "exact").ledger.df(s).select("round", "moved")
)


@query(
    "coreness_bound",
    Q.core_query(
        "purchase",
        """SELECT n, buckets, CAST(calls AS BIGINT) AS next_calls, updates, n + buckets + updates AS bound, m, updates <= 2 * m AS holds FROM
           (SELECT count(*) AS n FROM cores), (SELECT count(*) AS m FROM edges), (SELECT max(core) + 1 AS buckets FROM cores), (SELECT max(r) AS calls FROM peel),
           (SELECT count(*) AS updates FROM peel n JOIN peel o ON o.id = n.id AND o.r = n.r - 1 WHERE n.core IS NULL AND n.d <> o.d)""",
    ),
)
def _(s, d):
    """Ids, buckets and updates of a run, whose sum bounds the work of the structure, and that there are no more updates than ends of edges."""
    g = T.purchase(s, d)
    found = M.bucket_bound(K.coreness(g, "exact").ledger, g.n())
    m = g.edges.count()
    return s.createDataFrame([(*(found[c] for c in ("n", "buckets", "next_calls", "updates", "bound")), m, found["updates"] <= 2 * m)], "n long, buckets long, next_calls long, updates long, bound long, m long, holds boolean")


# Shortest paths
def _sp(name, family, run, oracle_family=None):
    query(name, Q.distance_query("supply" if "supply" in name else "purchase", family))(
        lambda s, d: run((T.supply if "supply" in name else T.purchase)(s, d).with_log_weights() if family == "log" else (T.supply if "supply" in name else T.purchase)(s, d).with_heavy_weights()).select("id", "dist")
    )


_sp("wbfs_supply", "log", lambda g: S.weighted_bfs(g, 0).df)
_sp("wbfs_purchase", "log", lambda g: S.weighted_bfs(g, 0).df)
_sp("sssp_delta_supply", "heavy", lambda g: S.delta_stepping(g, 0, 32768).df)
_sp("sssp_delta_purchase", "heavy", lambda g: S.delta_stepping(g, 0, 32768).df)
_sp("sssp_light_heavy_supply", "heavy", lambda g: S.delta_stepping(g, 0, 32768, light_heavy=True).df)
_sp("sssp_bf_frontier", "heavy", lambda g: S.bellman_ford(g, 0).df)
_sp("sssp_dijkstra", "heavy", lambda g: S.dijkstra_sequential(g, 0))
_sp("sssp_local_bins_supply", "heavy", lambda g: S.delta_stepping_local_bins(g, 0, 32768).df)
_sp("sssp_priority_bf_supply", "heavy", lambda g: S.priority_bellman_ford(g, 0, 16384).df)
# Every baseline on the graph and weights of the method.
for _family, _names in {"log": ("wbfs", 1), "heavy": ("sssp", 32768)}.items():
    _prefix, _width = _names
    _sp(f"{_prefix}_bf_frontier_supply", _family, lambda g: S.bellman_ford(g, 0).df)
    _sp(f"{_prefix}_dijkstra_supply", _family, lambda g: S.dijkstra_sequential(g, 0))
_sp("wbfs_local_bins_supply", "log", lambda g: S.delta_stepping_local_bins(g, 0, 1).df)
_sp("wbfs_priority_bf_supply", "log", lambda g: S.priority_bellman_ford(g, 0, 1).df)
HEAVY_HANDOFF = Q.distance_query("handoff", "heavy")
for _name, _run in {
    "sssp_light_heavy": lambda g: S.delta_stepping(g, 0, 1000, light_heavy=True).df,
    "sssp_delta_inf": lambda g: S.delta_stepping(g, 0, None).df,
    "sssp_bf_all": lambda g: S.bellman_ford(g, 0, "all").df,
    "sssp_local_bins": lambda g: S.delta_stepping_local_bins(g, 0, 4096).df,
    "sssp_priority_bf": lambda g: S.priority_bellman_ford(g, 0, 1000).df,
    "sssp_delta_handoff": lambda g: S.delta_stepping(g, 0, 1000).df,
    "sssp_delta_logged": lambda g: S.delta_stepping(g, 0, 20000, impl="logged").df,
    "sssp_delta_narrow_window": lambda g: S.delta_stepping(g, 0, 4000, open_buckets=2).df,
}.items():
    query(_name, HEAVY_HANDOFF)(lambda s, d, f=_run: f(handoff_sym(s, d).with_heavy_weights()).select("id", "dist"))
query("wbfs_handoff_directed", Q.distance_query("handoff", "log", directed=True))(lambda s, d: S.weighted_bfs(T.handoff(s, d).with_log_weights(), 0).df.select("id", "dist"))
query("bfs_levels", Q.levels_query("page_link", "SELECT id, level FROM vertices LEFT JOIN walk ON v = id"))(lambda s, d: V.bfs(T.page_link(s, d), 0).select("id", "level"))
query("reach_hops", Q.levels_query("supply", "SELECT v AS id, CAST(level AS INTEGER) AS hops FROM walk WHERE level <= 2"))(lambda s, d: V.reach_sql(T.supply(s, d), 0, 2))
query("sssp_unreachable", Q.distance_query("page_link", "log", "SELECT count(*) AS n, count(dist) AS reached FROM found"))(
    lambda s, d: S.weighted_bfs(T.page_link(s, d).with_log_weights(), 0).df.agg(F.count(F.lit(1)).alias("n"), F.count("dist").alias("reached"))
)
query(
    "sssp_tree_check",
    f"""WITH RECURSIVE {Q.distances('handoff', 'heavy')}, tight AS (SELECT DISTINCT e.dst FROM wedges e JOIN found a ON a.id = e.src JOIN found b ON b.id = e.dst WHERE a.dist + e.w = b.dist)
    SELECT (SELECT count(*) FROM found WHERE id <> 0 AND dist IS NOT NULL AND id NOT IN (SELECT dst FROM tight)) AS without_parent,
           (SELECT count(*) FROM wedges e JOIN found a ON a.id = e.src JOIN found b ON b.id = e.dst WHERE a.dist IS NOT NULL AND (b.dist IS NULL OR a.dist + e.w < b.dist)) AS improvable""",
)(lambda s, d: S.tree_faults(g := handoff_sym(s, d).with_heavy_weights(), S.delta_stepping(g, 0, 32768).df, 0))


@query("delta_sweep")
def _(s, d):
    g = handoff_sym(s, d).with_heavy_weights()
    rows = []
    for delta in (S.suggest_delta(g), 1000, 32768, None):
        run = S.delta_stepping(g, 0, delta)
        rows.append((delta, run.ledger.rounds, run.ledger.total("edges"), run.ledger.total("moved")))
    return s.createDataFrame(rows, "delta long, rounds long, edges long, moves long")


@query("delta_work")
def _(s, d):
    """For each width the edges relaxed and the rounds of a run, and the bound on rounds: annuli times the most rounds in one."""
    g = handoff_sym(s, d).with_heavy_weights()
    rows = []
    for delta in (4096, 32768):
        run = S.delta_stepping(g, 0, delta, impl="exact")
        farthest = S.eccentricity(run.df).first().eccentricity
        within = M.most_in_one_bucket(run.ledger)
        rows.append((delta, run.ledger.total("edges"), run.ledger.rounds, M.annulus_bound(farthest, delta, within), run.ledger.rounds <= M.annulus_bound(farthest, delta, within)))
    return s.createDataFrame(rows, "delta long, edges long, rounds long, bound long, holds boolean")


@query("wbfs_relaxations", f"WITH {Q.edges('handoff')} SELECT count(*) AS edges FROM edges")
def _(s, d):
    return s.createDataFrame([(S.weighted_bfs(handoff_sym(s, d).with_log_weights(), 0).ledger.total("edges"),)], "edges long")


# Set cover
CHOSEN = ("set_id", "won")
query("cover_supplier_part", Q.cover_query("supplier_part", 0.01))(lambda s, d: C.set_cover(T.supplier_part(s, d), 0.01, tail="auto").df.select(*CHOSEN))
query("cover_customer_part", Q.cover_query("customer_part", 0.1))(lambda s, d: C.set_cover(T.customer_part(s, d), 0.1).df.select(*CHOSEN))
query("cover_supply_self", Q.cover_query("supply", 0.01))(lambda s, d: C.set_cover(SetSystem.from_graph(T.supply(s, d)), 0.01, tail="auto").df.select(*CHOSEN))
query("cover_handoff_self", Q.cover_query("handoff", 0.01))(lambda s, d: C.set_cover(SetSystem.from_graph(handoff_sym(s, d)), 0.01).df.select(*CHOSEN))
query("cover_carry_equals", Q.cover_query("handoff", 0.01))(lambda s, d: C.set_cover(SetSystem.from_graph(handoff_sym(s, d)), 0.01, rebucket=False).df.select(*CHOSEN))
query("cover_coarse", Q.cover_query("handoff", 1.0))(lambda s, d: C.set_cover(SetSystem.from_graph(handoff_sym(s, d)), 1.0).df.select(*CHOSEN))
query("cover_carry_coarse", Q.cover_query("handoff", 1.0))(lambda s, d: C.set_cover(SetSystem.from_graph(handoff_sym(s, d)), 1.0, rebucket=False).df.select(*CHOSEN))
query("cover_tail", Q.cover_query("customer_part", 0.01))(lambda s, d: C.set_cover(T.customer_part(s, d), 0.01, tail="auto").df.select(*CHOSEN))
query("cover_greedy_size")(lambda s, d: C.cover_cost(C.greedy(T.customer_part(s, d))))
HELD = f"""WITH RECURSIVE {Q.system('customer_part')} SELECT count(DISTINCT elem_id) AS elements, count(DISTINCT elem_id) FILTER (WHERE set_id IS NULL) AS uncovered FROM holds"""
query("cover_uncovered_zero", HELD)(lambda s, d: _left(y := T.customer_part(s, d), C.set_cover(y, 0.5, mark="adjacent", tail="auto").df))
query("cover_cost", Q.cover_query("supplier_part", 0.1, "SELECT count(DISTINCT a) AS sets, CAST(count(DISTINCT a) AS DOUBLE) AS cost FROM cover WHERE kind = 1"))(lambda s, d: C.cover_cost(C.set_cover(T.supplier_part(s, d), 0.1, tail="auto").df))
query("cover_redundant")(lambda s, d: C.redundant(y := T.customer_part(s, d), C.set_cover(y, 0.1, tail="auto").df))
query(
    "manis_first_round",
    f"""WITH {Q.system('customer_part')}, n AS (SELECT set_id, count(*) AS d FROM holds GROUP BY 1), b AS (SELECT *, CAST(floor(ln(d) / ln(CAST(1.1 AS DOUBLE)) + 1e-9) AS BIGINT) AS bucket FROM n),
    a AS (SELECT set_id FROM b WHERE bucket = (SELECT max(bucket) FROM b)), o AS (SELECT elem_id, min(set_id) AS set_id FROM holds JOIN a USING (set_id) GROUP BY 1)
    SELECT set_id, count(*) AS won FROM o GROUP BY 1""",
)(lambda s, d: _first_step(T.customer_part(s, d), 0.1))


def _first_step(system: SetSystem, eps: float) -> DataFrame:
    one = F.lit(1.0)
    sizes = system.edges.groupBy("set_id").agg(F.count(F.lit(1)).alias("d")).withColumn("bucket", C.ratio_bucket(F.col("d"), one, eps))
    best = sizes.agg(F.max("bucket")).first()[0]
    offers = system.edges.join(sizes.filter(F.col("bucket") == best), "set_id", "left_semi").withColumn("cost", one)
    return C.manis_step(offers, best, eps)[1].select("set_id", "won")


def _left(system: SetSystem, cover: DataFrame) -> DataFrame:
    """How many elements there are, and how many of them are in no chosen set."""
    return system.edges.agg(F.countDistinct("elem_id").alias("elements")).crossJoin(C.uncovered(system, cover).agg(F.count(F.lit(1)).alias("uncovered")))  # one row each


def _balances(s, d) -> DataFrame:
    """A price for every supplier: its balance above the least one, and 1."""
    u = T.load(s, d, "supplier", "s_suppkey", "s_acctbal")
    return u.crossJoin(F.broadcast(u.agg(F.min("s_acctbal").alias("least")))).select(F.col("s_suppkey").alias("set_id"), (F.col("s_acctbal") - F.col("least") + 1).alias("cost"))


def _lengths(s, d) -> DataFrame:
    return T.load(s, d, "documents").select(F.col("doc_id").alias("set_id"), F.col("n_chars").alias("cost"))


query("cover_weighted_supplier", Q.cover_query("supplier_part", 0.1, prices="SELECT s_suppkey AS set_id, s_acctbal - (SELECT min(s_acctbal) FROM supplier) + 1 AS cost FROM supplier"))(
    lambda s, d: C.set_cover_weighted(T.supplier_part(s, d), _balances(s, d), 0.1, tail="auto").df.select(*CHOSEN)
)
query("cover_weighted_docs", r"WITH t AS (SELECT unnest(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) AS token FROM documents) SELECT count(DISTINCT token) AS elements, CAST(count(*) FILTER (WHERE token IS NULL) AS BIGINT) AS uncovered FROM t")(
    lambda s, d: _left(y := T.doc_token(s, d), C.set_cover_weighted(y, _lengths(s, d), 0.1, tail="auto").df)
)
query("cover_weighted_ratio")(lambda s, d: C.weighted_approximation(y := T.supplier_part(s, d), C.set_cover_weighted(y, c := _balances(s, d), 0.01, tail="auto").df, c))


@query("cover_eps_sweep")
def _(s, d):
    y = T.supplier_part(s, d)
    base = C.greedy(y).count()
    rows = []
    for eps in (0.01, 0.1, 0.5, 1.0):
        run = C.set_cover(y, eps, tail="auto")
        size = run.df.count()
        rows.append((eps, size, run.ledger.rounds, run.ledger.total("edges"), size / base))
    return s.createDataFrame(rows, "eps double, sets long, rounds long, pairs long, to_greedy double")


query("cover_ratio")(lambda s, d: C.approximation(y := T.customer_part(s, d), C.set_cover(y, 0.01, tail="auto").df, C.greedy(y)))


# Measures
@query("measure_coreness")
def _(s, d):
    g = T.purchase(s, d)
    fast = K.coreness(g)
    found = M.work_and_depth(fast.ledger) | M.bucket_bound(fast.ledger, g.n())
    return M.as_table(s, found | {"ids_per_round": M.ids_per_round(fast.ledger), "state_read": fast.ledger.total("vertices_scanned"), "edges_read": fast.ledger.total("edges_scanned")})


query("measure_cover_size", f"WITH {Q.system('customer_part')} SELECT count(*) AS pairs, count(DISTINCT set_id) AS sets, count(DISTINCT elem_id) AS elements FROM holds")(
    lambda s, d: T.customer_part(s, d).edges.agg(F.count(F.lit(1)).alias("pairs"), F.countDistinct("set_id").alias("sets"), F.countDistinct("elem_id").alias("elements"))
)


@query("measure_throughput")
def _(s, d):
    """Ids a round, ids a second and the half-performance length over a sweep of ids and buckets."""
    few, many = T.handoff(s, d), T.successive(s, d)
    points = []
    for g, b in ((few, 2), (few, 16), (many, 2), (many, 16)):
        run = B.microbenchmark_on(g, b, impl="exact")
        points.append((g.n(), b, M.ids_per_round(run.ledger), M.throughput(run.ledger)))
    half = float(M.half_performance([p[2:] for p in points]))
    return s.createDataFrame([(n, b, float(x), float(y), half) for n, b, x, y in points], "n long, buckets long, ids_per_round double, throughput double, half_length double")


@query("measure_applications")
def _(s, d):
    """Where the methods stand beside the microbenchmark: ids a round and ids a second of each on one graph."""
    g = handoff_sym(s, d)
    runs = {
        "coreness": K.coreness(g),
        "weighted_bfs": S.weighted_bfs(g.with_log_weights(), 0),
        "delta_stepping": S.delta_stepping(g.with_heavy_weights(), 0, 32768),
        "set_cover": C.set_cover(SetSystem.from_graph(g), 1.0),
    }
    points = [(name, run.ledger.rounds, float(M.ids_per_round(run.ledger)), float(M.throughput(run.ledger))) for name, run in runs.items()]
    return s.createDataFrame(points, "method string, rounds long, ids_per_round double, throughput double")


@query("source_random_graph", f"SELECT o_orderkey AS src, slot, {pair_hash_sql('o_orderkey', 'slot')} % (SELECT count(*) FROM orders) AS dst FROM orders, (SELECT unnest(range(8)) AS slot)")
def _(s, d):
    """Hashed neighbours of every order of the table."""
    orders = T.load(s, d, "orders", "o_orderkey")
    return neighbours_of_table(orders.withColumnRenamed("o_orderkey", "id"), orders.count())
