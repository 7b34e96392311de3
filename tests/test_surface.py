"""Files, plans, streams, functions, and the registered queries against DuckDB."""

from __future__ import annotations

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from tests import fixtures as X
from tierflow import catalog
from tierflow.functions import primitives as P
from tierflow.functions import udfs
from tierflow.operators import buckets as B
from tierflow.operators.coreness import coreness
from tierflow.operators.edges import edge_map_sum, edges_from
from tierflow.operators.subset import VertexSubset
from tierflow.plans import explain
from tierflow.plans.storage import cut, partitions, steady_partitioning
from tierflow.sources import files
from tierflow.sources import tables as T
from tierflow.sources.generated import random_neighbours
from tierflow.streaming import windows as W
from tierflow.streaming.stateful import IncrementalCores, IncrementalDistances, bucket_events

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Long loops, which the fixtures cover as well, and of these some that are run here all the same.
LOOPS = ("bkt_", "sssp_", "wbfs_", "stream_", "coreness_", "cover_", "ubench_", "peel_")
PICKED = "bkt_window_trace sssp_light_heavy wbfs_handoff_directed stream_session coreness_narrow_window coreness_tail coreness_bound cover_coarse cover_tail cover_weighted_supplier cover_uncovered_zero".split()


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def picked():
    return [n for n in catalog.oracle_sql() if not n.startswith(LOOPS)] + PICKED


@pytest.mark.parametrize("name", picked())
def test_query_is_its_oracle(spark, duck, name):
    df = catalog.queries()[name](spark, SF)
    columns = sorted(df.columns)
    found = duck.sql(catalog.oracle_sql()[name])
    assert sorted(found.columns) == columns
    at = [found.columns.index(c) for c in columns]
    want = sorted(str(tuple(r[i] for i in at)) for r in found.fetchall())
    assert sorted(str(tuple(r[c] for c in columns)) for r in df.collect()) == want


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv", "text", "adjacency"])
def test_edge_files(spark, tmp_path, fmt):
    edges = X.graph(spark, X.GRID).edges
    files.write_edges(edges, f"{tmp_path}/e", fmt)
    assert sorted(map(tuple, files.read_edges(spark, f"{tmp_path}/e", fmt).select("src", "dst").collect())) == sorted(map(tuple, edges.collect()))


def test_generated_neighbours(spark):
    df = random_neighbours(spark, 1000, 3, 7)
    assert df.rdd.getNumPartitions() == 7
    assert sorted(map(tuple, df.collect())) == [(i, j, ((i * 48271 + j * 69621 + 12345) % 2147483647 * 16807) % 2147483647 % 1000) for i in range(1000) for j in range(3)]
    assert random_neighbours(spark, 0).count() == random_neighbours(spark, 5, 0).count() == 0
    assert random_neighbours(spark, 2, 1, 9).count() == 2


def test_graph_store_prunes_parts(spark, tmp_path):
    g = X.graph(spark, [(i, i + 1) for i in range(200)], (999,))
    files.write_graph(g, str(tmp_path / "g"), 16)
    back = files.open_graph(spark, str(tmp_path / "g"))
    assert back.edges.count() == 400 and back.n() == 202
    some = files.edges_of(spark, str(tmp_path / "g"), spark.createDataFrame([(5,)], "id long"), 16)
    assert {r.dst for r in some.collect()} == {4, 6}
    assert "part" in explain.plan_text(some).split("PartitionFilters")[1][:60]
    assert {r.src: sorted(r.dsts) for r in files.adjacency_blocks(g).collect()}[5] == [4, 6]


def test_scan_reads_what_it_needs(spark):
    df = P.keep(T.load(spark, SF, "lineitem"), F.col("l_quantity") > 45).select("l_partkey")
    assert set(explain.read_columns(df)) == {"l_partkey", "l_quantity"}
    assert "GreaterThan(l_quantity,45" in explain.pushed_filters(df)


def test_push_broadcasts_and_pull_does_not(spark):
    g = T.supply(spark, SF)
    few = VertexSubset.of(spark, [1, 2])
    assert "BroadcastHashJoin" in explain.plan_text(edges_from(g, few, "push"))
    assert "BroadcastHashJoin" not in explain.plan_text(edges_from(g, few, "pull"))
    plan = explain.operators(edge_map_sum(g, few, mode="push").df)
    assert not any("Cartesian" in k or "NestedLoop" in k for k in plan)


def test_state_stays_where_it_is(spark):
    with steady_partitioning(spark):
        state = cut(spark.range(1000).select("id", F.lit(1).alias("v")).repartition(partitions(spark), "id"))
        touches = spark.range(100).select((F.col("id") % 7).alias("id")).groupBy("id").count()
        merged = state.join(touches.hint("shuffle_hash"), "id", "left")
        assert explain.exchanges(merged) == 1
        assert explain.exchanges(cut(merged).join(touches.hint("shuffle_hash").withColumnRenamed("count", "c2"), "id", "left")) == 1


def test_global_scan_has_no_single_task_sort_of_rows(spark):
    rows = spark.range(1000).withColumn("v", F.lit(2).cast("long"))
    out = P.exclusive_scan(rows, "v", ["id"]).orderBy("id").collect()
    assert [r.scan for r in out] == [2 * i for i in range(1000)]
    assert [r.scan for r in P.exclusive_scan(rows.limit(0), "v", ["id"]).collect()] == []


def test_result_sinks(spark, tmp_path):
    df = spark.range(3)
    for fmt in ("parquet", "json", "csv", "orc"):
        files.write_result(df, f"{tmp_path}/{fmt}", fmt)
    files.write_result(df, "sink_view", "view")
    files.write_result(df, "", "noop")
    assert spark.table("sink_view").count() == 3


def test_functions_in_sql(spark):
    udfs.register(spark)
    assert spark.sql("SELECT h_index(v) AS h FROM VALUES (5L), (4L), (3L), (1L) AS t(v)").first().h == 3
    assert spark.sql("SELECT bucket_of(37L, 10L) AS b").first().b == 3
    assert spark.sql("SELECT * FROM random_neighbours(3, 8, 50)").count() == 8


def test_buckets_in_a_stream(spark, tmp_path):
    rows = [(0, 1, "update", 7, 2), (0, 2, "update", 8, 1), (1, 1, "update", 9, 4), (0, 3, "next", None, None), (0, 4, "update", 7, 5), (0, 5, "next", None, None), (1, 2, "next", None, None), (1, 3, "next", None, None)]
    spark.createDataFrame(rows, "shard long, seq long, call string, id long, bucket long").coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema("shard long, seq long, call string, id long, bucket long").parquet(f"{tmp_path}/in")
    out = W.drained(bucket_events(stream), "append")
    assert sorted(map(tuple, out.collect())) == [(0, 1, 8), (0, 5, 7), (1, 4, 9)]


def test_late_rows_are_left_out(spark, tmp_path):
    import time

    day = "2024-01-01 "
    # Rows are late by the watermark that the batch before last set.
    for rows in ([(1, "00:30:00"), (2, "12:00:00")], [(3, "20:00:00")], [(4, "01:00:00"), (5, "23:30:00")]):
        df = spark.createDataFrame([(i, day + t) for i, t in rows], "event_id long, t string").selectExpr("event_id", "cast(t AS timestamp_ntz) AS ts", "1L AS user_id", "'view' AS event_type", "0.0D AS value", "'' AS props")
        df.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        time.sleep(1.1)
    out = W.drained(W.tumbling(W.event_stream(spark, f"{tmp_path}/in", "*.parquet", files_at_once=1)), "append")
    counts = {r.start % 86400: r.n for r in out.collect()}
    assert counts[0] == 1 and counts[43200] == 1


def test_close_handoffs(spark):
    assert W.drained(W.handoffs(W.event_stream(spark, SF)), "append").filter("src = dst").count() == 0


def test_cores_of_a_growing_graph(spark):
    cores = IncrementalCores(spark)
    pairs = X.TAIL
    for at in (0, 4):
        cores.add(spark.createDataFrame(pairs[at : at + 4], "src long, dst long"), at)
    assert {r.id: r.core for r in cores.cores.collect()} == {r.id: r.core for r in coreness(X.graph(spark, pairs)).df.collect()}
    # A batch that repeats an edge starts from the cores that are known and has nothing to move.
    cores.add(spark.createDataFrame([(0, 1), (90, 91)], "src long, dst long"), 2)
    assert {r.id: r.core for r in cores.cores.collect()}[90] == 1 and cores.rounds <= 2


def test_distances_of_a_growing_graph(spark):
    found = IncrementalDistances(spark, 0)
    rows = [(0, 1, 5), (1, 2, 5), (0, 2, 20), (2, 3, 1), (5, 6, 1)]
    found.add(spark.createDataFrame(rows, "src long, dst long, w long"), 0)
    assert {r.id: r.dist for r in found.distances.collect()} == {0: 0, 1: 5, 2: 10, 3: 11, 5: None, 6: None}
    first = found.relaxed
    found.add(spark.createDataFrame([(0, 2, 3), (2, 5, 1), (2, 5, 9)], "src long, dst long, w long"), 1)
    assert {r.id: r.dist for r in found.distances.collect()} == {0: 0, 1: 5, 2: 3, 3: 4, 5: 4, 6: 5}
    assert found.relaxed <= first + 4


def test_drained_rows_stay_off_the_driver(spark):
    for stream, mode in ((W.sessions(W.event_stream(spark, SF)), "complete"), (W.deduplicated(W.event_stream(spark, SF)), "append")):
        provider = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
        out = W.drained(stream, mode)
        assert out.inputFiles() and all("drained-" in f for f in out.inputFiles())
        assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") == provider


def test_first_of_equal_touches_wins(spark, tmp_path):
    """Equal touches in many row groups: the winner is the row that stands first, in both engines."""
    rows = [(p, 3, p * 7 + k % 5, 1) for k in range(40) for p in range(50)]
    table = pa.table({c: pa.array([r[i] for r in rows], t) for i, (c, t) in enumerate((("l_partkey", pa.int64()), ("l_orderkey", pa.int64()), ("l_suppkey", pa.int64()), ("l_linenumber", pa.int32())))})
    pq.write_table(table, f"{tmp_path}/lineitem.parquet", row_group_size=100)
    found = catalog.queries()["first_touch"](spark, str(tmp_path))
    assert sorted(map(tuple, found.repartition(5).collect())) == [(p, 31, p * 7) for p in range(50)]


def test_source_of_equal_traces(spark):
    """Each structure takes the ids of a given graph out in the same steps; those of the table are read."""
    g = T.handoff(spark, SF)
    want = sorted(map(tuple, B.microbenchmark_on(g, 8, impl="sequential").df.collect()))
    assert {r[2] for r in want} == {r.id for r in g.vertices.collect()}
    for impl in ("exact", "windowed"):
        assert sorted(map(tuple, B.microbenchmark_on(g, 8, impl=impl, open_buckets=1).df.collect())) == want


@pytest.mark.parametrize("name", ["udtf_random_neighbors", "source_random_graph"])
def test_neighbours_are_those_of_a_table(spark, name):
    assert any(f.endswith((".parquet")) for f in catalog.queries()[name](spark, SF).inputFiles())
