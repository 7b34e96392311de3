"""Bucket structures against the sequential one, and how updates are placed."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from tierflow.graph import GraphError
from tierflow.operators import buckets as B
from tierflow.operators.store import EdgeStore
from tierflow.plans import explain
from tierflow.plans.storage import cut, steady_partitioning

STATE = [(0, 0), (1, 1), (2, 1), (3, 3), (4, None), (5, 5)]
KINDS = [("exact", 128), ("logged", 2), ("semisorted", 128), ("windowed", 1), ("windowed", 2), ("windowed", 128), ("windowed", 2**40)]


@pytest.fixture(autouse=True, params=[0])
def tiers(request, monkeypatch):
    """Small states in two tiers as well."""
    monkeypatch.setattr(B, "TIER_ROWS", request.param)


def state(spark, rows=STATE):
    return spark.createDataFrame(rows, "id long, b long")


def move(spark, b, rows):
    df = spark.createDataFrame(rows, "id long, prev long, next long")
    return b.update(df.select("id", b.dest(F.col("prev"), F.col("next")).alias("dest")))


def take(b):
    cur, ids = b.next_bucket()
    return cur, sorted(r.id for r in ids.df.collect())


@pytest.mark.parametrize("impl, open_buckets", KINDS)
@pytest.mark.parametrize("order", list(B.Order))
def test_trace(spark, impl, open_buckets, order):
    turn = (lambda x: x) if order is B.Order.INCREASING else (lambda x: None if x is None else 5 - x)
    b = B.make_buckets(state(spark, [(i, turn(x)) for i, x in STATE]), F.col("b"), order, open_buckets, impl)
    assert take(b) == (turn(0), [0])
    move(spark, b, [(i, turn(p), turn(n)) for i, p, n in [(3, 3, 1), (0, None, 0), (5, 5, 4), (4, None, 2), (2, 1, 1)]])
    assert take(b) == (turn(0), [0])
    assert take(b) == (turn(1), [1, 2, 3])
    assert move(spark, b, [(1, None, turn(0))]) == 0
    assert take(b) == (turn(2), [4])
    assert take(b) == (turn(4), [5])
    assert take(b) == (None, [])


def test_a_small_window_moves_and_writes_less(spark):
    wide, narrow = (B.microbenchmark(spark, 60, 8, impl="windowed", open_buckets=k) for k in (128, 1))
    assert sorted(map(tuple, wide.df.collect())) == sorted(map(tuple, narrow.df.collect()))
    assert narrow.ledger.total("moved") < wide.ledger.total("moved")
    assert narrow.ledger.total("written") < wide.ledger.total("written")


def test_a_round_shuffles_touches_alone(spark):
    """The frontier meets its edges in place, and touches meet the state in place: one exchange, of the touches."""
    with steady_partitioning(spark, 10**9):
        edges = spark.range(2000).select((F.col("id") % 50).alias("src"), (F.col("id") % 49 + 50).alias("dst")).distinct()
        with EdgeStore(edges) as store:
            b = B.make_buckets(spark.range(100).select("id", (F.col("id") % 3).alias("n")), F.col("n"), impl="exact")
            front = b.next_bucket()[1]
            touches = store.out_of(front.df)[0].groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("lost"))
            plan = b._merged(touches)
            assert explain.exchanges(plan) == 1
            assert "Bucketed: true" in explain.plan_text(plan)
            few = store.out_of(spark.createDataFrame([(7,)], "id long"), size=1)[0]
            assert f"SelectedBucketsCount: 1 out of {store.parts}" in explain.plan_text(few)


def test_hubs_lie_apart(spark):
    rows = [(0, k) for k in range(1, 400)] + [(k, k + 1) for k in range(1, 40)]
    with steady_partitioning(spark, 10**9), EdgeStore(spark.createDataFrame(rows, "src long, dst long"), hub_edges=100) as store:
        assert store.hubs.count() == 399 and store.table.count() == 39
        front = cut(spark.createDataFrame([(0,), (5,)], "id long"))
        assert store.out_of(front)[0].count() == 400
        assert {r.id: r.d for r in store.degrees().collect()}[0] == 399


def test_old_versions_are_deleted(spark):
    import os
    from urllib.parse import urlparse

    where = lambda df: df._jdf.queryExecution().analyzed().rdd().getCheckpointFile().get()
    b = B.Buckets(state(spark), F.col("b"))
    first = urlparse(where(b.hot)).path
    assert os.path.isdir(first)
    for _ in range(3):
        b.next_bucket()
    assert not os.path.isdir(first)


def test_rejections(spark):
    with pytest.raises(GraphError):
        B.WindowedBuckets(state(spark), F.col("b"), open_buckets=0)
    b = B.Buckets(state(spark), F.col("b"))
    with pytest.raises(GraphError):
        move(spark, b, [(77, None, 3)])


def test_peek_leaves_ids(spark):
    b = B.Buckets(state(spark), F.col("b"))
    assert b.peek(1).size() == 2
    assert take(b) == (0, [0])


@pytest.mark.parametrize("block", [1, 7, 2048])
def test_placements_are_permutations(spark, block):
    moves = spark.range(1000).select("id", (F.col("id") * 31 % 17).alias("slot")).repartition(4)
    for placed in (B.place_semisort(moves), B.place_histogram(moves, block)):
        rows = placed.collect()
        assert sorted(r.position for r in rows) == list(range(1000))
        assert [s for s, _ in sorted(((r.slot, r.position) for r in rows), key=lambda x: x[1])] == sorted(r.slot for r in rows)


def test_histogram_placement_moves_only_counts(spark):
    moves = spark.range(1000).select("id", (F.col("id") % 5).alias("slot"))
    plan = explain.plan_text(B.place_histogram(moves))
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_a_full_slot_is_several_runs(spark, monkeypatch):
    monkeypatch.setattr(B, "RUN_ROWS", 100)
    moves = spark.range(1000).select("id", F.when(F.col("id") < 900, 1).otherwise(2).cast("long").alias("slot"))
    rows = B.place_semisort(moves).collect()
    assert sorted(r.position for r in rows) == list(range(1000))
    assert [s for s, _ in sorted(((r.slot, r.position) for r in rows), key=lambda x: x[1])] == sorted(r.slot for r in rows)
