"""Methods on literal fixtures, against each other, and their ledgers."""

from __future__ import annotations

import random

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tests import fixtures as X
from tierflow.graph import Graph, GraphError, SetSystem
from tierflow.operators import buckets as B
from tierflow.operators import coreness as K
from tierflow.operators import jaccard
from tierflow.operators import measures as M
from tierflow.operators import setcover as C
from tierflow.operators import sssp as S
from tierflow.operators import traverse as V
from tierflow.operators.jaccard import jaccard_pairs
from tierflow.operators.kernels import Csr, DiskCsr, SequentialBuckets, greedy_cover, peel, peel_one_by_one, shortest
from tierflow.operators.subset import VertexSubset
from tierflow.plans import storage
from tierflow.sources import tables as T
from tierflow.workloads import graphs, relational

SF = "/root/testdata/sf0.001"


def as_dict(df, value):
    return {r.id: r[value] for r in df.collect()}


@pytest.mark.parametrize("name", X.CORES)
def test_coreness_of_fixtures(spark, name):
    pairs, isolated, core, buckets, moved = X.CORES[name]
    g = X.graph(spark, pairs, isolated)
    run = K.coreness(g, "exact")
    assert as_dict(run.df, "core") == core
    assert [r[1] for r in run.ledger.rows] == buckets
    assert run.ledger.total("moved") == moved
    assert as_dict(K.coreness_sequential(g), "core") == core


@pytest.mark.parametrize("name", ["k4tail_isolated", "bridge"])
def test_coreness_in_rounds(spark, name, monkeypatch):
    monkeypatch.setattr(B, "TIER_ROWS", 0)
    pairs, isolated, core, buckets, moved = X.CORES[name]
    g = X.graph(spark, pairs, isolated)
    for how in ({}, {"open_buckets": 1}, {"impl": "logged"}):
        run = K.coreness(g, **how)
        assert (as_dict(run.df, "core"), [r[1] for r in run.ledger.rows]) == (core, buckets)
        assert run.ledger.total("edges") == 2 * len(pairs)
    assert as_dict(K.coreness(g, tail="auto").df, "core") == core
    assert as_dict(K.coreness_scan_all(g).df, "core") == core
    assert as_dict(K.coreness_hindex(g).df, "core") == core


def test_long_paths(spark):
    """The fixpoint needs a round for each vertex from the ends inwards; beyond a limit peeling ends it, with the right cores."""
    g = X.graph(spark, [(i, i + 1) for i in range(3000)])
    assert {r.core for r in K.coreness_hindex(g, most_rounds=3).df.collect()} == {1}
    short = X.graph(spark, [(i, i + 1) for i in range(16)])
    assert {r.core for r in K.coreness_hindex(short).df.collect()} == {1}


def test_dead_edges_are_dropped(spark, monkeypatch):
    from tierflow.operators import store

    monkeypatch.setattr(store, "PART_ROWS", 0)
    pairs = [(i, i + 1) for i in range(12)] + X.clique(range(100, 104))
    run = K.coreness(X.graph(spark, pairs))
    assert {r.id: r.core for r in run.df.collect()} == {**dict.fromkeys(range(13), 1), **dict.fromkeys(range(100, 104), 3)}
    assert run.ledger.rows[-1][6] < run.ledger.rows[0][6]


def test_kcores(spark):
    g = X.graph(spark, X.TAIL)
    core = K.coreness(g).df
    assert {r.src for r in K.kcore_edges(g, core, 3).collect()} == {0, 1, 2, 3}
    assert set(as_dict(K.kcore_components(g, core, 3), "component").values()) == {0}
    assert [K.has_kcore(g, k) for k in (1, 3, 4)] == [True, True, False]
    assert tuple(K.core_summary(core).first()) == (3, 14, 6)


def test_published_bounds_hold(spark):
    g = T.purchase(spark, SF)
    run = K.coreness(g, "exact")
    edges, n = g.edges.count(), g.n()
    assert K.peeling_complexity(run) == 23 and K.core_summary(run.df).first().total == 7193
    assert run.ledger.total("moved") <= 2 * edges and M.bucket_bound(run.ledger, n)["buckets"] <= n
    scan = K.coreness_scan_all(T.handoff(spark, SF).symmetrized())
    assert scan.ledger.total("vertices_scanned") >= 15


def test_coreness_is_for_undirected_graphs(spark):
    with pytest.raises(GraphError):
        K.coreness(X.weighted(spark, X.WDAG))


def test_one_vertex_at_a_time_is_bulk(spark):
    import random

    import numpy as np

    r = random.Random(4)
    for _ in range(20):
        n = r.randint(2, 40)
        pairs = {(a, b) for a in range(n) for b in range(a) if r.random() < 0.2}
        src, dst = np.array([a for a, _ in pairs] + [b for _, b in pairs], int), np.array([b for _, b in pairs] + [a for a, _ in pairs], int)
        g = Csr(np.arange(n), src, dst)
        assert peel(g, np.diff(g.start))[0].tolist() == peel_one_by_one(g).tolist()


@pytest.mark.parametrize("delta, rounds, annuli, relaxed, moved", [(1, 4, 4, 6, 5), (3, 4, 2, 6, 4), (None, 4, 1, 8, 5)])
def test_shortest_paths(spark, delta, rounds, annuli, relaxed, moved):
    run = S.delta_stepping(X.weighted(spark, X.WDAG), 0, delta)
    assert as_dict(run.df, "dist") == {0: 0, 1: 3, 2: 1, 3: 4, 4: None}
    assert as_dict(run.df, "parent") == {0: None, 1: 2, 2: 0, 3: 1, 4: None}
    assert (run.ledger.rounds, len({r[1] for r in run.ledger.rows})) == (rounds, annuli)
    assert (run.ledger.total("edges"), run.ledger.total("moved")) == (relaxed, moved)


def test_all_shortest_path_methods_agree(spark):
    g = X.weighted(spark, X.WDAG)
    want = {0: 0, 1: 3, 2: 1, 3: 4, 4: None}
    for found in (
        S.weighted_bfs(g, 0).df,
        S.delta_stepping(g, 0, 3, light_heavy=True).df,
        S.bellman_ford(g, 0).df,
        S.bellman_ford(g, 0, "all").df,
        S.priority_bellman_ford(g, 0, 2).df,
        S.delta_stepping_local_bins(g, 0, 2).df,
        S.dijkstra_sequential(g, 0),
    ):
        assert as_dict(found, "dist") == want
    assert tuple(S.tree_faults(g, S.delta_stepping(g, 0, 3).df, 0).first()) == (0, 0)
    assert tuple(S.eccentricity(S.weighted_bfs(g, 0).df).first()) == (4, 4)


def test_zero_weights_and_real_weights(spark):
    g = X.weighted(spark, [(0, 1, 0), (1, 2, 0), (2, 3, 2)])
    assert as_dict(S.weighted_bfs(g, 0).df, "dist") == {0: 0, 1: 0, 2: 0, 3: 2}
    real = Graph.of(spark.createDataFrame([(0, 1, 0.5), (1, 2, 0.75), (0, 2, 1.9)], "src long, dst long, w double"), directed=True)
    for found in (S.delta_stepping(real, 0, 0.5).df, S.delta_stepping_local_bins(real, 0, 0.5).df, S.priority_bellman_ford(real, 0, 0.5).df, S.dijkstra_sequential(real, 0), S.bellman_ford(real, 0).df):
        assert as_dict(found, "dist") == {0: 0.0, 1: 0.5, 2: 1.25}
    with pytest.raises(GraphError):
        S.weighted_bfs(real, 0)


def test_negative_weights(spark):
    g = X.weighted(spark, [(0, 1, 4), (0, 2, 5), (2, 1, -3)])
    assert as_dict(S.bellman_ford(g, 0).df, "dist")[1] == 2
    for call in (lambda: S.delta_stepping(g, 0, 1), lambda: S.bellman_ford(X.weighted(spark, [(0, 1, 4), (0, 2, 5), (2, 1, -3), (1, 2, 1)]), 0)):
        with pytest.raises(GraphError):
            call()


def test_rejections(spark):
    g = X.weighted(spark, X.WDAG)
    for call in (
        lambda: S.delta_stepping(g, 0, 0),
        lambda: S.delta_stepping(g, 99, 1),
        lambda: S.delta_stepping(X.graph(spark, [(0, 1)]), 0, 1),
        lambda: C.set_cover(X.system(spark, X.COV5), 0),
        lambda: C.set_cover(X.system(spark, [{1}]), costs=spark.createDataFrame([(0, 0.0)], "set_id long, cost double")),
        lambda: SetSystem.of(spark.createDataFrame([(0, 1)], "set_id long, elem_id long"), spark.createDataFrame([(2,)], "elem_id long")),
        lambda: Graph.of(spark.createDataFrame([(1, 1)], "src long, dst long")).validate(),
        lambda: Graph.of(spark.createDataFrame([(1, 2)], "src long, dst long")).validate(),
        lambda: Graph.of(spark.createDataFrame([(1, 2), (1, 2)], "src long, dst long"), directed=True).validate(),
        lambda: Graph.of(spark.createDataFrame([(1, None)], "src long, dst long"), directed=True).validate(),
    ):
        with pytest.raises(GraphError):
            call()


def test_frontiers(spark):
    g = X.graph(spark, X.CORES["path5"][0], (9,))
    assert as_dict(V.bfs(g, 0), "level") == {0: 0, 1: 1, 2: 2, 3: 3, 4: 4, 9: None}
    assert as_dict(V.connected_components(g), "component") == {**dict.fromkeys(range(5), 0), 9: 9}
    assert as_dict(V.reach_sql(g, 1, 1), "hops") == {0: 1, 1: 0, 2: 1}


@pytest.mark.parametrize("sets, eps, chosen, rounds", [(X.COV5, 1.0, {0, 2, 4}, 4), (X.COV5, 0.01, {0, 2, 4}, 5), (X.OVERLAP3, 1.0, {0, 1, 2}, 1), (X.OVERLAP3, 0.01, {0, 2}, 4)])
def test_set_cover(spark, sets, eps, chosen, rounds):
    y = X.system(spark, sets)
    run = C.set_cover(y, eps)
    assert ({r.set_id for r in run.df.collect()}, run.ledger.rounds) == (chosen, rounds)
    assert {r.set_id for r in C.set_cover(y, eps, rebucket=False).df.collect()} == chosen
    assert {r.set_id for r in C.set_cover(y, eps, tail="auto").df.collect()} == chosen
    assert C.uncovered(y, run.df).count() == 0


def test_small_covers(spark):
    assert C.set_cover(X.system(spark, [{1}]), 0.01).df.count() == 1
    assert {r.set_id for r in C.set_cover(X.system(spark, [{1, 2}, {1, 2}]), 0.01).df.collect()} == {0}
    assert C.greedy(X.system(spark, X.OVERLAP3)).count() == 2
    assert C.set_cover(SetSystem(spark.createDataFrame([], "set_id long, elem_id long"))).df.count() == 0


def test_weighted_cover_takes_the_cheap(spark):
    y = X.system(spark, [{0, 1, 2, 3}, {0, 1}, {2, 3}])
    costs = spark.createDataFrame([(0, 10.0), (1, 1.0), (2, 1.0)], "set_id long, cost double")
    run = C.set_cover_weighted(y, costs)
    assert {r.set_id for r in run.df.collect()} == {1, 2}
    assert tuple(C.cover_cost(run.df, costs).first()) == (2, 2.0)
    ratio = C.weighted_approximation(y, run.df, costs).first()
    assert ratio.cost <= ratio.base_cost and ratio.bound <= 2.0


def test_cover_is_near_greedy(spark):
    y = T.customer_part(spark, SF)
    assert (C.set_cover(y, 0.01, tail="auto").df.count(), C.greedy(y).count()) == (9, 9)
    assert C.lower_bound(y) <= 9


def test_sequential_trace():
    b = SequentialBuckets({0: 0, 1: 1, 2: 1, 3: 3, 4: None, 5: 5})
    assert b.next_bucket() == (0, [0])
    assert b.update([(3, b.dest(3, 1)), (0, b.dest(0, 0)), (5, b.dest(5, 4)), (4, b.dest(4, 2))]) == 4
    assert [b.next_bucket() for _ in range(2)] == [(0, [0]), (1, [1, 2, 3])]
    assert b.dest(1, 0) is None
    assert [b.next_bucket() for _ in range(3)] == [(2, [4]), (4, [5]), (None, [])]


def test_half_performance():
    assert M.half_performance([(10, 1.0), (100, 5.0), (1000, 10.0)]) == 100


def test_subset_algebra(spark):
    a, b = VertexSubset.of(spark, range(6)), VertexSubset.of(spark, range(4, 9))
    assert (a.union(b).size(), a.intersect(b).size(), a.minus(b).size(), a.contains(5), b.is_empty()) == (9, 2, 4, True, False)
    assert a.pairs().columns == ["id", "val"]


def test_weighted_bfs_looks_at_every_edge_once(spark):
    g = T.handoff(spark, SF).symmetrized().with_log_weights()
    run = S.weighted_bfs(g, 0)
    assert run.ledger.total("edges") == g.edges.count() == 210
    assert run.df.agg(F.sum("dist")).first()[0] == 21


def test_jaccard_pairs_are_all_pairs(spark):
    r = random.Random(3)
    v = [f"w{k}" for k in range(40)]
    sets = {k: set(v[:6]) for k in range(25)} | {k: set(v[:5]) | {f"x{k}"} for k in range(25, 60)} | {k: set(r.sample(v, r.randint(1, 12))) for k in range(60, 200)}
    want = {(a, b): round(len(sets[a] & sets[b]) / len(sets[a] | sets[b]), 6) for a in sets for b in sets if a < b}
    members = spark.createDataFrame([(k, sorted(s)) for k, s in sets.items()], "set_id long, elems array<string>")
    for least in (0.5, 0.8):
        found = [(x.src, x.dst, x.w) for x in jaccard_pairs(members, least).collect()]
        assert sorted(found) == sorted((a, b, w) for (a, b), w in want.items() if w >= least)


def test_large_sets_that_share_few_words_are_not_compared(spark):
    """Pairs of large sets: all that are near are found, at the bound itself too, and one rare word in common doesn't bring two sets together."""
    r = random.Random(7)
    base = [f"w{k}" for k in range(2000)]
    sets = {k: set(r.sample(base, r.randint(20, 1300))) | {f"rare{k // 10}"} for k in range(60)}
    for k in range(60, 120):  # near copies of the first, from far above the bound to below it
        old = sorted(sets[k - 60])
        sets[k] = set(r.sample(old, max(1, int(len(old) * r.uniform(0.4, 1))))) | {f"y{k}-{j}" for j in range(r.randint(0, len(old) // 4))}
    sets |= {200: set(base[:1000]), 201: set(base[:500]), 202: set(base[:499]), 203: set(base[250:1250])}
    near = {(a, b): round(len(sets[a] & sets[b]) / len(sets[a] | sets[b]), 6) for a in sets for b in sets if a < b}
    members = spark.createDataFrame([(k, sorted(s)) for k, s in sets.items()], "set_id long, elems array<string>")
    for least in (0.3, 0.5, 0.8):
        assert sorted((x.src, x.dst, x.w) for x in jaccard_pairs(members, least).collect()) == sorted((a, b, w) for (a, b), w in near.items() if w >= least)
    apart = [(k, 301, [k // 2, *range(1000 + 300 * k, 1300 + 300 * k)]) for k in range(20)]
    small = [(100, 2, [5000, 5001]), (101, 2, [5000, 5001])]
    sets = spark.createDataFrame(apart + small, "rep long, n long, nums array<long>")
    assert [tuple(x) for x in jaccard._met(sets, 0.5).collect()] == [(100, 101)]


def test_near_documents_of_frequent_words(spark, tmp_path):
    texts = [(k, "the same five common words") for k in range(25)] + [(k, f"the same five common {k}") for k in range(25, 30)] + [(40, "alone"), (41, None)]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    found = {(x.src, x.dst): x.w for x in relational.QUERIES["near_doc_edges"](spark, str(tmp_path)).collect()}
    classes = [0, *range(25, 30)]
    assert found == {(a, b): round(4 / 6, 6) for a in classes for b in classes if a < b}
    assert {r.doc_id: r.rep for r in relational.QUERIES["near_doc_classes"](spark, str(tmp_path)).collect()} == {**dict.fromkeys(range(25), 0), **{k: k for k in (*range(25, 30), 40)}}


def test_near_vectors_meet_across_labels(spark, tmp_path):
    r = random.Random(4)
    vectors = [(50 * k, [r.gauss(0, 1) for _ in range(64)], k % 10) for k in range(60)]
    spark.createDataFrame(vectors, "vec_id long, embedding array<double>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    found = {(x.src, x.dst) for x in relational.QUERIES["knn_edges"](spark, str(tmp_path)).collect()}
    cosine = lambda a, b: sum(x * y for x, y in zip(a, b, strict=True)) / (sum(x * x for x in a) * sum(y * y for y in b)) ** 0.5
    assert found == {(a, b) for a, e, _ in vectors for b, f, _ in vectors if a % 100 == 0 and a != b and round(1 - cosine(e, f), 4) <= 0.9}
    assert any(a // 50 % 10 != b // 50 % 10 for a, b in found)


def test_packing_writes_dead_edges_until_most_are_dead(spark):
    from tierflow.operators import edges as E

    g = X.graph(spark, X.clique(range(6)))
    some = VertexSubset.of(spark, [0])
    counts, packed = E.edge_map_filter(g, some, g.vertices.filter("id < 3"), pack=True)
    assert [(r.id, r.val) for r in counts.df.collect()] == [(0, 2)]
    assert packed.dead.count() == 3 and packed.edges.count() == 27 and g.edges.count() == 30
    everyone = VertexSubset(g.vertices.select("id"))
    _, rest = E.edge_map_filter(packed, everyone, g.vertices.filter("id < 2"), pack=True)
    assert rest.dead is None and rest.edges.count() == 10


@pytest.mark.parametrize("w", [None, "long"])
def test_sequential_baselines_hold_no_edges_in_memory(w):
    """Edges in runs of any order, ids far apart: read from the file, they are those of the graph in memory."""
    record = np.dtype([("to", np.int64)] + ([("w", np.int64)] if w else []))
    rows = [(7, None, None), (10**12, 3, 5), (3, 7, 1), (3, 10**12, 5), (7, 3, 1), (3, 9, 2), (9, 3, 2), (11, None, None)]
    held = pa.RecordBatch.from_pydict({c: pa.array([r[k] for r in rows], pa.int64()) for k, c in enumerate(("src", "dst", "w"))})
    disk = DiskCsr(iter([held.slice(0, 3), held.slice(3)]), record, 3)
    src, dst, weight = (np.array([r[k] for r in rows if r[1] is not None], np.int64) for k in range(3))
    memory = Csr(np.array([7, 11]), src, dst, weight)
    assert disk.ids.tolist() == memory.ids.tolist() == [3, 7, 9, 11, 10**12]
    assert disk.degrees().tolist() == memory.degrees().tolist()
    assert peel_one_by_one(disk).tolist() == peel_one_by_one(memory).tolist() == [1, 1, 1, 0, 1]
    if w:
        assert shortest(disk, 0).tolist() == shortest(memory, 0).tolist() == [0, 1, 2, -1, 5]


def test_parts_of_a_rest_are_covered_apart(spark, monkeypatch):
    """Three disjoint systems, more pairs together than one task takes: the cover that rounds give, and the rounds and ledger of one task."""
    rng = random.Random(4)
    pairs = sorted({(k * 100 + rng.randrange(9), k * 1000 + rng.randrange(30)) for k in range(3) for _ in range(70)})
    system = SetSystem(spark.createDataFrame(pairs, "set_id long, elem_id long"))
    by_rounds, want = C.set_cover(system, 0.1), C.set_cover(system, 0.1, tail="auto")
    calls, split = [], C._parts
    monkeypatch.setattr(C, "_parts", lambda *a: calls.append(split(*a)) or calls[-1])
    found = C.set_cover(system, 0.1, tail="auto", tail_edges=80)
    assert calls and calls[0] is not None
    assert sorted(map(tuple, found.df.collect())) == sorted(map(tuple, want.df.collect()))
    assert {(r.set_id, r.won) for r in found.df.collect()} == {(r.set_id, r.won) for r in by_rounds.df.collect()}
    assert [r[:3] for r in found.ledger.rows] == [r[:3] for r in want.ledger.rows]


@pytest.mark.parametrize("mark, rebucket, priced, bridge", [("won", True, False, False), ("adjacent", False, True, False), ("won", True, True, True)])
def test_a_large_system_of_parts_is_covered_apart(spark, monkeypatch, mark, rebucket, priced, bridge):
    """Disjoint systems, more pairs together than a batch takes: no round is a job, and the cover is that of rounds. One set that holds all elements, and rounds go on."""
    rng = random.Random(5)
    pairs = sorted({(k * 100 + rng.randrange(5), k * 1000 + rng.randrange(12)) for k in range(-1, 2) for _ in range(30)} | {(900 + k, 9000 + k) for k in range(9)})
    pairs += [(-200, 1000 * k + e) for k in range(-1, 2) for e in range(12) if bridge]
    system = SetSystem(spark.createDataFrame(pairs, "set_id long, elem_id long").repartition(8))
    costs = system.edges.select("set_id", (F.pmod("set_id", F.lit(3)) + 1).cast("double").alias("cost")).distinct() if priced else None
    want = C.set_cover(system, 0.1, costs, mark, rebucket, batch_pairs=0)
    monkeypatch.setattr(storage, "PART_ROWS", 20)
    monkeypatch.setattr(C, "JOIN_PAIRS", 200)
    jobs, one = [], B.Buckets._round
    monkeypatch.setattr(B.Buckets, "_round", lambda b, *a, **k: jobs.append(1) or one(b, *a, **k))
    found = C.set_cover(system, 0.1, costs, mark, rebucket, batch_pairs=32)
    assert bool(jobs) == bridge
    assert {(r.set_id, r.won) for r in found.df.collect()} == {(r.set_id, r.won) for r in want.df.collect()}
    if rebucket:  # a set that is carried along leaves at once when it has nothing left
        assert sorted(map(tuple, found.df.collect())) == sorted(map(tuple, want.df.collect()))
        assert [r[:3] for r in found.ledger.rows] == [r[:3] for r in want.ledger.rows]


@pytest.mark.parametrize("rebucket, open_buckets", [(True, 2), (False, 128)])
def test_rounds_of_small_buckets_are_one_job(spark, monkeypatch, rebucket, open_buckets):
    """Several rounds a job, in windows of few buckets or one of all: sets, rounds and ledger of rounds that are a job each."""
    y = X.system(spark, [{0, 1, 2, 3}, {2, 3, 4}, {4, 5, 6}, {6, 7}, {0, 7, 8}, {8}])
    alone = C.set_cover(y, 0.5, rebucket=rebucket, batch_pairs=0)
    monkeypatch.setattr(B, "TIER_ROWS", 0)
    jobs, one = [], B.Buckets._round
    monkeypatch.setattr(B.Buckets, "_round", lambda b, *a, **k: jobs.append(1) or one(b, *a, **k))
    run = C.set_cover(y, 0.5, rebucket=rebucket, open_buckets=open_buckets)
    assert sorted(map(tuple, run.df.collect())) == sorted(map(tuple, alone.df.collect()))
    if rebucket:  # a set that is carried along leaves at once when it has nothing left
        assert [(r[:3], r[4]) for r in run.ledger.rows] == [(r[:3], r[4]) for r in alone.ledger.rows]
    assert len(jobs) < alone.ledger.rounds


def test_handoffs_both_ways_are_made_once(spark):
    """What a cover counts, buckets and goes over is read, not joined and made distinct again."""
    edges = graphs.handoff_sym(spark, "/root/testdata/sf0.001").edges
    plan = edges._jdf.queryExecution().executedPlan().toString()
    assert "Scan parquet" in plan and "Exchange" not in plan
    assert sorted(map(tuple, edges.collect())) == sorted(map(tuple, T.handoff(spark, "/root/testdata/sf0.001").symmetrized().edges.collect()))


@pytest.mark.parametrize("values", [[], [5], [7, -3, 7, 0], [10**15, 3, 3, -(10**15)]])
def test_numbers_and_places(values):
    values = np.array(values, np.int64)
    (ids, at), (want, places) = C._numbered(values), np.unique(values, return_inverse=True)
    assert ids.tolist() == want.tolist() and at.tolist() == places.tolist()
    if len(values):
        assert C._places(want, values).tolist() == places.tolist()


def test_rounds_over_arrays():
    """Stopped at any bucket and gone on with, they are the rounds over Python sets."""
    r = random.Random(1)
    for _ in range(60):
        pairs = pd.DataFrame(sorted({(3 * r.randrange(20), 7 * r.randrange(40)) for _ in range(r.randint(1, 200))}), columns=["set_id", "elem_id"])
        pairs["cost"] = pairs.set_id.map({3 * k: r.choice([1.0, 2.5, 0.3]) for k in range(20)})
        ids, s = np.unique(pairs.set_id, return_inverse=True)
        elems, e = np.unique(pairs.elem_id, return_inverse=True)
        cost = pairs.groupby("set_id").cost.first().to_numpy()
        at = np.array([C.bucket_number(int(n), c, 0.1) for n, c in zip(np.bincount(s), cost, strict=True)])
        for rebucket, mark in ((True, "won"), (False, "won"), (True, "adjacent")):
            chosen, steps = C.cover_rounds(pairs, 0.1, mark, rebucket)
            work = C.CoverRounds(len(ids), len(elems), s, e, cost, at, np.zeros(len(ids), bool), 0.1)
            found = work.run(r.choice(steps)[1], mark, rebucket)
            found += work.run(-(10**6), mark, rebucket)
            assert [(b, looked) for _, b, _, looked in found] == [(b, looked) for _, b, _, looked in steps]
            assert work.covered.all() and {(i, w) for i, w in zip(ids, work.won, strict=True) if w} == {(i, w) for i, _, w in chosen}


@pytest.mark.parametrize("step, block", [(1, 1 << 21), (10**12, 7)])
def test_rounds_and_greedy_over_pairs_on_disk(monkeypatch, step, block):
    """Runs of a set in any order, some of sets and elements that are not asked for, rounds in blocks: the covers over Python sets."""
    monkeypatch.setattr(C, "BLOCK_PAIRS", block)
    r = random.Random(6)
    for _ in range(40):
        pairs = pd.DataFrame(sorted({(3 * r.randrange(20), step * r.randrange(40)) for _ in range(r.randint(1, 200))}), columns=["set_id", "elem_id"])
        pairs["cost"] = pairs.set_id.map({3 * k: r.choice([1.0, 2.5, 0.3]) for k in range(20)})
        ids, elems = np.unique(pairs.set_id), np.unique(pairs.elem_id)
        cost = pairs.groupby("set_id").cost.first().to_numpy()
        rows = [*zip(pairs.set_id, pairs.elem_id, strict=True), *((-1, e) for e in elems[:3]), *((i, -5) for i in ids[:3])]
        r.shuffle(rows)

        def spooled(rows=rows, ids=ids, elems=elems):
            pairs = C.SpooledPairs()
            for at in range(0, len(rows), 9):
                part = sorted(rows[at : at + 9])
                sets, sizes = np.unique([s for s, _ in part], return_counts=True)
                pairs.add(sets, sizes, np.array([e for _, e in part], np.int64))
            pairs.number(ids, elems)
            return pairs

        for rebucket, mark in ((True, "won"), (False, "won"), (True, "adjacent")):
            chosen, steps = C.cover_rounds(pairs, 0.1, mark, rebucket)
            work = C.CoverRoundsOnDisk(spooled(), len(elems), cost, 0.1)
            assert [x[1::2] for x in work.run(C.NOWHERE + 1, mark, rebucket)] == [x[1::2] for x in steps]
            assert [(ids[k], n, w) for k, (n, w) in enumerate(zip(work.joined, work.won, strict=True)) if n] == sorted((i, n, w) for i, n, w in chosen)
        want = greedy_cover(pairs.rename(columns={"set_id": "a", "elem_id": "b"}), dict(zip(ids.tolist(), cost.tolist(), strict=True)))
        assert C.greedy_spooled(spooled(), ids, cost, len(elems)).equals(want.astype("int64"))


def test_a_connected_system_ends_on_one_disk(spark, monkeypatch):
    """More pairs than a batch takes, in one part: a tail goes through what the first round leaves in one task, without looking for parts."""
    rng = random.Random(7)
    system = SetSystem(spark.createDataFrame(sorted({(rng.randrange(30), rng.randrange(60)) for _ in range(400)}), "set_id long, elem_id long"))
    pairs = system.edges.withColumn("cost", F.lit(1.0)).toPandas()
    (want, steps), jobs, one = C.cover_rounds(pairs, 0.1, "won", True), [], B.Buckets._round
    monkeypatch.setattr(C, "_apart", None)
    monkeypatch.setattr(B.Buckets, "_round", lambda b, *a, **k: jobs.append(1) or one(b, *a, **k))
    found = C.set_cover(system, 0.1, tail="auto", batch_pairs=32)
    assert len(jobs) == 1 and len(steps) > 2
    assert {(r.set_id, r.won) for r in found.df.collect()} == {(i, w) for i, _, w in want}


def test_weighted_covers_copy_pairs_only_if_some_are_left_out(spark, monkeypatch):
    system = X.system(spark, [{1, 2}, {2, 3}, {3}])
    costs, given = spark.createDataFrame([(0, 1.0), (1, 2.0), (2, 1.5)], "set_id long, cost double"), []
    cover = C.set_cover
    monkeypatch.setattr(C, "set_cover", lambda y, *a, **k: given.append(y) or cover(y, *a, **k))
    assert {r.set_id for r in C.set_cover_weighted(system, costs, 1.0, tail="auto").df.collect()} == {0, 1}
    assert given == [system]
    with pytest.raises(GraphError):
        C.set_cover_weighted(system, costs.withColumn("cost", F.when(F.col("set_id") < 2, F.col("cost"))))


def test_words_of_documents_are_distinct(spark, tmp_path):
    rows = [(1, "a b a"), (2, "b  c\nb"), (1, "b d"), (3, ""), (None, "a"), (None, "a e"), (4, None)]
    for part in (rows, rows[1:4]):
        where = tmp_path / str(len(part))
        spark.createDataFrame(part, "doc_id long, text string").write.parquet(f"{where}/documents.parquet")
        want = T.doc_tokens(spark, str(where)).select("doc_id", F.conv(F.substring(F.md5("token"), 1, 15), 16, 10).cast("long")).distinct()
        found = T.doc_token(spark, str(where)).edges.collect()
        assert sorted(map(str, map(tuple, found))) == sorted(map(str, map(tuple, want.collect())))


def test_the_greedy_baseline_runs_once(spark):
    """Its rows are read back, whoever counts them."""
    base = C.greedy(X.system(spark, X.COV5))
    plan = base._jdf.queryExecution().executedPlan().toString()
    assert "Scan parquet" in plan and "MapIn" not in plan and base.count() == 3
