"""Literal graphs and set systems with known answers."""

from __future__ import annotations

import itertools

from tierflow.graph import Graph, SetSystem


def graph(spark, pairs, isolated=()):
    rows = sorted({(a, b) for a, b in pairs} | {(b, a) for a, b in pairs})
    return Graph.of(spark.createDataFrame(rows, "src long, dst long"), spark.createDataFrame([(i,) for i in isolated], "id long"))


def weighted(spark, rows, vertices=()):
    return Graph.of(spark.createDataFrame(rows, "src long, dst long, w long"), spark.createDataFrame([(i,) for i in vertices], "id long"), directed=True)


def system(spark, sets):
    return SetSystem.of(spark.createDataFrame([(i, e) for i, s in enumerate(sets) for e in s], "set_id long, elem_id long"))


def clique(ids):
    return list(itertools.combinations(ids, 2))


GRID = [(3 * r + c, 3 * r + c + 1) for r in range(3) for c in range(2)] + [(3 * r + c, 3 * r + c + 3) for r in range(2) for c in range(3)]
TAIL = [*clique(range(4)), (3, 4), (4, 5)]
# Name: edges, isolated vertices, cores, buckets in order, ids rebucketed.
CORES = {
    "path5": ([(i, i + 1) for i in range(4)], (), dict.fromkeys(range(5), 1), [1, 1, 1], 3),
    "star7": ([(0, i) for i in range(1, 7)], (), dict.fromkeys(range(7), 1), [1, 1], 1),
    "k5": (clique(range(5)), (), dict.fromkeys(range(5), 4), [4], 0),
    "bridge": ([*clique(range(4)), *clique(range(4, 8)), (3, 4)], (), dict.fromkeys(range(8), 3), [3, 3], 2),
    "k4tail": (TAIL, (), {**dict.fromkeys(range(4), 3), 4: 1, 5: 1}, [1, 1, 3], 2),
    "k4tail_isolated": (TAIL, (6,), {**dict.fromkeys(range(4), 3), 4: 1, 5: 1, 6: 0}, [0, 1, 1, 3], 2),
    "grid3": (GRID, (), dict.fromkeys(range(9), 2), [2, 2, 2], 5),
    "single": ([], (0,), {0: 0}, [0], 0),
    "empty": ([], (), {}, [], 0),
}
WDAG = [(0, 1, 4), (0, 2, 1), (2, 1, 2), (1, 3, 1), (2, 3, 5), (3, 0, 7), (4, 0, 1)]
COV5 = [{0, 1, 2, 3}, {0, 1}, {2, 3, 4}, {4}, {5}]
OVERLAP3 = [{0, 1, 2}, {1, 2, 3}, {2, 3, 4}]
