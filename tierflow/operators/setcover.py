"""Approximate set cover in buckets of uncovered elements per cost, and its baselines and checks."""

from __future__ import annotations

import heapq
import math
import os
import tempfile
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierflow.graph import GraphError, SetSystem
from tierflow.operators.buckets import OPEN_BUCKETS, Buckets, Order, make_buckets
from tierflow.operators.edges import small
from tierflow.operators.rounds import Ledger, Run
from tierflow.operators.store import EdgeStore
from tierflow.plans.storage import cut, cut_measured, drop_cut, steady_partitioning, stored

#: With a tail, a residual system of at most so many pairs is covered in one task, on whose disk they lie.
TAIL_EDGES = 250_000_000
#: Passes over a residual system that is larger, once, to find whether it falls into parts of at most so many pairs.
SPLIT_PASSES = 8
#: Successive buckets whose sets hold at most so many uncovered elements, as counted last, go through their rounds in one job.
BATCH_PAIRS = 5_000_000
#: Pairs that one task goes over to find what they connect, and groups of connected sets that the driver then joins at most.
JOIN_PAIRS, JOIN_GROUPS = 4_000_000, 200_000
#: Passes over the pairs of a task, at most; labels double their reach in a pass.
JOIN_PASSES = 64
#: Parts of less than one SMALL_PART of ``batch_pairs`` share tasks.
SMALL_PART = 16
#: Pairs of a row on their way to the task of a batch.
PACK = 1 << 18
#: Pairs that a task looks at together; a round over more goes block by block.
BLOCK_PAIRS = 1 << 21
#: Keeps exact powers in their own bucket.
GUARD = 1e-9
COVER = "set_id long, round long, won long"


def ratio_bucket(elements: Column, cost: Column, eps: float) -> Column:
    """The power of 1 + eps that elements per cost reach; null for none."""
    return F.when(elements > 0, F.floor(F.log(elements / cost) / F.lit(math.log(1 + eps)) + F.lit(GUARD))).cast("long")


def bucket_number(elements: int, cost: float, eps: float) -> int | None:
    return math.floor(math.log(elements / cost) / math.log(1 + eps) + GUARD) if elements else None


def manis_step(offers: DataFrame, bucket: int, eps: float) -> tuple[DataFrame, DataFrame]:
    """``elem_id, set_id`` and ``set_id, won, joins`` for ``offers(set_id, elem_id, cost)`` of the active sets.

    Each element goes to the least set that offers for it; a set joins if what it won is worth a bucket below its own at
    least. The least active set wins all it offers for, so some set always joins.
    """
    owners = offers.groupBy("elem_id").agg(F.min(F.struct("set_id", "cost")).alias("o")).select("elem_id", "o.set_id", "o.cost")
    wins = owners.groupBy("set_id").agg(F.count(F.lit(1)).alias("won"), F.first("cost").alias("cost"))
    wins = wins.select("set_id", "won", (ratio_bucket(F.col("won"), F.col("cost"), eps) >= bucket - 1).alias("joins"))
    return owners.select("elem_id", "set_id"), wins


def set_cover(system: SetSystem, eps: float = 0.01, costs: DataFrame | None = None, mark: str = "won", rebucket: bool = True, impl: str = "windowed", open_buckets: int = OPEN_BUCKETS, tail: str = "never", tail_edges: int = TAIL_EDGES, batch_pairs: int = BATCH_PAIRS) -> Run:
    """``set_id, round, won``: the sets chosen, when, and how many elements each won.

    Sets wait in buckets by uncovered elements per cost, best first. A round takes out the best bucket, counts what its sets
    still have, and sets that no longer belong there go back with their new count; the others
    take one step towards a maximal nearly independent choice. ``mark`` = won covers what joining sets
    won, ``adjacent`` all they hold. Without ``rebucket`` sets that were looked at are carried along and looked at in every
    later round (a baseline); the cover is the same. The uncovered elements are a table of their own, dealt by element, from
    which covered ones are dropped. With ``tail`` = auto one task ends the cover when at most
    ``tail_edges`` pairs of uncovered elements are left, after one round at least; or, after the first round, a task
    for each part if the rest falls into parts of at most so many pairs that share no set and no element.

    Rounds of a bucket touch no set that waits in a later one. So after the first round, buckets from the best one on whose sets
    hold at most ``batch_pairs`` uncovered elements in sum are taken out together and one task goes through all their
    rounds; a bucket with more goes round by round, in parallel. Sets, rounds and what they won are the same, but that a set
    which is carried along leaves at once when nothing is left of it. With 0 every round is a job of its own, as it is with buckets that aren't taken out by their numbers (logged, mapped).
    A system of more than ``batch_pairs`` pairs, unless it is one that a tail ends after a round, is looked at once before its rounds: if it falls into parts of at most so many
    pairs that share no set and no element, each part goes through all its rounds in one task, many parts at a time.
    """
    if eps <= 0:
        raise GraphError("eps must be positive")
    spark = system.spark
    prices = costs.select("set_id", F.col("cost").cast("double").alias("cost")) if costs is not None else None
    if prices is not None and prices.filter("cost IS NULL OR cost <= 0").head(1):
        raise GraphError("costs must be positive")
    none = F.lit(None).cast("long")
    with steady_partitioning(spark, system.edges.count()), EdgeStore(system.edges.select("set_id", "elem_id"), key="set_id") as store:
        ends = tail == "auto" and store.rows <= tail_edges  # after one round
        if batch_pairs and store.rows > batch_pairs and not ends and impl in ("windowed", "exact") and (apart := _apart(store, batch_pairs)) is not None:
            return Run(_cover_in_tasks(apart, prices, eps, mark, rebucket, ledger := Ledger()), ledger)
        sizes = store.degrees()
        sizes = sizes.join(prices.withColumnRenamed("set_id", "id"), "id") if prices is not None else sizes.withColumn("cost", F.lit(1.0))
        sets = sizes.select("id", F.col("d").alias("degree"), "cost", F.col("d").alias("left"), F.lit(False).alias("seen"), none.alias("round"), none.alias("won"))
        b = make_buckets(sets, ratio_bucket(F.col("degree"), F.col("cost"), eps), Order.DECREASING, open_buckets, impl)
        free = cut(store.everything().select("elem_id").distinct().repartition(store.parts, "elem_id"))
        while True:
            best, taken = b.next_bucket()
            if best is None:
                break
            last = _batch(b, best, batch_pairs, rebucket) if b.ledger.rounds and batch_pairs and impl in ("windowed", "exact") else None
            front, size = (taken.df, b.size) if last is None else (b.take_up_to(last).df, None)
            if not rebucket:
                front, size = b.hot.filter(F.col("bucket").between(best if last is None else last, best) | (F.col("seen") & F.col("bucket").isNotNull())), None
            if last is not None:
                edges, read = store.out_of(front)
                done = cut(_rounds_of(front, edges.join(free.hint("shuffle_hash"), "elem_id", "left_semi"), last, eps, mark, rebucket))
                before = b.ledger.rounds
                touches = done.filter(f"kind = {SET}").select(F.col("a").alias("id"), F.col("b").alias("to"), F.col("c").alias("step"), F.col("d").alias("wins"), F.col("e").alias("now_left"))
                sets = {"left": F.col("now_left"), "seen": F.lit(True), "round": F.col("step") + before, "won": F.col("wins")}
                b.revise(touches, F.col("to"), sets, edges_read=read)
                b.ledger.split([tuple(r) for r in done.filter(f"kind = {STEP}").orderBy("a").select("b", "c", "d").collect()])  # a row a round
                fresh, left = cut_measured(free.join(done.filter(f"kind = {COVERED}").select(F.col("a").alias("elem_id")).hint("shuffle_hash"), "elem_id", "left_anti"), ["elem_id"], n=F.count(F.lit(1)))
                drop_cut(free)
                drop_cut(done)
                free = fresh
                if tail == "auto" and left["n"] and (ended := _ended(b, store, free, prices, eps, mark, rebucket, tail_edges)) is not None:
                    return ended
                continue
            edges, read = store.out_of(front, size, keep=("cost",))
            # The uncovered elements of the front, dealt by element.
            mine, held = cut_measured(edges.join(free.hint("shuffle_hash"), "elem_id", "left_semi"), ["elem_id", "set_id", "cost"], pairs=F.count(F.lit(1)))
            known = mine.groupBy("set_id").agg(F.count(F.lit(1)).alias("d"), F.first("cost").alias("cost")).withColumn("now", ratio_bucket(F.col("d"), F.col("cost"), eps))
            active = known.filter(F.col("now") == best).select("set_id")
            owners, wins = manis_step(mine.join(active.hint("shuffle_hash") if size is None else small(active, size), "set_id", "left_semi"), best, eps)
            step = known.select(F.col("set_id").alias("id"), "now", "d").join(wins.withColumnRenamed("set_id", "id"), "id", "left")
            looked_at = front.select("id").join(step.hint("shuffle_hash"), "id", "left").withColumn("joins", F.coalesce("joins", F.lit(False)))
            looked_at = looked_at.select("id", "now", "joins", F.col("won").alias("wins"), F.coalesce("d", F.lit(0)).alias("now_left"))
            sets = {
                "left": F.col("now_left"),
                "seen": F.lit(True),
                "round": F.when(F.col("joins"), F.lit(b.ledger.rounds + 1).cast("long")),
                "won": F.when(F.col("joins"), F.col("wins")),
            }
            b.revise(looked_at, F.when(~F.col("joins"), F.col("now")), sets, edges_read=read)
            b.ledger.amend(edges=held["pairs"])
            joined = b.hot.filter(F.col("round") == b.ledger.rounds).select(F.col("id").alias("set_id"))
            gone = owners.join(joined.hint("shuffle_hash"), "set_id", "left_semi") if mark == "won" else mine.join(joined.hint("shuffle_hash"), "set_id", "left_semi")
            fresh, left = cut_measured(free.join(gone.select("elem_id").hint("shuffle_hash"), "elem_id", "left_anti"), ["elem_id"], n=F.count(F.lit(1)))
            drop_cut(free)
            drop_cut(mine)
            free = fresh
            if tail == "auto" and left["n"] and (ended := _ended(b, store, free, prices, eps, mark, rebucket, tail_edges)) is not None:
                return ended
        return Run(_chosen(b), b.ledger)


def _ended(b: Buckets, store: EdgeStore, free: DataFrame, prices: DataFrame | None, eps: float, mark: str, rebucket: bool, tail_edges: int) -> Run | None:
    """The whole cover, its rest by a task or a task a part; None if the rest is too large for that."""
    if store.rows <= tail_edges or store.everything().join(free, "elem_id", "left_semi").count() <= tail_edges:
        sets = b.rows().filter("bucket IS NOT NULL").select(F.col("id").alias("set_id"), "cost")
        rest = _cover_on_disk(store.everything(), sets, free, eps, mark, rebucket, b.ledger)
        return Run(_chosen(b).unionByName(rest), b.ledger)
    parts = _parts(store.everything().join(free, "elem_id", "left_semi"), tail_edges) if b.ledger.rounds == 1 else None
    if parts is None:
        return None
    return Run(_chosen(b).unionByName(_cover_in_tasks(parts, prices, eps, mark, rebucket, b.ledger)), b.ledger)


def _batch(b: Buckets, best: int, most: int, rebucket: bool) -> int | None:
    """The last of the buckets from ``best`` on whose rounds go in one job; None if ``best`` itself holds too much."""
    held = b.waiting(F.sum("left"))
    # Sets that are carried along are looked at whatever bucket they are in.
    total = 0 if rebucket else b.hot.filter("seen AND bucket IS NOT NULL").agg(F.coalesce(F.sum("left"), F.lit(0))).first()[0]
    last = None
    for bucket in sorted(held, reverse=True):
        total += held[bucket]
        if total > most:
            break
        last = bucket
    return last


#: Kinds of the rows that a batch of rounds gives: a set (its id, bucket, round, what it won, what it has left), a round (its number,
#: bucket, sets taken out, pairs looked at), a covered element.
SET, STEP, COVERED = range(3)
BATCH = "kind int, a long, b long, c long, d long, e long"


def _rounds_of(front: DataFrame, edges: DataFrame, last: int, eps: float, mark: str, rebucket: bool) -> DataFrame:
    """All rounds of the sets of ``front`` from its best bucket to ``last``, in one task, as BATCH rows; ``edges``: their uncovered elements."""
    schema = pa.schema([("kind", pa.int32()), *((c, pa.int64()) for c in "abcde")])
    rows = front.select(F.col("id").alias("set_id"), "cost", "bucket", "seen", *(F.lit(None).cast("binary").alias(c) for c in ("owners", "elems")))
    none = [F.lit(None).cast(t).alias(c) for c, t in (("set_id", "long"), ("cost", "double"), ("bucket", "long"), ("seen", "boolean"))]

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Pairs by PACK in a row, so that the one task reads few rows."""
        held, n = [], 0
        for x in batches:
            held.append(x)
            n += x.num_rows
            if n >= PACK:
                yield row_of(held)
                held, n = [], 0
        if n:
            yield row_of(held)

    def row_of(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({c: pa.array([np.concatenate([x.column(k).to_numpy() for x in held]).astype(np.int64).tobytes()], pa.binary()) for k, c in enumerate(("owners", "elems"))})

    def batch_of(kind: int, *columns: np.ndarray) -> pa.RecordBatch:
        n = len(columns[0])
        held = [pa.array(c.filled(0) if np.ma.isMA(c) else c, pa.int64(), mask=np.ma.getmaskarray(c)) for c in columns]
        held += [pa.nulls(n, pa.int64()) for _ in range(5 - len(held))]
        return pa.RecordBatch.from_arrays([pa.array(np.full(n, kind, np.int32)), *held], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heads, owners, elems = [], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for x in batches:
            for held, k in ((owners, 4), (elems, 5)):
                held += [np.frombuffer(v.as_buffer(), np.int64) for v in x.column(k).drop_null()]
            mine = x.filter(x.column(0).is_valid())
            if mine.num_rows:
                heads.append(mine.select(["set_id", "cost", "bucket", "seen"]))
        if not heads:
            return
        sets = pa.Table.from_batches(heads).sort_by("set_id")
        ids = sets["set_id"].to_numpy()
        s, (named, e) = _places(ids, np.concatenate(owners)), _numbered(np.concatenate(elems))
        owners.clear()
        elems.clear()
        work = CoverRounds(len(ids), len(named), s, e, sets["cost"].to_numpy(), sets["bucket"].to_numpy(), sets["seen"].to_numpy(), eps)
        steps = work.run(last, mark, rebucket)
        gone = work.at == NOWHERE
        lost = work.joined == 0
        left = np.where(gone, 0, work.size)
        yield batch_of(SET, ids, np.ma.array(work.at, mask=gone), np.ma.array(work.joined, mask=lost), np.ma.array(work.won, mask=lost), left)
        if steps:
            yield batch_of(STEP, *np.array(steps, np.int64).T)
        yield batch_of(COVERED, named[work.covered])

    every = rows.unionByName(edges.select("set_id", "elem_id").mapInArrow(packed, "owners binary, elems binary").select(*none, "owners", "elems"))
    return every.repartition(1).mapInArrow(run, BATCH)


#: Numbers that lie within so many times as many places as they are, are looked up by place.
SPREAD = 8


def _numbered(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values in order, and the place of each value among them."""
    low = int(values.min()) if len(values) else 0
    if not len(values) or int(values.max()) - low >= SPREAD * len(values):
        return np.unique(values, return_inverse=True)
    there = np.zeros(int(values.max()) - low + 1, bool)
    there[values - low] = True
    return np.flatnonzero(there) + low, (np.cumsum(there) - 1)[values - low]


def _places(ids: np.ndarray, values: np.ndarray) -> np.ndarray:
    """The place of each value among ``ids``, which are in order and hold all of them."""
    low = int(ids[0])
    if int(ids[-1]) - low >= SPREAD * len(values):
        return np.searchsorted(ids, values)
    place = np.zeros(int(ids[-1]) - low + 1, np.int64)
    place[ids - low] = np.arange(len(ids))
    return place[values - low]


#: The bucket of a set that is in none.
NOWHERE = np.iinfo(np.int64).min
#: Bits of an element's owner that are its place in a block; the others are the round.
TURN = 32


class CoverRounds:
    """Rounds of a cover over arrays: sets and elements are numbered, sets in the order of their ids, and pairs ``s, e`` are numbers.

    ``at``: the bucket of each set; ``joined`` and ``won``: the round in which it was chosen, from 1 on, and what it won; ``size``: its
    uncovered elements when it was looked at last. A round costs what it looks at.
    """

    def __init__(self, sets: int, elems: int, s: np.ndarray, e: np.ndarray, cost: np.ndarray, at: np.ndarray, seen: np.ndarray, eps: float):
        self.members = e[np.argsort(s, kind="stable")]
        size = np.bincount(s, minlength=sets)
        self._begin(elems, size, np.cumsum(size) - size, cost, at, seen, eps)

    def _begin(self, elems: int, size: np.ndarray, start: np.ndarray, cost: np.ndarray, at: np.ndarray, seen: np.ndarray, eps: float) -> None:
        sets = len(size)
        self.size, self.start = size, start
        self.cost, self.at, self.seen, self.width = cost, at.copy(), seen.copy(), math.log(1 + eps)
        self.joined, self.won = np.zeros(sets, np.int64), np.zeros(sets, np.int64)
        # Who has an element, and in which round it was taken.
        self.covered, self.owner, self.turn = np.zeros(elems, bool), np.zeros(elems, np.int64), 0
        self.waiting: dict[int, list[np.ndarray]] = {}
        self.order: list[int] = []
        self._wait(np.flatnonzero(self.at != NOWHERE))

    def _members(self, sets: np.ndarray) -> np.ndarray:
        """What the sets hold, one after the other."""
        size = self.size[sets]
        return self.members[np.repeat(self.start[sets] - (np.cumsum(size) - size), size) + np.arange(size.sum())]

    def _keep(self, sets: np.ndarray, size: np.ndarray, e: np.ndarray) -> None:
        """What is left of sets moves to the front of their places."""
        self.members[np.repeat(self.start[sets] - (np.cumsum(size) - size), size) + np.arange(len(e))] = e

    def _bucket(self, elements: np.ndarray, cost: np.ndarray) -> np.ndarray:
        some = elements > 0
        return np.where(some, np.floor(np.log(np.where(some, elements, 1) / cost) / self.width + GUARD), NOWHERE).astype(np.int64)

    def _wait(self, sets: np.ndarray) -> None:
        """Puts sets in the lists of their buckets; where they were before they are passed over."""
        if not len(sets):
            return
        order = np.argsort(self.at[sets], kind="stable")
        buckets, heads = np.unique(self.at[sets][order], return_index=True)
        for bucket, group in zip(buckets.tolist(), np.split(sets[order], heads[1:]), strict=True):
            if not self.waiting.get(bucket):
                heapq.heappush(self.order, -bucket)
            self.waiting.setdefault(bucket, []).append(group)

    def _next(self, last: int) -> tuple[int | None, np.ndarray | None]:
        while self.order and -self.order[0] >= last:
            best = -heapq.heappop(self.order)
            held = np.unique(np.concatenate(self.waiting.pop(best)))
            held = held[self.at[held] == best]
            if len(held):
                return best, held
        return None, None

    def run(self, last: int, mark: str, rebucket: bool) -> list[tuple[int, int, int, int]]:
        """Goes through the buckets down to ``last``; (round, bucket, sets taken out, pairs looked at) of each round."""
        steps = []
        while True:
            best, front = self._next(last)
            if best is None:
                return steps
            taken = len(front)
            if not rebucket:
                self.seen[front] = True
                front = np.flatnonzero(self.seen & (self.at != NOWHERE))
            steps.append((len(steps) + 1, best, taken, self._round(best, front, len(steps) + 1, mark)))

    def _round(self, best: int, front: np.ndarray, number: int, mark: str) -> int:
        self.turn += 1
        looked, gone = 0, []
        # Blocks go in the order of sets, so whatever a block finds without an owner is no earlier set's.
        for block in np.split(front, np.flatnonzero(np.diff(np.cumsum(self.size[front]) // BLOCK_PAIRS)) + 1):
            looked += self._look_at(best, block, number, mark, gone)
        for e in gone:
            self.covered[e] = True
        return looked

    def _look_at(self, best: int, front: np.ndarray, number: int, mark: str, gone: list[np.ndarray]) -> int:
        """A round of some of its sets; ``gone`` is given the elements that it covers."""
        before, n = self.size[front], len(front)
        s, e = np.repeat(np.arange(n), before), self._members(front)
        live = ~self.covered[e]
        s, e = s[live], e[live]
        size = np.bincount(s, minlength=n)
        less = size < before
        self._keep(front[less], size[less], e[less[s]])
        self.size[front] = size
        now = self._bucket(size, self.cost[front])
        offers = (now == best)[s]
        so, eo = s[offers], e[offers]
        some = self.owner[eo] >> TURN != self.turn
        so, eo = so[some], eo[some]
        # Written from the last set to the first, so the least set stays.
        name = so | (self.turn << TURN)
        self.owner[eo[::-1]] = name[::-1]
        mine = self.owner[eo] == name
        won = np.bincount(so[mine], minlength=n)
        joins = (won > 0) & (self._bucket(won, self.cost[front]) >= best - 1)
        gone.append(e[joins[s]] if mark == "adjacent" else eo[mine & joins[so]])
        self.joined[front[joins]], self.won[front[joins]] = number, won[joins]
        was = self.at[front]
        self.at[front] = np.where(joins, NOWHERE, now)
        self._wait(front[(self.at[front] != NOWHERE) & ((self.at[front] != was) | (was == best))])
        return len(s)


class SpooledPairs:
    """Pairs of sets and elements in a file of the task's own; memory holds a few numbers a set and an element.

    Packed rows ``sets, sizes, elems`` (runs of a set's elements) are written as they come. Then elements get their numbers in order,
    pairs of any other element or set are dropped, and the runs of a set are brought together.
    """

    def __init__(self):
        folder = os.environ.get("SPARK_LOCAL_DIRS", "").split(",")[0]
        self.file = tempfile.TemporaryFile(dir=folder if os.path.isdir(folder) else None, buffering=0)
        self.sets, self.sizes = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]

    def add(self, sets: np.ndarray, sizes: np.ndarray, elems: pa.Buffer) -> None:
        self.sets.append(sets.copy())
        self.sizes.append(sizes.copy())
        self._put(elems, self.file.tell())

    def _put(self, data, at: int) -> None:
        data = memoryview(data).cast("B")
        while len(data):
            done = os.pwrite(self.file.fileno(), data, at)
            data, at = data[done:], at + done
        self.file.seek(at)

    def number(self, ids: np.ndarray, elems: np.ndarray) -> None:
        """``ids`` and ``elems``: all sets and elements, in order."""
        sets, size = np.concatenate(self.sets), np.concatenate(self.sizes)
        owner = np.minimum(np.searchsorted(ids, sets), len(ids) - 1)
        known_set = ids[owner] == sets
        self.sets, self.sizes = [], []
        low = int(elems[0]) if len(elems) else 0
        near = len(elems) and int(elems[-1]) - low < SPREAD * len(elems)
        if near:
            place = np.full(int(elems[-1]) - low + 1, -1, np.int32)
            place[elems - low] = np.arange(len(elems))
        else:
            index = pd.Index(elems)
        left, at = np.zeros(len(size), np.int64), 0
        # Numbers are narrower than ids, so they are written over what has been read.
        ends = np.cumsum(size)
        for runs in np.split(np.arange(len(size)), np.flatnonzero(np.diff(ends // BLOCK_PAIRS)) + 1) if len(size) else ():
            values = np.frombuffer(os.pread(self.file.fileno(), int(size[runs].sum()) * 8, int(ends[runs[0]] - size[runs[0]]) * 8), np.int64)
            if near:
                inside = (values >= low) & (values <= elems[-1])
                found = np.where(inside, place[np.where(inside, values - low, 0)], -1)
            else:
                found = index.get_indexer(values).astype(np.int32)
            known = (found >= 0) & np.repeat(known_set[runs], size[runs])
            left[runs] = np.bincount(np.repeat(np.arange(len(runs)), size[runs])[known], minlength=len(runs))
            self._put(found[known].astype(np.int32), at * 4)
            at += int(known.sum())
        self.file.truncate(at * 4)
        starts = np.cumsum(left) - left
        order = np.argsort(owner, kind="stable")
        order = order[left[order] > 0]
        head = np.searchsorted(owner[order], np.arange(len(ids) + 1))
        self.size = np.bincount(owner, weights=left, minlength=len(ids)).astype(np.int64)
        self.start = np.zeros(len(ids), np.int64)
        several = np.diff(head) > 1
        one = np.diff(head) == 1
        self.start[one] = starts[order[head[:-1][one]]]
        for k in np.flatnonzero(several):
            runs = order[head[k] : head[k + 1]]
            self.start[k] = at
            self._put(b"".join(os.pread(self.file.fileno(), int(left[r]) * 4, int(starts[r]) * 4) for r in runs), at * 4)
            at += int(self.size[k])

    def read(self, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        get, file = os.pread, self.file.fileno()
        return np.frombuffer(b"".join([get(file, n, at) for n, at in zip((size * 4).tolist(), (start * 4).tolist(), strict=True)]), np.int32)

    def write(self, start: np.ndarray, size: np.ndarray, e: np.ndarray) -> None:
        put, file, data, at = os.pwrite, self.file.fileno(), memoryview(np.ascontiguousarray(e, np.int32)).cast("B"), 0
        for n, to in zip((size * 4).tolist(), (start * 4).tolist(), strict=True):
            put(file, data[at : at + n], to)
            at += n


class CoverRoundsOnDisk(CoverRounds):
    """The same over pairs on the task's disk."""

    def __init__(self, pairs: SpooledPairs, elems: int, cost: np.ndarray, eps: float):
        self.pairs, self.width = pairs, math.log(1 + eps)
        self._begin(elems, pairs.size, pairs.start, cost, self._bucket(pairs.size, cost), np.zeros(len(cost), bool), eps)

    def _members(self, sets: np.ndarray) -> np.ndarray:
        return self.pairs.read(self.start[sets], self.size[sets])

    def _keep(self, sets: np.ndarray, size: np.ndarray, e: np.ndarray) -> None:
        self.pairs.write(self.start[sets], size, e)


def _over_spooled(pairs: DataFrame, sets: DataFrame, elems: DataFrame, kernel, schema: str) -> DataFrame:
    """``kernel(pairs, ids, cost, number of elements)`` in one task: SpooledPairs over ``pairs(set_id, elem_id)`` of the given ``elems(elem_id)`` and ``sets(set_id, cost)``, whose ids are in order."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for x in batches:
            held.append(x)
            n += x.num_rows
            if n >= PACK:
                yield row_of(held)
                held, n = [], 0
        if n:
            yield row_of(held)

    def row_of(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        s, e = (np.concatenate([x.column(k).to_numpy() for x in held]) for k in range(2))
        if (s[1:] < s[:-1]).any():
            order = np.argsort(s, kind="stable")
            s, e = s[order], e[order]
        at = np.flatnonzero(np.r_[True, s[1:] != s[:-1]])
        columns = s[at], np.diff(np.r_[at, len(s)]).astype(np.int64), e
        return pa.RecordBatch.from_pydict({c: pa.array([np.ascontiguousarray(x).tobytes()], pa.binary()) for c, x in zip(("sets", "sizes", "elems"), columns, strict=True)})

    def pack_ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            if x.num_rows:
                yield pa.RecordBatch.from_pydict({c: pa.array([x.column(0).to_numpy().tobytes() if c == "elems" else None], pa.binary()) for c in ("sets", "sizes", "elems")})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        spool, heads, elems = SpooledPairs(), [], [np.zeros(0, np.int64)]
        for x in batches:
            for k in range(x.num_rows):
                if x.column(0)[k].is_valid:
                    continue
                some, sizes, held = (x.column(c)[k] for c in (2, 3, 4))
                if some.is_valid:
                    spool.add(np.frombuffer(some.as_buffer(), np.int64), np.frombuffer(sizes.as_buffer(), np.int64), held.as_buffer())
                else:
                    elems.append(np.frombuffer(held.as_buffer(), np.int64).copy())
            mine = x.filter(x.column(0).is_valid())
            if mine.num_rows:
                heads.append(mine.select([0, 1]))
        if heads:
            every = pa.Table.from_batches(heads).sort_by("set_id")
            ids, named = every["set_id"].to_numpy(), np.sort(np.concatenate(elems))
            elems.clear()
            spool.number(ids, named)
            yield from pa.Table.from_pandas(kernel(spool, ids, every["cost"].to_numpy(), len(named)), preserve_index=False).to_batches()

    packed, bare = "sets binary, sizes binary, elems binary", [F.lit(None).cast(t).alias(c) for c, t in (("set_id", "long"), ("cost", "double"))]
    rows = sets.select("set_id", "cost", *(F.lit(None).cast("binary").alias(c) for c in ("sets", "sizes", "elems")))
    ids = elems.select("elem_id").mapInArrow(pack_ids, packed)
    both = pairs.filter("set_id IS NOT NULL AND elem_id IS NOT NULL").select(*(F.col(c).cast("long").alias(c) for c in ("set_id", "elem_id"))).mapInArrow(pack, packed)
    every = rows.unionByName(both.unionByName(ids).select(*bare, "sets", "sizes", "elems"))
    return every.repartition(1).mapInArrow(run, schema)


def _cover_on_disk(pairs: DataFrame, sets: DataFrame, free: DataFrame, eps: float, mark: str, rebucket: bool, ledger: Ledger) -> DataFrame:
    """The rest of a cover in one task: ``sets(set_id, cost)`` that may still be chosen, and the uncovered elements ``free``."""

    def kernel(spool: SpooledPairs, ids: np.ndarray, cost: np.ndarray, elems: int) -> pd.DataFrame:
        work = CoverRoundsOnDisk(spool, elems, cost, eps)
        steps = work.run(NOWHERE + 1, mark, rebucket)
        chosen = np.flatnonzero(work.joined)
        return _cover_rows(zip(ids[chosen].tolist(), work.joined[chosen].tolist(), work.won[chosen].tolist(), strict=True), steps)

    done = stored(_over_spooled(pairs, sets, free, kernel, ROUNDS), "cover")
    return _numbered_rounds(done, ledger)


def _chosen(b: Buckets) -> DataFrame:
    return b.rows().filter("round IS NOT NULL").select(F.col("id").alias("set_id"), "round", "won")


def _parts(pairs: DataFrame, most: int) -> DataFrame | None:
    """``set_id, elem_id, part``, no element or set being in two parts, if each has at most ``most`` pairs; or None, also if that takes over SPLIT_PASSES."""
    pairs = stored(pairs.select("set_id", "elem_id"), "rest")
    measures = {"n": F.count(F.lit(1)), "total": F.sum(F.col("part").cast("decimal(38,0)"))}
    sets, found = cut_measured(pairs.groupBy("set_id").agg(F.min("elem_id").alias("part")), ["set_id", "part"], **measures)
    for _ in range(SPLIT_PASSES):
        elems, seen = cut_measured(pairs.join(small(sets, found["n"]), "set_id").groupBy("elem_id").agg(F.min("part").alias("part")), ["elem_id", "part"], **measures)
        fresh, now = cut_measured(pairs.join(small(elems, seen["n"]), "elem_id").groupBy("set_id").agg(F.min("part").alias("part")), ["set_id", "part"], **measures)
        drop_cut(elems)
        drop_cut(sets)
        # Parts only fall, so equal sums are equal parts.
        sets, found, before = fresh, now, found
        if now["total"] == before["total"]:
            named = pairs.join(small(sets, found["n"]), "set_id")
            return named if named.groupBy("part").count().agg(F.max("count")).first()[0] <= most else None
    return None


#: Kinds of the rows of ``_connected``: a set or an element with its group (its id, group), a group (its pairs, its number).
A_SET, AN_ELEM, A_GROUP = range(3)


def _connected(sets: np.ndarray, elems: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray] | None:
    """Of pairs ``sets, elems``: their distinct sets, the group of each, their distinct elements, the group of each, and the pairs of each
    group; a group is what pairs connect. None if that takes over JOIN_PASSES."""
    (ids, s), (named, e) = _numbered(sets), _numbered(elems)
    at = np.arange(len(ids))
    for _ in range(JOIN_PASSES):
        of = np.full(len(named), len(ids))
        np.minimum.at(of, e, at[s])
        now = at.copy()
        np.minimum.at(now, s, of[e])
        np.minimum.at(now, at[s], of[e])
        now = now[now]
        if np.array_equal(now, at):
            _, group = np.unique(at, return_inverse=True)
            return ids, group, named, group[of], np.bincount(group[s])
        at = now
    return None


def _apart(store: EdgeStore, most: int) -> DataFrame | None:
    """``set_id, elem_id, part`` of all pairs, no element or set being in two parts, if each has at most ``most`` pairs; or None, also if groups are too many to join on the driver.

    Each task joins what its own pairs connect to groups; groups of two tasks that hold the same set or element are one. Parts
    that are small have one number together, as what they share is a task.
    """
    pairs = store.everything().filter("set_id IS NOT NULL AND elem_id IS NOT NULL").select(*(F.col(c).cast("long").alias(c) for c in ("set_id", "elem_id")))
    schema = pa.schema([("kind", pa.int32()), ("id", pa.int64()), ("grp", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, elems = [], []
        for x in batches:
            sets.append(x.column(0).to_numpy())
            elems.append(x.column(1).to_numpy())
        if not sets:
            return
        found, first = _connected(np.concatenate(sets), np.concatenate(elems)), TaskContext.get().partitionId() << 32
        if found is None:
            found = *(np.zeros(0, np.int64) for _ in range(4)), np.array([most + 1])
        ids, s, named, e, size = found
        for kind, a, b in ((A_SET, ids, s), (AN_ELEM, named, e), (A_GROUP, size, np.arange(len(size)))):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int32)), pa.array(a.astype(np.int64)), pa.array(b.astype(np.int64) + first)], schema=schema)

    tasks = min(store.parts, max(-(-store.rows // JOIN_PAIRS), store.spark.sparkContext.defaultParallelism))
    held = stored(pairs.coalesce(tasks).mapInArrow(run, "kind int, id long, grp long"), "groups")
    groups = held.filter(f"kind = {A_GROUP}")
    n, largest = groups.agg(F.count(F.lit(1)), F.max("id")).first()
    # Sets are dealt by hash, so a part has about as many pairs in each task.
    if not n or n > JOIN_GROUPS or largest > min(most, max(2 * most // tasks, JOIN_PAIRS // 4)):
        return None
    met = held.filter(f"kind <> {A_GROUP}").groupBy("kind", "id").agg(F.min("grp").alias("least"), F.collect_set("grp").alias("all"))
    met = met.filter(F.size("all") > 1).select("least", F.explode("all").alias("grp")).filter("least <> grp").distinct().limit(4 * JOIN_GROUPS + 1)
    size, links = groups.select("id", "grp").toArrow(), met.toArrow()  # a row a group, and at most 4 * JOIN_GROUPS + 1
    if links.num_rows > 4 * JOIN_GROUPS:
        return None
    names, count = size["grp"].to_numpy(), size["id"].to_numpy()
    found = _connected(np.concatenate([names, links["least"].to_numpy()]), np.concatenate([names, links["grp"].to_numpy()]))
    if found is None:
        return None
    known, part = found[0], found[1]
    held_by = np.bincount(part, weights=count[np.argsort(names)])
    if held_by.max() > most:
        return None
    # Small parts are dealt to tasks by their numbers.
    little = held_by <= most // SMALL_PART
    number = np.where(little, -1 - np.arange(len(held_by)) % max(1, -(-int(held_by[little].sum()) * SMALL_PART // most)), np.arange(len(held_by)))
    parts = _group_table(store.spark, known, number[part])
    named = held.filter(f"kind = {A_SET}").join(F.broadcast(parts), "grp").groupBy(F.col("id").alias("set_id")).agg(F.min("part").alias("part"))
    named, found = cut_measured(named, ["set_id", "part"], n=F.count(F.lit(1)))
    return pairs.join(small(named, found["n"]), "set_id")


def _group_table(spark: SparkSession, groups: np.ndarray, parts: np.ndarray) -> DataFrame:
    """``grp, part`` as a table."""
    return spark.createDataFrame(pa.table({"grp": groups.astype(np.int64), "part": parts.astype(np.int64)}))


def _cover_in_tasks(parts: DataFrame, prices: DataFrame | None, eps: float, mark: str, rebucket: bool, ledger: Ledger) -> DataFrame:
    """The rest of a cover, a task a part. A round of one part doesn't touch another, so those of all parts with the same bucket and
    the same number within it are one round of the whole."""
    rows = parts.join(prices, "set_id") if prices is not None else parts
    columns = ["part", "set_id", "elem_id", *(["cost"] if prices is not None else [])]

    def kernel(pairs: pd.DataFrame) -> pd.DataFrame:
        return _cover_rows(*cover_of(pairs, eps, mark, rebucket))

    done = stored(rows.select(columns).groupBy("part").applyInPandas(kernel, ROUNDS), "cover")
    return _numbered_rounds(done, ledger)


#: What a task gives that goes through rounds: a chosen set (its round's bucket and number within it, its id, what it won), a round
#: (bucket, number within it, sets taken out, pairs looked at).
ROUNDS = "kind long, bucket long, nth long, y long, z long"


def _cover_rows(chosen, steps) -> pd.DataFrame:
    """Chosen (set, round, won) and rounds (round, bucket, sets looked at, pairs) as ROUNDS rows."""
    b = pd.DataFrame(steps, columns=["step", "bucket", "y", "z"]).assign(kind=1)
    b["nth"] = b.groupby("bucket").cumcount()
    a = pd.DataFrame(chosen, columns=["y", "step", "z"]).merge(b[["step", "bucket", "nth"]], on="step").assign(kind=0)
    return pd.concat([a, b])[["kind", "bucket", "nth", "y", "z"]].astype("int64")


def _numbered_rounds(done: DataFrame, ledger: Ledger) -> DataFrame:
    """The chosen sets of ROUNDS rows, their rounds numbered on from those of the ledger, which is given a row for each."""
    before, numbers = ledger.rounds, []
    for r in done.filter("kind = 1").groupBy("bucket", "nth").agg(F.sum("y").alias("y"), F.sum("z").alias("z")).orderBy(F.desc("bucket"), "nth").collect():  # a row a round
        ledger.add(r.bucket, r.y, 0, r.z, r.y, r.z)
        numbers.append((r.bucket, r.nth, before + len(numbers) + 1))
    rounds = done.sparkSession.createDataFrame(numbers, "bucket long, nth long, round long")
    return done.filter("kind = 0").join(F.broadcast(rounds), ["bucket", "nth"]).select(F.col("y").alias("set_id"), "round", F.col("z").alias("won"))


def cover_of(pairs: pd.DataFrame, eps: float, mark: str, rebucket: bool) -> tuple[list[tuple], list[tuple]]:
    """What ``cover_rounds`` gives, over arrays; all costs are 1 without a column of them."""
    ids, first, s = np.unique(pairs["set_id"].to_numpy(), return_index=True, return_inverse=True)
    named, e = np.unique(pairs["elem_id"].to_numpy(), return_inverse=True)
    cost = pairs["cost"].to_numpy()[first] if "cost" in pairs else np.ones(len(ids))
    work = CoverRounds(len(ids), len(named), s, e, cost, np.full(len(ids), NOWHERE), np.zeros(len(ids), bool), eps)
    work.at = work._bucket(work.size, cost)
    work._wait(np.arange(len(ids)))
    steps = work.run(NOWHERE + 1, mark, rebucket)
    chosen = np.flatnonzero(work.joined)
    return list(zip(ids[chosen].tolist(), work.joined[chosen].tolist(), work.won[chosen].tolist(), strict=True)), steps


def cover_rounds(pairs: pd.DataFrame, eps: float, mark: str, rebucket: bool) -> tuple[list[tuple], list[tuple]]:
    """The rounds of ``set_cover`` over ``pairs(set_id, elem_id, cost)``: chosen (set, round, won) and (round, bucket, sets looked at, pairs)."""
    members = {int(s): sorted(g) for s, g in pairs.groupby("set_id")["elem_id"]}
    cost = {int(s): float(c) for s, c in pairs.groupby("set_id")["cost"].first().items()}
    at = {s: bucket_number(len(m), cost[s], eps) for s, m in members.items()}
    # A heap of the buckets that may have sets, so that a round costs what it looks at.
    waiting: dict[int, set] = {}
    for s, b in at.items():
        waiting.setdefault(b, set()).add(s)
    order = [-b for b in waiting]
    heapq.heapify(order)
    covered: set = set()
    seen: set = set()
    chosen, steps = [], []
    while at:
        while not waiting[-order[0]]:
            heapq.heappop(order)
        best = -order[0]
        front = sorted(waiting[best] if rebucket else waiting[best] | seen)
        if not rebucket:
            seen.update(front)
        looked, owner, now = 0, {}, {}
        for s in front:
            members[s] = [e for e in members[s] if e not in covered]
            looked += len(members[s])
            now[s] = bucket_number(len(members[s]), cost[s], eps)
            if now[s] == best:
                for e in members[s]:
                    owner.setdefault(e, s)
        won: dict[int, int] = {}
        for s in owner.values():
            won[s] = won.get(s, 0) + 1
        joins = {s for s, n in won.items() if bucket_number(n, cost[s], eps) >= best - 1}
        steps.append((len(steps) + 1, best, len(front), looked))
        chosen += [(s, len(steps), won[s]) for s in sorted(joins)]
        covered.update(e for e, s in owner.items() if s in joins)
        if mark == "adjacent":
            covered.update(e for s in joins for e in members[s])
        for s in front:
            if s in joins or now[s] is None:
                waiting[at.pop(s)].discard(s)
                seen.discard(s)
            elif now[s] != at[s]:
                waiting[at[s]].discard(s)
                if not waiting.get(now[s]):
                    heapq.heappush(order, -now[s])
                waiting.setdefault(now[s], set()).add(s)
                at[s] = now[s]
    return chosen, steps


def set_cover_weighted(system: SetSystem, costs: DataFrame, eps: float = 0.01, tail: str = "never") -> Run:
    """Least cost. The dearest of the elements' cheapest sets bounds the cost of a best cover within a factor of the number of
    pairs; sets dearer than that many times the bound are left out, and those cheaper than eps times it over that number are taken at once."""
    prices = costs.select("set_id", F.col("cost").cast("double").alias("cost"))
    priced = system.edges.join(prices, "set_id")
    found = priced.groupBy("elem_id").agg(F.min("cost").alias("c"), F.max("cost").alias("most"), F.count(F.lit(1)).alias("n"), F.count("cost").alias("known"))
    pairs, known, bound, least, most = found.agg(F.sum("n"), F.sum("known"), F.max("c"), F.min("c"), F.max("most")).first()
    if not pairs:
        return Run(system.spark.createDataFrame([], COVER), Ledger())
    if known < pairs or least <= 0:
        raise GraphError("costs must be positive")
    if least >= eps * bound / pairs and most <= pairs * bound and system.edges.join(prices, "set_id", "left_anti").isEmpty():
        return set_cover(system, eps, costs, tail=tail)
    cheap = priced.filter(F.col("cost") < eps * bound / pairs)
    taken = cheap.groupBy("set_id").agg(F.count(F.lit(1)).alias("won")).select("set_id", F.lit(0).cast("long").alias("round"), "won")
    rest = priced.filter(F.col("cost") <= pairs * bound).join(cheap.select("elem_id").distinct(), "elem_id", "left_anti")
    run = set_cover(SetSystem(stored(rest.select("set_id", "elem_id"), "weighted")), eps, costs, tail=tail)
    return Run(taken.unionByName(run.df), run.ledger)


def greedy(system: SetSystem, costs: DataFrame | None = None) -> DataFrame:
    """Baseline: one set at a time, in one task, on whose disk the pairs lie; ``set_id, round, won``."""
    sets = system.edges.select("set_id").distinct()
    sets = sets.join(costs.select("set_id", F.col("cost").cast("double").alias("cost")), "set_id") if costs is not None else sets.withColumn("cost", F.lit(1.0))
    elems = system.edges.filter("elem_id IS NOT NULL").select("elem_id").distinct()
    with steady_partitioning(system.spark):
        return stored(_over_spooled(system.edges, stored(sets, "greedy"), elems, greedy_spooled, COVER), "greedy")


def greedy_spooled(spool: SpooledPairs, ids: np.ndarray, cost: np.ndarray, elems: int) -> pd.DataFrame:
    """What ``greedy_cover`` gives, over pairs on disk."""
    covered, start, size = np.zeros(elems, bool), spool.start, spool.size
    heap = [(c / n, k, n) for k, (c, n) in enumerate(zip(cost.tolist(), size.tolist(), strict=True)) if n]
    heapq.heapify(heap)
    rows, file = [], spool.file.fileno()
    while heap:
        _, k, n = heap[0]
        e = np.frombuffer(os.pread(file, n * 4, int(start[k]) * 4), np.int32)
        e = e[~covered[e]]
        if len(e) == n:
            covered[e] = True
            rows.append((int(ids[k]), len(rows) + 1, n))
        elif len(e):
            os.pwrite(file, e, int(start[k]) * 4)
            heapq.heapreplace(heap, (float(cost[k]) / len(e), k, len(e)))
            continue
        heapq.heappop(heap)
    return pd.DataFrame(rows, columns=["set_id", "round", "won"]).astype("int64")


def uncovered(system: SetSystem, cover: DataFrame) -> DataFrame:
    """Elements in no chosen set; empty for a cover."""
    held = system.edges.join(cover.select("set_id"), "set_id", "left_semi").select("elem_id").distinct()
    return system.edges.select("elem_id").distinct().join(held, "elem_id", "left_anti")


def redundant(system: SetSystem, cover: DataFrame) -> DataFrame:
    """Chosen sets whose elements all stand in another chosen set too."""
    mine = system.edges.join(cover.select("set_id"), "set_id", "left_semi")
    single = mine.groupBy("elem_id").agg(F.count(F.lit(1)).alias("n"), F.first("set_id").alias("set_id")).filter("n = 1").select("set_id").distinct()
    return cover.select("set_id").join(single, "set_id", "left_anti")


def cover_cost(cover: DataFrame, costs: DataFrame | None = None) -> DataFrame:
    if costs is None:
        return cover.agg(F.count(F.lit(1)).alias("sets"), F.count(F.lit(1)).cast("double").alias("cost"))
    return cover.join(costs, "set_id").agg(F.count(F.lit(1)).alias("sets"), F.sum("cost").alias("cost"))


def lower_bound(system: SetSystem) -> int:
    """No cover has fewer sets: elements over the largest set, or elements of which no set holds two.

    The second are picked greedily: an element is taken if it is the least of all elements of each of its sets.
    """
    largest = system.edges.groupBy("set_id").count().agg(F.max("count")).first()[0] or 1
    universe = system.edges.select("elem_id").distinct().count()
    heads = system.edges.withColumn("head", F.min("elem_id").over(Window.partitionBy("set_id")))
    apart = heads.groupBy("elem_id").agg(F.bool_and(F.col("head") == F.col("elem_id")).alias("first")).filter("first").count()
    return max(math.ceil(universe / largest), apart)


def greedy_dual_bound(system: SetSystem, costs: DataFrame) -> float:
    """No cover costs less: the prices at which greedy covers the elements, over the harmonic number of the largest set, are a feasible dual."""
    largest = system.edges.groupBy("set_id").count().agg(F.max("count")).first()[0] or 1
    paid = cover_cost(greedy(system, costs), costs).first().cost or 0.0
    return paid / sum(1 / k for k in range(1, largest + 1))


def approximation(system: SetSystem, cover: DataFrame, base: DataFrame) -> DataFrame:
    """Sets chosen over those of ``base``, and over a lower bound."""
    mine, other, bound = cover.count(), base.count(), lower_bound(system)
    return system.spark.createDataFrame([(mine, other, bound, mine / max(other, 1), mine / max(bound, 1))], "sets long, base_sets long, bound long, to_base double, to_bound double")


def weighted_approximation(system: SetSystem, cover: DataFrame, costs: DataFrame) -> DataFrame:
    """The cost of a cover over that of the greedy one, and over a lower bound."""
    mine = cover_cost(cover, costs).first().cost or 0.0
    other, bound = cover_cost(greedy(system, costs), costs).first().cost or 0.0, greedy_dual_bound(system, costs)
    return system.spark.createDataFrame([(float(mine), float(other), float(bound), mine / max(other, 1e-12), mine / max(bound, 1e-12))], "cost double, base_cost double, bound double, to_base double, to_bound double")
