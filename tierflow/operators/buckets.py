"""Bucket structures over DataFrames: ids by bucket, bulk updates, ordered bulk extraction."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from enum import Enum

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from tierflow.functions.primitives import exclusive_scan
from tierflow.functions.weights import AGAIN, FIRST, PLUS, PRIME, SECOND, pair_hash
from tierflow.graph import Graph, GraphError
from tierflow.operators.kernels import DiskCsr, SequentialBuckets, in_one_task, over_sources
from tierflow.operators.rounds import Ledger, Run
from tierflow.operators.store import EdgeStore
from tierflow.operators.subset import VertexSubset
from tierflow.plans.storage import BROADCAST_ROWS, PART_ROWS, cut, cut_measured, delete, drop_cut, partitions, shared_root, steady_partitioning

OPEN_BUCKETS = 128
BLOCK = 2048
OVERFLOW = -1
#: Buckets from the current one on whose sizes are counted ahead, so that the next frontier's size is known.
AHEAD = 8
#: A state of at most so many rows is one tier, whatever its window.
TIER_ROWS = PART_ROWS
#: Rows of one run of a slot: a fuller slot is dealt to several tasks.
RUN_ROWS = 1 << 22


class Order(Enum):
    INCREASING = 1
    DECREASING = -1


class Buckets:
    """Exact buckets: ``rows(id, bucket, ...)``, a row an id, dealt by id once; further columns are carried along.

    Ids that are taken out are in no bucket until an update puts them back, also into the current bucket.
    A round is one job: the update of the ids that were touched, the removal of those taken out and the search for the next
    bucket are one plan, whose rows are checkpointed and whose aggregates tell the driver the next bucket. Only the
    touches are shuffled. Two versions of the rows exist at most; older ones are deleted.
    """

    def __init__(self, state: DataFrame, bucket: Column, order: Order = Order.INCREASING):
        self.spark, self.order, self.sign = state.sparkSession, order, order.value
        self.parts = partitions(self.spark)
        self.kept = [c for c in state.columns if c not in ("id", "bucket")]
        self.columns = ["id", "bucket", *self.kept]
        self.ledger = Ledger()
        self.cur: int | None = None
        self.size: int | None = None  # ids of the current bucket, where that is known
        self.out = False  # the current bucket's ids are taken out, which the rows don't show yet
        self.first: int | None = None  # the first of the buckets that are taken out; the current one is the last of them
        self.calls = {"update": 0, "next": 0}
        self.hot: DataFrame | None = None
        self.cold: DataFrame | None = None
        self.older: list[DataFrame] = []
        self.seen: dict = {}
        rows = state.select("id", bucket.cast("long").alias("bucket"), *self.kept)
        self._start(rows.repartition(self.parts, "id"))

    # What is stored
    def _start(self, rows: DataFrame) -> None:
        self._write(rows)

    def _ahead(self) -> Column:
        return F.col("bucket") * self.sign

    def _open(self) -> Column:
        """Whether a row's bucket is one that the structure keeps apart."""
        return F.col("bucket").isNotNull()

    def _write(self, rows: DataFrame, **measures: Column) -> None:
        """A new version of the hot rows, in one job, and what the driver knows of them."""
        found = {"least": F.min(F.when(self._open(), self._ahead())), "open": F.count_if(self._open()), "rows": F.count(F.lit(1)), **measures}
        if self.cur is not None and self.parts > AHEAD:
            found |= {f"near_{j}": F.count_if(self._ahead() == self.cur * self.sign + j) for j in range(AHEAD)}
        fresh, self.seen = cut_measured(rows, self.columns, **found)
        self._retire(self.hot)
        self.hot = fresh

    def _retire(self, version: DataFrame | None) -> None:
        if version is not None:
            self.older.append(version)
        while len(self.older) > 1:
            drop_cut(self.older.pop(0))

    def rows(self) -> DataFrame:
        """Every id with its bucket and carried columns as they stand."""
        self._settle()
        return self.hot

    def alive(self) -> DataFrame:
        """The ids that are in a bucket."""
        return self.rows().filter("bucket IS NOT NULL").select("id")

    # The interface
    def slot(self, bucket: Column) -> Column:
        return bucket

    def dest(self, prev: Column, to: Column) -> Column:
        """Where an id goes that was in bucket ``prev`` (null if it was in none, or has been taken out)."""
        behind = to * self.sign < F.lit(self.cur if self.cur is not None else to) * self.sign
        return F.when(to.isNull() | F.coalesce(behind, F.lit(False)) | prev.eqNullSafe(to), None).otherwise(F.struct(self.slot(to).alias("slot"), to.alias("bucket")))

    def _physical(self, prev: Column, dest: Column) -> Column:
        """Whether an id really moves; null destinations cost nothing."""
        return dest.isNotNull()

    def peek(self, bucket: int) -> VertexSubset:
        """The ids of any bucket, which stay there."""
        return VertexSubset(self.rows().filter(F.col("bucket") == bucket).select("id"))

    def upcoming(self) -> int | None:
        """The next bucket, if it is one that is kept apart."""
        return None if self.seen["least"] is None else self.seen["least"] * self.sign

    def next_bucket(self) -> tuple[int | None, VertexSubset]:
        """The next bucket that has ids, and these with their carried columns; they are taken out. None and no ids at the end."""
        self._settle()
        self.calls["next"] += 1
        if self.seen["least"] is None and not self._refill():
            return None, VertexSubset(self.hot.filter("false"))
        nearest = self.seen["least"] * self.sign
        gap = None if self.cur is None else (nearest - self.cur) * self.sign
        self.size = self.seen.get(f"near_{gap}")
        self.cur, self.first, self.out = nearest, nearest, True
        return self.cur, self._extract()

    def _extract(self) -> VertexSubset:
        return VertexSubset(self.hot.filter(self._taken()))

    def _taken(self) -> Column:
        """Whether a row is in one of the buckets that are taken out."""
        return F.coalesce(self._ahead().between(self.first * self.sign, self.cur * self.sign), F.lit(False))

    def waiting(self, measure: Column) -> dict[int, int]:
        """``measure`` of the rows of each bucket that is kept apart, from the current one on; a row a bucket."""
        ahead = self.hot.filter(self._open() & (self._ahead() >= self.cur * self.sign))
        return {r[0]: r[1] or 0 for r in ahead.groupBy("bucket").agg(measure).collect()}

    def take_up_to(self, last: int) -> VertexSubset:
        """The ids of the current bucket, just taken out, and of those behind it up to ``last``, which is the current one now."""
        self.cur, self.size = last, None
        return self._extract()

    def _refill(self) -> bool:
        """Looks for buckets that are not kept apart; False if there are none."""
        return False

    def update(self, moves: DataFrame) -> int:
        """Apply ``moves(id, dest)``; returns how many ids really moved. Null destinations are passed over before any shuffle."""
        real = moves.filter("dest IS NOT NULL").select("id", F.col("dest.bucket").alias("_to")).repartition(self.parts, "id")
        found = self._round(real, F.col("_to"), count=True)
        if found["hit"] != found["given"]:
            raise GraphError("an update of an unknown id")
        return found["moved"]

    def revise(self, touches: DataFrame, to: Column, sets: dict[str, Column] | None = None, settle: dict[str, Column] | None = None, looks: str | None = None, edges_read: int = 0) -> dict:
        """One whole round: ``touches(id, ...)``, a row an id, move their ids to bucket ``to`` (null: where they are) by the rule
        of ``dest`` and change carried columns to ``sets``; ids taken out change theirs to ``settle`` first.

        ``to`` and ``sets`` may use the old row (``bucket``, carried columns) and the columns of the touch. ``looks`` names the
        carried column that has the edges of a taken id. Returns counts of the round.
        """
        return self._round(touches, to, sets, settle, looks, edges_read)

    # A round
    def _settle(self) -> None:
        if self.out:
            self._round(None, F.lit(None).cast("long"))

    def _merged(self, touches: DataFrame | None) -> DataFrame:
        """The hot rows with the touches of their ids (``_hit``); ``_hot`` says which rows were hot before."""
        rows = self.hot.withColumn("_hot", F.lit(True))
        if touches is None:
            return rows.withColumn("_hit", F.lit(False))
        joined = rows.join(touches.withColumn("_hit", F.lit(True)).hint("shuffle_hash"), "id", "left")
        return joined.withColumn("_hit", F.coalesce("_hit", F.lit(False)))

    def _read(self) -> int:
        """Rows of state that a round reads: once as the frontier, once to merge."""
        return 2 * self.seen["rows"]

    def _round(self, touches, to, sets=None, settle=None, looks=None, edges_read=0, count=False) -> dict:
        sets, settle, read = sets or {}, settle or {}, self._read()
        counted = Observation()
        if count:
            # How many moves were given, told by the job that applies them.
            touches = touches.observe(counted, F.count(F.lit(1)).alias("n"))
        taken = self._taken() if self.out else F.lit(False)
        wide = self._merged(touches).withColumn("_out", taken).withColumn("_prev", F.when(~F.col("_out"), F.col("bucket")))
        wide = wide.withColumn("_dest", F.when(F.col("_hit"), self.dest(F.col("_prev"), to)))
        carried, changed = [], F.col("_hot") | F.col("_dest").isNotNull()
        for c in self.kept:
            value = F.when(F.col("_out"), settle[c]).otherwise(F.col(c)) if c in settle else F.col(c)
            carried.append((F.when(F.col("_hit"), sets[c]).otherwise(value) if c in sets else value).alias(c))
            if c in sets:
                changed = changed | (F.col("_hit") & ~sets[c].eqNullSafe(F.col(c)))
        if self.cold is not None:
            wide = wide.filter(changed)
        moved = F.coalesce(F.col("_dest").isNotNull() & self._physical(F.col("_prev"), F.col("_dest")), F.lit(False))
        looked = F.when(F.col("_out"), F.col(looks)) if looks else F.lit(0)
        new = wide.select("id", F.coalesce(F.col("_dest.bucket"), F.col("_prev")).alias("bucket"), *carried, "_hit", "_out", moved.alias("_moved"), looked.alias("_looked"))
        was_out, self.out = self.out, False
        self._write(new, hit=F.count_if("_hit"), extracted=F.count_if("_out"), moved=F.count_if("_moved"), looked=F.coalesce(F.sum("_looked"), F.lit(0)))
        found = dict(self.seen)
        self.calls["update"] += touches is not None
        if was_out:
            self.ledger.add(self.cur, found["extracted"], found["moved"], found["looked"], read, edges_read, found["rows"])
        else:
            self.ledger.amend(moved=found["moved"], vertices_scanned=read, edges_scanned=edges_read, written=found["rows"])
        if count:
            found["given"] = counted.get["n"]
        return found


class WindowedBuckets(Buckets):
    """``open_buckets`` buckets from the first live one on are kept apart, all others in one overflow.

    The rows lie in two tiers. The cold tier is the state as it stood when the window was opened; no round writes it. The hot
    tier has the rows of the window and those that changed since, and stands for them; a round reads its next bucket from
    this tier alone and rewrites this tier alone. An id that moves within the overflow is not moved. When the window
    has no more ids, both tiers are merged and the next window starts at the next live bucket.
    """

    def __init__(self, state: DataFrame, bucket: Column, order: Order = Order.INCREASING, open_buckets: int = OPEN_BUCKETS):
        if open_buckets < 1:
            raise GraphError("at least one open bucket")
        self.open_buckets, self.low, self.refills = open_buckets, None, 0
        super().__init__(state, bucket, order)

    def _start(self, rows: DataFrame) -> None:
        self.cur_hot_is_view = False
        self._reopen(rows)

    def _reopen(self, rows: DataFrame) -> None:
        """A new cold tier, and the window at its least bucket; the hot tier is at first a part of it that is not copied."""
        ahead = self._ahead()
        fresh, found = cut_measured(rows, self.columns, least=F.min(ahead), most=F.max(ahead), waiting=F.count("bucket"), rows=F.count(F.lit(1)))
        self._retire(None if self.cur_hot_is_view else self.hot)
        self._retire(self.cold)
        self.low, self.refills = found["least"], self.refills + 1
        self.seen = {"least": found["least"], "open": None, "rows": found["rows"]}
        self.all_rows = found["rows"]
        # Rows of less than one part are read at once in any case, so they are not split.
        whole = found["least"] is None or found["most"] < found["least"] + self.open_buckets or found["rows"] <= TIER_ROWS
        self.cold, self.hot, self.cur_hot_is_view = (None, fresh, False) if whole else (fresh, fresh.filter(self._open()), True)

    def _write(self, rows: DataFrame, **measures: Column) -> None:
        view = self.cur_hot_is_view
        if view:
            before, self.hot = self.hot, None
        super()._write(rows, **measures)
        self.cur_hot_is_view = False

    def _open(self) -> Column:
        if self.low is None:
            return F.lit(False)
        ahead = self._ahead() - F.lit(self.low)
        return F.col("bucket").isNotNull() & (ahead >= 0) & (ahead < self.open_buckets)

    def slot(self, bucket: Column) -> Column:
        if self.low is None:
            return F.lit(OVERFLOW).cast("long")
        ahead = bucket * self.sign - F.lit(self.low)
        return F.when((ahead >= 0) & (ahead < self.open_buckets), ahead).otherwise(OVERFLOW).cast("long")

    def _physical(self, prev: Column, dest: Column) -> Column:
        return (dest["slot"] != OVERFLOW) | prev.isNull() | (self.slot(prev) != OVERFLOW)

    def _both(self, touches: DataFrame | None) -> DataFrame:
        """The cold rows, with what the hot ones and the touches say of their ids: two hash tables in place, one pass."""
        hot = self.hot.select("id", F.lit(True).alias("_hot"), *(F.col(c).alias(f"_hot_{c}") for c in self.columns[1:]))
        rows = self.cold.join(hot.hint("shuffle_hash"), "id", "left")
        more = []
        if touches is not None:
            rows = rows.join(touches.withColumn("_hit", F.lit(True)).hint("shuffle_hash"), "id", "left")
            more = [c for c in touches.columns if c != "id"]
        now = [F.when(F.col("_hot"), F.col(f"_hot_{c}")).otherwise(F.col(c)).alias(c) for c in self.columns[1:]]
        hit = F.coalesce("_hit", F.lit(False)) if touches is not None else F.lit(False)
        return rows.select("id", *now, F.coalesce("_hot", F.lit(False)).alias("_hot"), hit.alias("_hit"), *more)

    def _merged(self, touches: DataFrame | None) -> DataFrame:
        if self.cold is None or touches is None:
            return super()._merged(touches)
        return self._both(touches).filter("_hot OR _hit")

    def _read(self) -> int:
        return 2 * self.seen["rows"] + (self.all_rows if self.cold is not None else 0)

    def rows(self) -> DataFrame:
        self._settle()
        return self.hot if self.cold is None else self._both(None).select(*self.columns)

    def _refill(self) -> bool:
        if self.cold is None:
            if not self._waits():
                return False
            self._reopen(self.hot)
        else:
            self._reopen(self._both(None).select(*self.columns))
        return self.low is not None

    def _waits(self) -> bool:
        """Without a cold tier all rows are hot; ids may have moved out of the window."""
        return bool(self.hot.filter("bucket IS NOT NULL").head(1))

    def next_bucket(self) -> tuple[int | None, VertexSubset]:
        self._settle()
        idle = self.seen["rows"] - (self.seen["open"] or 0)
        if self.cold is not None and self.seen["least"] is not None and self.seen["open"] is not None and idle > max(self.all_rows // 4, self.seen["open"]):
            # Most hot rows are done with: fold them into the cold tier.
            low, least = self.low, self.seen["least"]
            self._reopen(self._both(None).select(*self.columns))
            self.low, self.seen["least"], self.refills = low, least, self.refills - 1
            if self.cold is not None:
                self.hot = self.cold.filter(self._open())
        return super().next_bucket()


class LoggedBuckets(Buckets):
    """The rows, and besides a log of ids by bucket: each open bucket is a directory to which moved ids are appended.

    Taking a bucket out reads its directory alone and drops what has moved on since (lazy deletion); then the directory
    goes. Ids beyond the open buckets are in no directory until these are used up. When the log holds more than twice the
    ids that are in it, it is written anew. ``place`` is how updates reach the directories: ``histogram`` writes them from where
    they are, ``semisort`` deals them by bucket first.
    """

    def __init__(self, state: DataFrame, bucket: Column, order: Order = Order.INCREASING, open_buckets: int = OPEN_BUCKETS, place: str = "histogram"):
        self.open_buckets, self.low, self.place = open_buckets, None, place
        self.sizes: dict[int, int] = {}
        self.version, self.compactions = 0, 0
        state = state.withColumn("_ver", F.lit(0).cast("long"))
        self.log = f"{shared_root(state.sparkSession)}/bucket-log-{uuid.uuid4().hex}"
        super().__init__(state, bucket, order)
        self._reopen()

    def _window(self, bucket: Column) -> Column:
        ahead = bucket * self.sign - F.lit(self.low)
        return bucket.isNotNull() & (ahead >= 0) & (ahead < self.open_buckets)

    def _reopen(self) -> bool:
        delete(self.spark, self.log)
        self.sizes = {}
        self.low = self.seen["least"]
        if self.low is None:
            return False
        self._append(self.hot.filter(self._window(F.col("bucket"))))
        return True

    def _append(self, rows: DataFrame) -> None:
        rows = rows.select("id", F.col("_ver").alias("ver"), F.col("bucket").alias("slot"))
        counts = rows.groupBy("slot").agg(F.count(F.lit(1)).alias("n")).collect()  # at most open_buckets rows
        if not counts:
            return
        if self.place == "semisort":
            most = max(r.n for r in counts)
            rows = rows.repartition(self.parts, "slot", F.pmod(F.xxhash64("id"), F.lit(-(-most // RUN_ROWS))))
        rows.write.mode("append").partitionBy("slot").parquet(self.log)
        for r in counts:
            self.sizes[r.slot] = self.sizes.get(r.slot, 0) + r.n

    def _round(self, touches, to, sets=None, settle=None, looks=None, edges_read=0, count=False) -> dict:
        self.version += 1
        if touches is not None:
            # A row that moves gets the number of the round.
            sets = dict(sets or {}) | {"_ver": F.when(F.col("_dest").isNotNull(), F.lit(self.version)).otherwise(F.col("_ver"))}
        found = super()._round(touches, to, sets, settle, looks, edges_read, count)
        if found["moved"]:
            self._append(self.hot.filter((F.col("_ver") == self.version) & self._window(F.col("bucket"))))
        held = sum(self.sizes.values())
        if held > 2 * max(self.seen["open"], 1) and held > 1000:
            self.compactions += 1
            low = self.low
            delete(self.spark, self.log)
            self.sizes = {}
            self._append(self.hot.filter(self._window(F.col("bucket"))))
            self.low = low
        return found

    def next_bucket(self) -> tuple[int | None, VertexSubset]:
        self._settle()
        self.calls["next"] += 1
        while True:
            if not self.sizes and not self._reopen():
                return None, VertexSubset(self.hot.filter("false"))
            slot = min(self.sizes, key=lambda b: b * self.sign)
            del self.sizes[slot]
            live = cut(self._live(slot))
            delete(self.spark, f"{self.log}/slot={slot}")
            if live.head(1):
                self.cur, self.first, self.out, self.size = slot, slot, True, None
                return slot, VertexSubset(live)

    def _live(self, slot: int) -> DataFrame:
        written = self.spark.read.schema("id long, ver long, slot long").parquet(self.log).filter(F.col("slot") == slot).select("id", F.col("ver").alias("_ver"))
        return self.hot.filter(F.col("bucket") == slot).join(written.distinct().hint("shuffle_hash"), ["id", "_ver"], "left_semi")


class MappedBuckets(Buckets):
    """Exact buckets without a destination call: the structure keeps its own table of where every id is, and reads and writes it besides."""

    def _start(self, rows: DataFrame) -> None:
        self.map: DataFrame | None = None
        super()._start(rows)

    def _write(self, rows: DataFrame, **measures: Column) -> None:
        super()._write(rows, **measures)
        before, self.map = self.map, cut(self.hot.select("id", F.col("bucket").alias("_at")))
        self._retire(before)

    def _retire(self, version: DataFrame | None) -> None:
        if version is not None:
            self.older.append(version)
        while len(self.older) > 2:
            drop_cut(self.older.pop(0))

    def _merged(self, touches: DataFrame | None) -> DataFrame:
        rows = super()._merged(touches)
        if touches is None:
            return rows
        return rows.drop("bucket").join(self.map.withColumnRenamed("_at", "bucket").hint("shuffle_hash"), "id", "left")

    def _read(self) -> int:
        return 3 * self.seen["rows"]

    def update_next(self, moves: DataFrame) -> int:
        """Apply ``moves(id, next)``."""
        return self._round(moves.select("id", F.col("next").alias("_to")).repartition(self.parts, "id"), F.col("_to"))["moved"]


def make_buckets(state: DataFrame, bucket: Column, order: Order = Order.INCREASING, open_buckets: int = OPEN_BUCKETS, impl: str = "windowed") -> Buckets:
    """Buckets of ``state(id, ...)``, whose other columns are carried. ``impl``: exact, logged, semisorted (logged, dealt by bucket), windowed or mapped.

    Rounds need steady partitioning, so make and use them within ``steady_partitioning``.
    """
    if impl == "windowed":
        return WindowedBuckets(state, bucket, order, open_buckets)
    if impl in ("logged", "semisorted"):
        return LoggedBuckets(state, bucket, order, open_buckets, "semisort" if impl == "semisorted" else "histogram")
    return {"exact": Buckets, "mapped": MappedBuckets}[impl](state, bucket, order)


def place_semisort(moves: DataFrame) -> DataFrame:
    """``id, slot, position``: updates dealt by slot, where each slot's run begins after those before it; a slot of more than
    RUN_ROWS updates is several runs in several tasks."""
    ways = moves.groupBy("slot").agg(F.ceil(F.count(F.lit(1)) / RUN_ROWS).alias("ways"))
    width = ways.agg(F.max("ways")).first()[0] or 1
    # Slots have one run each unless one of them is too full for that.
    run = F.pmod(F.xxhash64("id"), F.lit(width)) if width > 1 else F.lit(0).cast("long")
    dealt = moves.select("id", "slot").withColumn("run", run).repartition(partitions(moves.sparkSession), "slot", "run")
    sizes = dealt.groupBy("slot", "run").agg(F.count(F.lit(1)).alias("n"))
    starts = exclusive_scan(sizes, "n", ["slot", "run"], out="start").select("slot", "run", "start")
    rank = F.row_number().over(Window.partitionBy("slot", "run").orderBy("id")) - 1
    return dealt.withColumn("rank", rank).join(starts, ["slot", "run"]).select("id", "slot", (F.col("start") + F.col("rank")).alias("position"))


def place_histogram(moves: DataFrame, block: int = BLOCK) -> DataFrame:
    """The same without moving the updates.

    Every task goes through its updates in blocks, counts each block's slots and numbers the updates of a slot by the
    counts of the blocks before. What is scanned is one row a slot and task, and every task gets these bases by
    broadcast, if they are as few as buckets make them; no update is shuffled.
    """

    def rank(batches):
        done, counts = 0, {}
        for b in batches:
            ids, slots = b.column(0).to_numpy(), b.column(1).to_numpy()
            at = 0
            while at < len(ids):
                size = min(block - done % block, len(ids) - at)
                values, where, sizes = np.unique(slots[at : at + size], return_inverse=True, return_counts=True)
                order = np.argsort(where, kind="stable")
                ranks = np.empty(size, np.int64)
                ranks[order] = np.arange(size) - np.repeat(np.cumsum(sizes) - sizes, sizes)
                base = np.array([counts.get(s, 0) for s in values.tolist()], np.int64)
                ranks += base[where]
                counts.update(zip(values.tolist(), (base + sizes).tolist(), strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(ids[at : at + size]), pa.array(slots[at : at + size]), pa.array(ranks)], names=["id", "slot", "rank"])
                at += size
                done += size

    ranked = moves.select(F.col("id").cast("long").alias("id"), F.col("slot").cast("long").alias("slot")).mapInArrow(rank, "id long, slot long, rank long")
    ranked = cut(ranked.withColumn("part", F.spark_partition_id()))
    sizes = ranked.groupBy("slot", "part").agg(F.count(F.lit(1)).alias("n"))
    bases = exclusive_scan(sizes, "n", ["slot", "part"], out="base").select("slot", "part", "base")
    few = bases.count() <= BROADCAST_ROWS
    return ranked.join(F.broadcast(bases) if few else bases, ["slot", "part"]).select("id", "slot", (F.col("base") + F.col("rank")).alias("position"))


def start_bucket(i: Column, buckets: int) -> Column:
    return pair_hash(i, F.lit(97)) % buckets


def neighbour(i: Column, j: Column, n: int) -> Column:
    return pair_hash(i, j) % n


def microbenchmark(spark: SparkSession, n: int, buckets: int, degree: int = 8, impl: str = "windowed", open_buckets: int = OPEN_BUCKETS, order: Order = Order.INCREASING) -> Run:
    """Trace ``step, bucket, id``: every id taken out touches ``degree`` ids, whose buckets fall to half, no lower than the current one.

    Ids whose bucket is not above the current one go nowhere, so none returns
    that was taken out. Buckets are judged as they stand when a round begins.
    With DECREASING the mirrored buckets are used and the trace is mirrored.
    """
    if impl == "sequential":
        return _sequential_microbenchmark(spark, n, buckets, degree)
    slots = F.explode(F.sequence(F.lit(0), F.lit(degree - 1)))

    def touch(front: DataFrame, size: int | None) -> tuple[DataFrame, int]:
        return front.select("id", slots.alias("j")).select(neighbour(F.col("id"), F.col("j"), n).alias("id")).distinct(), 0

    with steady_partitioning(spark, n * degree):
        return _halving(spark.range(n), touch, buckets, impl, open_buckets, order)


def microbenchmark_on(graph: Graph, buckets: int, impl: str = "windowed", open_buckets: int = OPEN_BUCKETS, order: Order = Order.INCREASING) -> Run:
    """The same trace over a given graph: an id taken out touches its neighbours there."""
    if impl == "sequential":
        return _sequential_on(graph, buckets)

    with graph.steady(), EdgeStore(graph.edges.select("src", "dst")) as store:

        def touch(front: DataFrame, size: int | None) -> tuple[DataFrame, int]:
            edges, read = store.out_of(front, size)
            return edges.select(F.col("dst").alias("id")).distinct(), read

        return _halving(graph.vertices, touch, buckets, impl, open_buckets, order)


def _halving(ids: DataFrame, touch: Callable[[DataFrame, int | None], tuple[DataFrame, int]], buckets: int, impl: str, open_buckets: int, order: Order) -> Run:
    """The rounds of the microbenchmark; ``touch`` gives the distinct ids that a front touches, and the edges read for them."""
    sign, top = order.value, buckets - 1
    mirror = (lambda c: c) if order is Order.INCREASING else (lambda c: F.lit(top) - c)
    none = F.lit(None).cast("long")
    ids = ids.select("id", none.alias("step"), none.alias("bucket_taken"))
    b = make_buckets(ids, mirror(start_bucket(F.col("id"), buckets)), order, open_buckets, impl)
    step = 0
    while True:
        cur, taken = b.next_bucket()
        if cur is None:
            break
        step += 1
        touched, read = touch(taken.df, b.size)
        low = cur if sign > 0 else top - cur
        level = mirror(F.col("bucket"))
        halved = mirror(F.greatest(F.lit(low), F.floor(level / 2)).cast("long"))
        b.revise(touched, F.when(level > low, halved), settle={"step": F.lit(step).cast("long"), "bucket_taken": F.lit(cur).cast("long")}, edges_read=read)
    return Run(b.rows().filter("step IS NOT NULL").select("step", F.col("bucket_taken").alias("bucket"), "id"), b.ledger)


def _sequential_on(graph: Graph, buckets: int) -> Run:
    """One task, lists with lazy deletion; edges lie on its disk."""

    def kernel(g: DiskCsr) -> tuple[np.ndarray, ...]:
        d = (((g.ids * FIRST + 97 * SECOND + PLUS) % PRIME * AGAIN) % PRIME % buckets).tolist()
        b, out, step = SequentialBuckets(dict(enumerate(d))), [], 0
        while True:
            cur, taken = b.next_bucket()
            if cur is None:
                break
            step += 1
            out += [(step, cur, i) for i in taken]
            touched = np.zeros(len(g), bool)
            for i in taken:
                touched[g.out_of(i)[0]] = True
            moves = []
            for v in np.flatnonzero(touched).tolist():
                if d[v] > cur:
                    d[v], was = max(cur, d[v] // 2), d[v]
                    moves.append((v, b.dest(v, d[v]) if d[v] != was else None))
            b.update(moves)
            for i in taken:
                d[i] = -1
        steps, taken, at = np.array(out, np.int64).reshape(-1, 3).T
        return steps, taken, g.ids[at]

    schema = pa.schema([(c, pa.int64()) for c in ("step", "bucket", "id")])
    return Run(over_sources(graph.vertices, graph.edges, kernel, schema), Ledger())


def _sequential_microbenchmark(spark: SparkSession, n: int, buckets: int, degree: int) -> Run:
    ids = spark.range(n).select("id", start_bucket(F.col("id"), buckets).alias("d"))
    for j in range(degree):
        ids = ids.withColumn(f"n{j}", neighbour(F.col("id"), F.lit(j), n))

    def kernel(rows: pd.DataFrame) -> pd.DataFrame:
        d = dict(zip(rows.id.tolist(), rows.d.tolist(), strict=True))
        near = dict(zip(rows.id.tolist(), rows[[f"n{j}" for j in range(degree)]].to_numpy().tolist(), strict=True))
        b, out, step = SequentialBuckets(d), [], 0
        while True:
            cur, taken = b.next_bucket()
            if cur is None:
                return pd.DataFrame(out, columns=["step", "bucket", "id"])
            step += 1
            out += [(step, cur, i) for i in taken]
            moves = []
            for v in sorted({v for i in taken for v in near[i]}):
                if d[v] > cur:
                    to = max(cur, d[v] // 2)
                    moves.append((v, b.dest(v, to)))
                    d[v] = to
            b.update(moves)
            for i in taken:
                d[i] = -1

    return Run(in_one_task(ids, kernel, "step long, bucket long, id long"), Ledger())
