"""Places and helpers that the operators of this subpackage share."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, and a run of anything else (a word).
SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"
DOCUMENT_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share.

    The cluster names it in ``spark.checkpoint.dir``; a local session without one
    gets a temporary folder of its own, any other must name one.
    """
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.getCheckpointDir():
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="tierflow-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


#: Rows of an Arrow batch while tables are stored: long texts come in batches of a bounded size.
BATCH_ROWS = 500


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Fewer rows in a batch between the JVM and Python for what runs inside."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(BATCH_ROWS))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def bound_batches(spark: SparkSession) -> None:
    """The same from now on in this session, for tables that are computed only when the caller asks."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


class Scratch:
    """Tables of one run, written to the shared folder so that lost executors cost no recomputation."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.path = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"
        self.names: list[str] = []

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Write ``df`` once and return it as read back."""
        where = f"{self.path}/{name}"
        self.names.append(name)
        with small_batches(self.spark):
            df.write.option("compression", "zstd").parquet(where)
        return self.spark.read.schema(df.schema).parquet(where)

    def drop_all_but(self, *names: str) -> None:
        """Delete what the result no longer reads."""
        for name in set(self.names) - set(names):
            self.drop(name)
        self.names = list(names)

    def drop(self, name: str = "") -> None:
        """Delete one table, or all of them, once nothing reads it any more."""
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}" if name else self.path)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def arrays(df: DataFrame) -> dict[str, np.ndarray]:
    """The columns of a table of bounded size, without a Python object for each row."""
    with small_batches(df.sparkSession):
        table = df.toArrow()
    return {c: table.column(c).to_numpy() for c in table.column_names}


def slices(batches: Iterator[pa.RecordBatch], rows: int = 500) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches, for work that needs far more memory than its input."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def fold(doc_id: str = "doc_id", folds: int = 5) -> Column:
    """crc32 of the id as text, modulo ``folds``."""
    return F.crc32(F.col(doc_id).cast("string")) % F.lit(folds)


def lower_ascii(text: Column) -> Column:
    """Lower-case A-Z and nothing else."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


#: A group with more than this share of all rows is joined by broadcast; there are fewer than 1 / HOT_SHARE of them.
HOT_SHARE = 1 / 2000


def join_groups(rows: DataFrame, groups: DataFrame, key: str, size: str) -> DataFrame:
    """``rows`` joined to their groups (a row a key; ``size`` has the number of rows), however large one is.

    Both sides should be stored tables. Large groups are few by their share and
    go to the rows by broadcast, so none of them is gathered in one task.
    """
    total = groups.agg(F.sum(size)).first()[0] or 0
    is_hot = F.col(size) > F.lit(max(1000, int(total * HOT_SHARE)))
    width = partitions(rows.sparkSession)
    held = [c for c in groups.columns if c != key]
    marked = rows.join(F.broadcast(groups.filter(is_hot).withColumn("_hot", F.lit(True))), key, "left")
    rest = marked.filter("_hot IS NULL").select(rows.columns).repartition(width, key).join(groups.filter(~is_hot), key)
    return marked.filter("_hot").select(*rows.columns, *held).unionByName(rest.select(*rows.columns, *held))


def smallest_labels(links: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """``node, label`` for every end of ``links(a, b)``: the smallest node that links lead to.

    Rounds of two steps, each a regrouping of the links around smaller nodes: the larger neighbours of a
    node move to its smallest one, then the smaller ones do. Every round is stored in the shared folder.
    """

    def around(edges: DataFrame, step: str) -> DataFrame:
        least = edges.groupBy("u").agg(F.min("v").alias("m"))
        return edges.join(scratch.keep(least, f"{name}-{step}-least"), "u")

    edges = scratch.keep(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct(), f"{name}-0")
    state, k = None, 0
    while True:
        k += 1
        both = scratch.keep(edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))), f"{name}-{k}-both")
        large = around(both, f"{k}l").filter("v > u").select(F.col("v").alias("u"), F.least("m", "u").alias("v"))
        large = scratch.keep(large.filter("u <> v").distinct(), f"{name}-{k}-large")
        near = around(large, f"{k}s")
        small = near.select("u", F.col("m").alias("v")).unionByName(near.filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")))
        edges = scratch.keep(small.filter("u <> v").distinct(), f"{name}-{k}")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        for old in ("both", "large", "l-least", "s-least"):
            scratch.drop(f"{name}-{k}-{old}" if old in ("both", "large") else f"{name}-{k}{old}")
        if now == state:
            break
        state = now
    return edges.groupBy("u").agg(F.min("v").alias("label")).select(F.col("u").alias("node"), "label")


#: Bits of the filter of ids. It only spares a shuffle of rows that a join would drop, so its size needs no growth.
FILTER_BITS = 23


def maybe_in(ids: DataFrame, column: str) -> Callable[[Column], Column]:
    """A predicate on a column of ids: false only for ids that ``ids`` lacks. At most 2 ** (FILTER_BITS - 6) words reach the driver."""
    spots = ids.select(F.explode(F.array(F.xxhash64(column), F.xxhash64(column, F.lit(1)))).alias("h")).select((F.col("h").bitwiseAND((1 << FILTER_BITS) - 1)).alias("h"))
    words = spots.groupBy(F.shiftright("h", 6).alias("w")).agg(F.expr("bit_or(shiftleft(1L, cast(h & 63 AS int)))").alias("b")).collect()
    table = np.zeros(1 << (FILTER_BITS - 6), np.int64)
    for w, b in words:
        table[w] = b
    table = table.view(np.uint64)

    @F.pandas_udf("boolean")
    def test(h1: pd.Series, h2: pd.Series) -> pd.Series:
        found = np.ones(len(h1), bool)
        for h in (h1, h2):
            at = h.to_numpy() & ((1 << FILTER_BITS) - 1)
            found &= (table[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1) > 0
        return pd.Series(found)

    return lambda col: test(F.xxhash64(col), F.xxhash64(col, F.lit(1)))


def recurring_keys(rows: DataFrame, key: str, flag: str, alone: bool) -> DataFrame:
    """The rows whose key has at least two rows and one with ``flag``; with ``alone`` those with either.

    Rows of a key come sorted, those with the flag first, so a key of any size streams through and one
    row at most is held back. Columns are integers, but for the boolean ``flag``.
    """
    names = rows.columns
    at_key, at_flag = names.index(key), names.index(flag)

    def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, good_so_far, held = None, False, None
        for b in batches:
            if not b.num_rows:
                continue
            cols = [b.column(k).to_numpy(zero_copy_only=False) for k in range(len(names))]
            if held:
                cols = [np.concatenate(pair) for pair in zip(held, cols, strict=True)]
            keys, flags = cols[at_key], cols[at_flag]
            edge = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
            size = np.diff(np.r_[edge, len(keys)])
            good = (size >= 2) | flags[edge] if alone else (size >= 2) & flags[edge]
            goes_on = held is None and keys[0] == last
            if goes_on:
                good[0] = good_so_far
            waits = size[-1] == 1 and not good[-1] and (alone or bool(flags[-1])) and not (goes_on and len(edge) == 1)
            held = [c[-1:] for c in cols] if waits else None
            last, good_so_far = keys[-1], bool(good[-1])
            take = np.repeat(good, size)
            if take.any():
                yield pa.RecordBatch.from_arrays([pa.array(c[take]) for c in cols], names=names)

    dealt = rows.repartition(partitions(rows.sparkSession), key).sortWithinPartitions(key, F.desc(flag))
    return dealt.mapInArrow(runs, rows.schema)
