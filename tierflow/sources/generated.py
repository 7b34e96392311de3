"""A data source of hashed random neighbours: the microbenchmark's graph at any size, made where it is read."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from tierflow.functions.weights import AGAIN, FIRST, PLUS, PRIME, SECOND
from tierflow.plans.storage import partitions

#: Rows of one batch that a reader gives.
BATCH_ROWS = 1 << 16


def neighbours_of(ids: np.ndarray, slots: np.ndarray, n: int) -> pa.RecordBatch:
    """``src, slot, dst`` of some ids."""
    src, slot = np.repeat(ids, len(slots)), np.tile(slots, len(ids))
    dst = (src * FIRST + slot * SECOND + PLUS) % PRIME * AGAIN % PRIME % n
    return pa.RecordBatch.from_arrays([pa.array(src), pa.array(slot), pa.array(dst)], names=["src", "slot", "dst"])


class IdRange(InputPartition):
    """Ids from ``first`` up to ``last``, which is not one of them."""

    def __init__(self, first: int, last: int):
        super().__init__((first, last))


class NeighbourReader(DataSourceReader):
    def __init__(self, n: int, degree: int, parts: int):
        if n < 0 or degree < 0 or parts < 1:
            raise ValueError("n and degree must not be negative, and there is one part at least")
        self.n, self.degree, self.parts = n, degree, parts

    def partitions(self) -> list[IdRange]:
        parts = max(1, min(self.parts, self.n))
        ends = [self.n * k // parts for k in range(parts + 1)]
        return [IdRange(a, b) for a, b in zip(ends, ends[1:], strict=False)]

    def read(self, partition: IdRange) -> Iterator[pa.RecordBatch]:
        first, last = partition.value
        step = max(1, BATCH_ROWS // max(self.degree, 1))
        slots = np.arange(self.degree, dtype=np.int64)
        for at in range(first, last, step):
            ids = np.arange(at, min(at + step, last), dtype=np.int64)
            yield neighbours_of(ids, slots, self.n)


class RandomNeighbours(DataSource):
    """Format ``random_neighbours`` with the options ``n``, ``degree`` (8) and ``parts`` (1): ``src, slot, dst``."""

    @classmethod
    def name(cls) -> str:
        return "random_neighbours"

    def schema(self) -> str:
        return "src long, slot long, dst long"

    def reader(self, schema) -> NeighbourReader:
        return NeighbourReader(int(self.options["n"]), int(self.options.get("degree", "8")), int(self.options.get("parts", "1")))


def random_neighbours(spark: SparkSession, n: int, degree: int = 8, parts: int | None = None) -> DataFrame:
    """``src, slot, dst``: ``degree`` hashed neighbours of each id below ``n``; an id may be its own neighbour, or one twice."""
    spark.dataSource.register(RandomNeighbours)
    return spark.read.format("random_neighbours").options(n=n, degree=degree, parts=parts or partitions(spark)).load()


def neighbours_of_table(ids: DataFrame, n: int, degree: int = 8) -> DataFrame:
    """The same for the ids of a given table: ``src, slot, dst`` of every row of ``ids(id)``."""

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slots, step = np.arange(degree, dtype=np.int64), max(1, BATCH_ROWS // max(degree, 1))
        for b in batches:
            rows = b.column(0).to_numpy(zero_copy_only=False)
            for at in range(0, len(rows), step):
                yield neighbours_of(rows[at : at + step], slots, n)

    return ids.select(F.col("id").cast("long")).filter("id IS NOT NULL").mapInArrow(made, "src long, slot long, dst long")
