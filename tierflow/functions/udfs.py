"""Python functions for SQL and DataFrames, vectorised, and table functions of the methods."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierflow.functions.weights import AGAIN, FIRST, PLUS, PRIME, SECOND
from tierflow.operators.kernels import Csr, peel


@F.pandas_udf(T.LongType())
def bucket_of(value: pd.Series, width: pd.Series) -> pd.Series:
    """The bucket of a distance."""
    return (value // width).astype("int64")


@F.pandas_udf(T.LongType())
def h_index(values: pd.Series) -> int:
    """The largest h such that h of the values are h at least; an aggregate."""
    ranked = np.sort(values.to_numpy())[::-1]
    return int((ranked >= np.arange(1, len(ranked) + 1)).sum())


@F.udtf(returnType=T.StructType([T.StructField("slot", T.IntegerType()), T.StructField("neighbour", T.LongType())]))
class RandomNeighbours:
    """``random_neighbours(id, degree, n)``: hashed neighbours of an id below n."""

    def eval(self, i: int, degree: int, n: int):
        for j in range(degree):
            yield j, ((i * FIRST + j * SECOND + PLUS) % PRIME * AGAIN) % PRIME % n


@F.udtf(returnType=T.StructType([T.StructField("id", T.LongType()), T.StructField("core", T.LongType())]))
class CoreTable:
    """``core_table(TABLE(edges) WITH SINGLE PARTITION)``: cores of an undirected graph that is small enough for one task."""

    def __init__(self):
        self.src, self.dst = [], []

    def eval(self, row):
        self.src.append(row["src"])
        self.dst.append(row["dst"])

    def terminate(self):
        graph = Csr(np.zeros(0, np.int64), np.array(self.src, np.int64), np.array(self.dst, np.int64))
        core, _ = peel(graph, np.diff(graph.start))
        yield from zip(graph.ids.tolist(), core.tolist(), strict=True)


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udf.register("bucket_of", bucket_of)
    spark.udf.register("h_index", h_index)
    spark.udtf.register("core_table", CoreTable)
    spark.udtf.register("random_neighbours", RandomNeighbours)
