"""Cost and accuracy measures, from ledgers and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tierflow.operators.rounds import Ledger


def work_and_depth(ledger: Ledger) -> dict[str, int]:
    """Operations counted, and rounds one after the other."""
    return {"work": ledger.total("edges") + ledger.total("extracted") + ledger.total("moved"), "rounds": ledger.rounds}


def bucket_bound(ledger: Ledger, n: int) -> dict[str, int]:
    """Ids, buckets, updates, and their sum, which bounds the work of a bucket structure."""
    buckets = [r[1] for r in ledger.rows if r[1] is not None]
    top = (max(buckets) - min(0, min(buckets)) + 1) if buckets else 0
    updates = ledger.total("moved")
    return {"n": n, "buckets": top, "next_calls": ledger.rounds, "updates": updates, "bound": n + top + updates}


def throughput(ledger: Ledger) -> float:
    """Ids taken out or really moved a second."""
    ms = ledger.total("ms")
    return 1000 * (ledger.total("extracted") + ledger.total("moved")) / ms if ms else 0.0


def ids_per_round(ledger: Ledger) -> float:
    return (ledger.total("extracted") + ledger.total("moved")) / max(ledger.rounds, 1)


def half_performance(points: list[tuple[float, float]]) -> float:
    """The least ids a round at which half the largest throughput is reached, of points (ids a round, throughput)."""
    most = max(t for _, t in points)
    return min(n for n, t in points if t >= most / 2)


def most_in_one_bucket(ledger: Ledger) -> int:
    """The most rounds that one bucket was taken out in."""
    buckets = [r[1] for r in ledger.rows]
    return max(map(buckets.count, set(buckets)), default=0)


def annulus_bound(farthest: int, delta: int, longest: int) -> int:
    """No more rounds than this many annuli times the most rounds within one."""
    return (farthest // delta + 1) * longest


def as_table(spark: SparkSession, measures: dict[str, float]) -> DataFrame:
    return spark.createDataFrame([(k, float(v)) for k, v in sorted(measures.items())], "measure string, value double")
