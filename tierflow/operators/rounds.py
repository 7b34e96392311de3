"""What multi-round methods record of themselves."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

LEDGER = "round long, bucket long, extracted long, moved long, edges long, vertices_scanned long, edges_scanned long, written long, ms long"
COLUMNS = [c.split()[0] for c in LEDGER.split(", ")]


@dataclass
class Ledger:
    """A row for each round: the bucket, ids taken out, ids physically moved, edges out of those taken; then what the
    plans really did: rows of state and of edges that they read, rows of state that they wrote, and the time."""

    rows: list[tuple] = field(default_factory=list)
    began: float = field(default_factory=time.time)

    def add(self, bucket, extracted=0, moved=0, edges=0, scanned=0, edges_scanned=0, written=0) -> None:
        now = time.time()
        counts = (int(x or 0) for x in (extracted, moved, edges, scanned, edges_scanned, written))
        self.rows.append((len(self.rows) + 1, None if bucket is None else int(bucket), *counts, int(1000 * (now - self.began))))
        self.began = now

    def amend(self, **more: int) -> None:
        """Add counts to the last row."""
        if self.rows:
            row = dict(zip(COLUMNS, self.rows[-1], strict=True))
            for name, n in more.items():
                row[name] += int(n or 0)
            self.rows[-1] = tuple(row[c] for c in COLUMNS)

    def split(self, steps: list[tuple[int, int, int]]) -> None:
        """The last row was one job of several rounds, ``(bucket, extracted, edges)`` of each: a row for each, what the plans did in the first."""
        whole = dict(zip(COLUMNS, self.rows.pop(), strict=True))
        for bucket, extracted, edges in steps:
            row = dict.fromkeys(COLUMNS, 0) | whole | {"round": len(self.rows) + 1, "bucket": bucket, "extracted": extracted, "edges": edges}
            self.rows.append(tuple(row[c] for c in COLUMNS))
            whole = {}

    def total(self, column: str) -> int:
        at = COLUMNS.index(column)
        return sum(r[at] for r in self.rows)

    @property
    def rounds(self) -> int:
        return len(self.rows)

    def df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, LEDGER)


@dataclass(frozen=True)
class Run:
    """The rows that a method found, and its ledger."""

    df: DataFrame
    ledger: Ledger
