"""What a plan does, read from its explanation."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> Counter:
    """How often each physical operator stands in the plan."""
    found: Counter = Counter()
    for line in plan_text(df).splitlines():
        m = re.match(r"[\s:+\-*|]*(?:\(\d+\) )?([A-Za-z]+)", line)
        if m:
            found[m[1]] += 1
    return found


def exchanges(df: DataFrame) -> int:
    """Shuffles; broadcasts don't count."""
    return len(re.findall(r"\bExchange (?:hash|range|Single|RoundRobin|rebalance)", plan_text(df)))


def pushed_filters(df: DataFrame) -> str:
    m = re.search(r"PushedFilters: (\[[^\]]*\])", plan_text(df))
    return m[1] if m else ""


def read_columns(df: DataFrame) -> list[str]:
    m = re.search(r"ReadSchema: struct<([^>]*)>", plan_text(df))
    return [part.split(":")[0] for part in m[1].split(",")] if m and m[1] else []
