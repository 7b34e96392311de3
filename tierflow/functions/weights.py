"""Deterministic edge weights and hashes, alike in any engine with 64-bit integers."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

# Multipliers of a linear congruential hash modulo the prime 2^31 - 1.
PRIME, FIRST, SECOND, PLUS, AGAIN = 2147483647, 48271, 69621, 12345, 16807
HEAVY = 100_000


def pair_hash(a: Column | str, b: Column | str) -> Column:
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return ((a.cast("long") * FIRST + b.cast("long") * SECOND + PLUS) % PRIME * AGAIN) % PRIME


def symmetric_weight(src: str, dst: str, bound: int) -> Column:
    """1 to ``bound`` - 1, the same in both directions of an edge."""
    return F.lit(1).cast("long") + pair_hash(F.least(src, dst), F.greatest(src, dst)) % (bound - 1)


def log_bound(n: int) -> int:
    return max(2, math.floor(math.log2(n))) if n > 1 else 2


def pair_hash_sql(a: str, b: str) -> str:
    return f"((({a})::BIGINT * {FIRST} + ({b})::BIGINT * {SECOND} + {PLUS}) % {PRIME} * {AGAIN}) % {PRIME}"
