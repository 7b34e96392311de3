"""Hashes of words and word n-grams of many texts at once, with numpy."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

U = np.uint64
_draw = np.random.Generator(np.random.PCG64(20240229))
_BYTE = _draw.integers(1, 2**63, 256, dtype=U) * U(2) + U(1)
_LOWER = np.arange(256)
_LOWER[65:91] += 32
_BYTE_LOWER = _BYTE[_LOWER]
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
# All of ASCII but letters and digits, for words without punctuation.
_BREAK = np.zeros(256, bool)
_BREAK[:128] = [not chr(b).isalnum() for b in range(128)]
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 2**64)
_PLACE = _draw.integers(1, 2**63, 64, dtype=U) * U(2) + U(1)
_powers: list[np.ndarray] = [np.ones(1, U), np.ones(1, U)]
#: Bytes of text that are hashed together, unless one text alone is longer.
CHUNK = 1 << 20


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _power_tables(n: int) -> list[np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, CHUNK * 2)
        for k, base in enumerate((_BASE, _INVERSE)):
            steps = np.full(size, base, U)
            steps[0] = 1
            _powers[k] = np.multiply.accumulate(steps)
    return _powers


def word_hashes(texts: list[bytes], lower: bool = False, bare: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, bytes]:
    """Hash, start and end of every word, the first word of every text (and one end), and the joined bytes."""
    joined = b"\n".join(texts) + b"\n"
    raw = np.frombuffer(joined, np.uint8)
    forward, back = _power_tables(len(raw) + 1)
    filled = ~(_BREAK if bare else _SPACE)[raw]
    change = np.flatnonzero(np.diff(np.r_[False, filled].view(np.int8)))
    starts, ends = change[::2], change[1::2]
    sums = np.zeros(len(raw) + 1, U)
    np.cumsum((_BYTE_LOWER if lower else _BYTE)[raw] * forward[: len(raw)], out=sums[1:])
    hashes = mix((sums[ends] - sums[starts]) * back[starts] + (ends - starts).astype(U) * U(0xD6E8FEB86659FD93))
    sizes = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
    first = np.searchsorted(starts, np.r_[0, np.cumsum(sizes)])
    return hashes, starts, ends, first, joined


def ngrams(hashes: np.ndarray, n: int) -> np.ndarray:
    """A hash of each run of n words."""
    if len(hashes) < n:
        return np.zeros(0, U)
    size = len(hashes) - n + 1
    total = np.full(size, n, U)
    for k in range(n):
        total += hashes[k : k + size] * _PLACE[k]
    return mix(total)


def chunks(ids: list, texts: list[bytes]) -> Iterator[tuple[list, list[bytes]]]:
    """Pieces of about CHUNK bytes."""
    at, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t) + 1
        if size >= CHUNK:
            yield ids[at : i + 1], texts[at : i + 1]
            at, size = i + 1, 0
    if at < len(texts):
        yield ids[at:], texts[at:]
