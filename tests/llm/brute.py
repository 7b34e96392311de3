"""Brute-force versions of the operators, for small fixtures."""

from __future__ import annotations

import hashlib
import math
import re
import zlib
from collections import Counter

WORD = re.compile(r"[^\x20\x09-\x0D]+")
UPPER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(text, lower=False):
    return WORD.findall((text or "").translate(UPPER) if lower else (text or ""))


def shingles(text, n=4):
    w = words(text, lower=True)
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set()


def components(rows, n=4, percent=85):
    sets = {i: shingles(t, n) for i, t in rows}
    label = {i: i for i in sets}

    def top(i):
        while label[i] != i:
            i = label[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = sorted((top(a), top(b)))
                label[y] = x
    return {i: (len(sets[i]), top(i)) for i in ids}


def substring(rows, window=20):
    first = {}
    for i, t in sorted(rows):
        w = words(t)
        for k in range(len(w) - window + 1):
            first.setdefault(tuple(w[k : k + window]), (i, k))
    out = {}
    for i, t in rows:
        w = words(t)
        gone = set()
        for k in range(len(w) - window + 1):
            if first[tuple(w[k : k + window])] < (i, k):
                gone.update(range(k, k + window))
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        out[i] = (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


def base_scores(rows):
    tokens = {i: [*words(t, lower=True), None] for i, t in rows}
    counts = Counter()
    for i, w in tokens.items():
        if zlib.crc32(str(i).encode()) % 5 != 1:
            counts.update(w)
    n, v = sum(counts.values()), len(counts)
    return {i: (len(w), sum(counts[x] > 0 for x in w), n, sum(math.log10((counts[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w)) for i, w in tokens.items()}


def class_scores(rows, of, classes):
    """Scores under the classes ``of`` words (None: the end of a text): every probability counted from the training rows one by one."""
    tokens = {i: [*words(t, lower=True), None] for i, t in rows}
    train = {i: w for i, w in tokens.items() if zlib.crc32(str(i).encode()) % 5 != 1}
    counts = Counter(x for w in train.values() for x in w)
    jumps = Counter((of[a], of[b]) for w in train.values() for a, b in zip([None, *w[:-1]], w, strict=True))
    size, kinds = Counter(), Counter()
    for x, n in counts.items():
        size[of[x]] += n
        kinds[of[x]] += 1
    room = [size[c] + 0.5 * (kinds[c] + 1) for c in range(classes)]
    unknown = max(range(classes), key=lambda c: (kinds[c], -c))

    def class_of(x):
        return of[x] if x in counts else unknown

    def jump(a, b):
        after = [jumps[a, c] for c in range(classes)]
        seen, ways = sum(after), sum(n > 0 for n in after)
        alone = room[b] / sum(room)
        return (seen / (seen + ways)) * (after[b] / seen) + (ways / (seen + ways)) * alone if seen else alone

    return {i: sum(math.log10(jump(class_of(a) if k else of[None], class_of(b)) * (counts[b] + 0.5) / room[class_of(b)]) for k, (a, b) in enumerate(zip([None, *w[:-1]], w, strict=True))) for i, w in tokens.items()}


def kneser_ney(text, symbols, order, discounts):
    """The probability of every symbol after every context of ``order`` - 1 symbols, by the recursive definition."""
    grams = Counter(tuple(text[i : i + order]) for i in range(len(text) - order + 1))
    levels = [grams]
    for _ in range(order - 1):
        lower = Counter()
        for g in levels[-1]:
            lower[g[1:]] += 1
        levels.append(lower)
    off = [discounts(list(level.values())) for level in levels]

    def p(context, s, at):
        if at == len(levels):
            return 1 / symbols
        level = levels[at]
        seen = {g[-1]: n for g, n in level.items() if g[:-1] == context}
        if not seen:
            return p(context[1:], s, at + 1)
        mass = sum(seen.values())
        lent = sum(off[at][min(n, 3)] for n in seen.values()) / mass
        own = (seen[s] - off[at][min(seen[s], 3)]) / mass if s in seen else 0.0
        return own + lent * p(context[1:], s, at + 1)

    return p
