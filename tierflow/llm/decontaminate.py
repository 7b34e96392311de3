"""Benchmark decontamination: n-gram seeds, then Smith-Waterman alignment of passages to test items."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import bound_batches, documents
from tierflow.llm.wordhash import U, chunks, ngrams, word_hashes

#: Words of a seed. Of an item with fewer words the whole is the seed.
SEED = 4
#: Alignment: a match adds 1; another word, a missing and an added one take 1 off. A passage is a copy from this share of the item's words on.
THRESHOLD = 0.5
#: Items are worked on in blocks of so many words, one pass over the documents each, so what is broadcast has a bound.
BLOCK_WORDS = 2_000_000


def align(item: np.ndarray, passage: np.ndarray) -> tuple[int, int]:
    """The best local alignment score of two word sequences, and where it ends in ``passage`` (exclusive)."""
    slope = np.arange(len(passage) + 1)
    row = np.zeros(len(passage) + 1, np.int64)
    best, end = 0, 0
    for word in item:
        step = np.zeros_like(row)
        step[1:] = np.maximum(row[:-1] + np.where(passage == word, 1, -1), row[1:] - 1)
        row = np.maximum.accumulate(np.maximum(step, 0) + slope) - slope
        top = int(row.argmax())
        if row[top] > best:
            best, end = int(row[top]), top
    return best, end


def aligned_span(item: np.ndarray, passage: np.ndarray) -> tuple[int, int, int]:
    """Score, start and end of the best local alignment in ``passage``."""
    score, end = align(item, passage)
    _, back = align(item[::-1], passage[:end][::-1])
    return score, end - back, end


class Items:
    """Test items as word hashes, and their seeds, sorted."""

    def __init__(self, rows: list[tuple[int, str]]):
        self.ids = [i for i, _ in rows]
        hashes, _, _, first, _ = word_hashes([t.encode() for _, t in rows], lower=True, bare=True)
        self.words = [hashes[a:b] for a, b in zip(first[:-1], first[1:], strict=True)]
        parts = [ngrams(w, min(SEED, len(w))) if len(w) else w for w in self.words]
        self.short = sorted({len(w) for w in self.words if 0 < len(w) < SEED})
        seeds = np.concatenate(parts) if parts else np.zeros(0, U)
        owner = np.repeat(np.arange(len(parts)), [len(p) for p in parts])
        keep = np.unique(np.stack([seeds, owner.astype(U)]), axis=1) if len(seeds) else np.zeros((2, 0), U)
        self.seeds, self.owner = keep[0], keep[1].astype(np.int64)

    def hits(self, hashes: np.ndarray, first: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """For each text with seeds of items: its number, places of words and the seeds there."""
        distinct = np.unique(self.seeds)
        for n in (*self.short, SEED):
            grams = ngrams(hashes, n)
            if not len(grams) or not len(distinct):
                continue
            at = np.minimum(np.searchsorted(distinct, grams), len(distinct) - 1)
            place = np.flatnonzero(distinct[at] == grams)
            text = np.searchsorted(first, place, side="right") - 1
            inside = place + n <= first[np.minimum(text + 1, len(first) - 1)]
            place, text = place[inside], text[inside]
            if not len(place):
                continue
            edge = np.flatnonzero(np.diff(text, prepend=-1))
            for lo, hi in zip(edge, np.r_[edge[1:], len(place)], strict=True):
                yield int(text[lo]), place[lo:hi] - first[text[lo]], distinct[at[place[lo:hi]]]


def _in_reach(owners: np.ndarray, words: np.ndarray, items: Items, threshold: float) -> Iterator[int]:
    """Items of which so many words are in the text that its alignment can reach the threshold: each match takes a word of its own."""
    if not len(owners):
        return
    sizes = np.array([len(items.words[k]) for k in owners.tolist()])
    there = np.isin(np.concatenate([items.words[k] for k in owners.tolist()]), words)
    most = np.add.reduceat(there.astype(np.int64), np.r_[0, np.cumsum(sizes)[:-1]])
    yield from np.flatnonzero(most >= threshold * sizes).tolist()


def matches_of(words: np.ndarray, places: np.ndarray, seeds: np.ndarray, items: Items, threshold: float) -> Iterator[tuple[int, float, int, int]]:
    """Items that the text copies: item number, share, first and last word of its best passage."""
    lo, hi = np.searchsorted(items.seeds, seeds, "left"), np.searchsorted(items.seeds, seeds, "right")
    each = hi - lo
    owner = items.owner[np.repeat(lo - np.cumsum(each) + each, each) + np.arange(each.sum())]
    pairs = np.unique(np.stack([owner, np.repeat(places, each)]), axis=1)
    owners, edge = np.unique(pairs[0], return_index=True)
    edge = np.r_[edge, pairs.shape[1]]
    for n in _in_reach(owners, words, items, threshold):
        k, at = int(owners[n]), pairs[1, edge[n] : edge[n + 1]]
        item = items.words[k]
        reach = 2 * len(item)
        best = (0, 0, 0)
        for part in np.split(at, np.flatnonzero(np.diff(at) > reach) + 1):
            begin, end = max(0, int(part[0]) - reach), int(part[-1]) + reach + SEED
            if np.isin(item, words[begin:end]).sum() < max(threshold * len(item), best[0] + 1):
                continue
            score, a, b = aligned_span(item, words[begin:end])
            if score > best[0]:
                best = (score, begin + a, begin + b)
        if best[0] >= threshold * len(item):
            yield k, best[0] / len(item), best[1], best[2]


def _blocks(benchmark: DataFrame) -> Iterator[list[tuple[int, str]]]:
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.lower("text").alias("text")).filter("text IS NOT NULL").orderBy("item_id", "text")
    held, size = [], 0
    for r in rows.toLocalIterator():
        held.append((r.item_id, r.text))
        size += len(r.text.split())
        if size > BLOCK_WORDS:
            yield held
            held, size = [], 0
    if held:
        yield held


SCHEMA = "doc_id long, item_id long, score double, first_word long, last_word long"


def contaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``doc_id, item_id, score, first_word, last_word``: each copy of an item of ``benchmark(item_id, text, ...)`` in ``docs(doc_id, text, ...)``.

    ``score`` is the best local alignment over the item's words, 1 for an exact
    copy; letters are lower-cased and ASCII punctuation parts words. Documents and items that are null or without words match
    nothing; repeated rows of either give a row each; other columns are not read. An empty table on
    either side gives no rows.

    The documents are read once for each block of items and never moved. Every seed of an item counts, however many
    documents have it; what saves alignments is an exact bound on their score.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.lower(F.col("text").cast("string")).alias("text")).filter("text IS NOT NULL")
    bound_batches(spark)
    found = spark.createDataFrame([], SCHEMA)
    for block in _blocks(benchmark):
        shared = spark.sparkContext.broadcast(Items(block))
        found = found.unionByName(rows.mapInArrow(_finder(shared, threshold), SCHEMA))
    return found


def _finder(shared, threshold: float):
    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items = shared.value
        for b in batches:
            out = ([], [], [], [], [])
            for ids, texts in chunks(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist()):
                hashes, _, _, first, _ = word_hashes(texts, lower=True, bare=True)
                hits: dict[int, list] = {}
                for t, places, seeds in items.hits(hashes, first):
                    hits.setdefault(t, []).append((places, seeds))
                for t, parts in hits.items():
                    places, seeds = (np.concatenate(x) for x in zip(*parts, strict=True))
                    for k, score, a, z in matches_of(hashes[first[t] : first[t + 1]], places, seeds, items, threshold):
                        for column, value in zip(out, (ids[t], items.ids[k], score, a, z - 1), strict=True):
                            column.append(value)
            yield pa.RecordBatch.from_arrays(
                [pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64()), pa.array(out[3], pa.int64()), pa.array(out[4], pa.int64())],
                names=["doc_id", "item_id", "score", "first_word", "last_word"],
            )

    return find


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents without a copy of an item, with their columns. Rows without an id are judged too, together."""
    bad = contaminated(docs, benchmark, threshold).select(F.col("doc_id").alias("_bad")).distinct()
    return docs.join(bad, F.col("doc_id").cast("long").eqNullSafe(F.col("_bad")), "left_anti").select(docs.columns)


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
