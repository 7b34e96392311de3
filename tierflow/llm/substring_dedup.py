"""Removal of repeated passages: recurring phrases, sharded Aho-Corasick automata, every occurrence."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import Scratch, arrays, documents, join_groups, maybe_in, partitions, recurring_keys
from tierflow.llm.wordhash import U, chunks, mix, ngrams, word_hashes

#: Words of a window, and of the shorter phrases that stand for windows.
WINDOW = 20
PHRASE = 8
#: Windows that share a phrase go together; an automaton holds about SHARD distinct passages, and twice that at most.
#: The windows of a phrase with more passages are grouped one by one instead.
SHARD = 4_000
#: Phrases seen HOT_TEXTS times in one text in HOT_ONE_IN are known to recur, at most HOT_MOST of them. This moves work, not results.
HOT_ONE_IN, HOT_TEXTS, HOT_MOST = 16, 4, 100_000
LAST_ID = 2**63 - 1
#: A document is known by its id and the first bits of its words' digest, one bit above for rows without an id. So rows that
#: share an id are one document where their words are equal, and different ones, in this order, where not.
TIE_BITS = 61
DOC = ["id", "tie"]
EMPTY = hashlib.sha256(b"").hexdigest()


def ids_and_texts(docs: DataFrame) -> DataFrame:
    """``id, no_id, text``; a null id comes after all others."""
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST_ID)).alias("id"), F.col("doc_id").isNull().alias("no_id"), F.coalesce("text", F.lit("")).alias("text"))


def digest_and_tie(text: bytes, no_id: bool) -> tuple[str, int]:
    digest = hashlib.sha256(b" ".join(text.split())).hexdigest()
    return digest, (int(digest[:16], 16) >> (64 - TIE_BITS)) | (no_id << TIE_BITS)


def window_phrases(grams: np.ndarray, window: int) -> np.ndarray:
    """For each window the smallest hash of the phrases in it: windows of equal words have equal ones."""
    width = window - PHRASE + 1
    if len(grams) < width:
        return grams[:0]
    span, least = 1, grams
    while span * 2 <= width:
        least = np.minimum(least[:-span], least[span:])
        span *= 2
    rest = width - span
    return np.minimum(least[: len(least) - rest], least[rest:]) if rest else least


def phrases_of(texts: list[bytes], window: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Number of words, phrase hashes and window phrases of each text."""
    hashes, _, _, first, _ = word_hashes(texts)
    grams = ngrams(hashes, PHRASE)
    for lo, hi in zip(first[:-1], first[1:], strict=True):
        own = grams[lo : max(lo, hi - PHRASE + 1)]
        yield int(hi - lo), own, window_phrases(own, window)


def _hot_phrases(docs: DataFrame, window: int) -> np.ndarray:
    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for _, texts in chunks([], b.column(0).cast(pa.binary()).to_pylist()):
                values, counts = np.unique(np.concatenate([np.unique(own) for _, _, own in phrases_of(texts, window)]), return_counts=True)
                yield pa.RecordBatch.from_pydict({"p": values.view(np.int64), "n": counts})

    some = docs.filter((F.xxhash64("doc_id") % HOT_ONE_IN == 0) & F.col("text").isNotNull()).select("text")
    counted = some.mapInArrow(emit, "p long, n long").groupBy("p").agg(F.sum("n").alias("n")).filter(F.col("n") >= HOT_TEXTS)
    return np.sort(arrays(counted.orderBy(F.desc("n"), "p").limit(HOT_MOST).select("p"))["p"].view(U))


def _survey(docs: DataFrame, window: int) -> DataFrame:
    """``id, tie, n_words, sha256, hot, once, again``: each document's words, and the phrases of its windows by what is known of them."""
    hot = docs.sparkSession.sparkContext.broadcast(_hot_phrases(docs, window))

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = hot.value

        def lists(parts):
            flat = np.concatenate(parts).view(np.int64) if parts else np.zeros(0, np.int64)
            return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum([len(p) for p in parts])].astype(np.int32)), pa.array(flat))

        for b in batches:
            ids, sizes, marks, found = [], [], [], ([], [], [])
            for own, texts in chunks(list(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)), b.column(2).cast(pa.binary()).to_pylist()):
                ids += [i for i, _ in own]
                marks += [digest_and_tie(t, no_id) for (_, no_id), t in zip(own, texts, strict=True)]
                for n, grams, chosen in phrases_of(texts, window):
                    sizes.append(n)
                    mine = np.unique(chosen)
                    if len(mine) and len(known):
                        is_hot = known[np.minimum(np.searchsorted(known, mine), len(known) - 1)] == mine
                    else:
                        is_hot = np.zeros(len(mine), bool)
                    values, counts = np.unique(grams, return_counts=True)
                    twice = np.isin(mine, values[counts > 1])
                    for parts, mask in zip(found, (is_hot, ~is_hot & ~twice, ~is_hot & twice), strict=True):
                        parts.append(mine[mask])
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array([t for _, t in marks], pa.int64()), pa.array(sizes, pa.int64()), pa.array([d for d, _ in marks], pa.string()), *map(lists, found)],
                names=["id", "tie", "n_words", "sha256", "hot", "once", "again"],
            )

    return ids_and_texts(docs).mapInArrow(look, "id long, tie long, n_words long, sha256 string, hot array<long>, once array<long>, again array<long>")


def _with_texts(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """``wanted(id, tie, ...)`` with ``no_id, text`` of all rows that have the id; the tie tells which of them is meant."""
    may = maybe_in(wanted, "id")
    return ids_and_texts(docs).filter(may(F.col("id"))).join(wanted, "id")


def _passages(docs: DataFrame, wanted: DataFrame, window: int) -> DataFrame:
    """``phrase, id, tie, start, words``: the passages of the documents in ``wanted(id, tie, phrases)`` whose windows share one of their phrases."""
    met = _with_texts(docs, wanted).select("id", "tie", "no_id", "text", "phrases")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column(4)
            place = 0
            for keys, texts in chunks(list(zip(*(b.column(k).to_pylist() for k in range(3)), strict=True)), b.column(3).cast(pa.binary()).to_pylist()):
                out = ([], [], [], [], [])
                for (i, tie, no_id), text, (_, _, chosen) in zip(keys, texts, phrases_of(texts, window), strict=True):
                    mine = lists[place].values.to_numpy(zero_copy_only=False).view(U)
                    place += 1
                    hit = np.isin(chosen, mine)
                    if not hit.any() or digest_and_tie(text, no_id)[1] != tie:
                        continue
                    words = text.split()
                    edge = np.flatnonzero(np.r_[True, chosen[1:] != chosen[:-1]])
                    for lo, hi in zip(edge, np.r_[edge[1:], len(chosen)], strict=True):
                        if hit[lo]:
                            for column, value in zip(out, (int(chosen[lo].view(np.int64)), i, tie, int(lo), b" ".join(words[lo : hi + window - 1]).decode()), strict=True):
                                column.append(value)
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=["phrase", "id", "tie", "start", "words"])

    return met.mapInArrow(cut, "phrase long, id long, tie long, start int, words string")


def first_occurrences(passages: list[tuple[str, tuple, int]], window: int = WINDOW) -> list[list[tuple[tuple, int]]]:
    """For each window of each passage (words, document, start) the first place of its words among all of them.

    Windows whose hash recurs are compiled to an automaton over word numbers; all passages are streamed through
    it, which finds every occurrence word by word.
    """
    numbers: dict[str, int] = {}
    tokens = [tuple(numbers.setdefault(w, len(numbers) + 1) for w in words.split(" ")) for words, _, _ in passages]
    firsts = [[(i, start + o) for o in range(len(t) - window + 1)] for t, (_, i, start) in zip(tokens, passages, strict=True)]
    size = np.array([len(t) for t in tokens])
    begin = np.cumsum(size) - size
    grams = ngrams(mix(np.fromiter((n for t in tokens for n in t), U, int(size.sum()))), window)
    at = np.repeat(begin, size - window + 1) + np.concatenate([np.arange(n - window + 1) for n in size])
    _, where, counts = np.unique(grams[at], return_index=True, return_counts=True)
    again = np.flatnonzero(counts > 1)
    if not len(again):
        return firsts
    automaton = ahocorasick.Automaton(ahocorasick.STORE_INTS, ahocorasick.KEY_SEQUENCE)
    owner = np.searchsorted(begin, at, side="right") - 1
    keys = 0
    for spot in where[again]:
        t, o = tokens[owner[spot]], int(at[spot] - begin[owner[spot]])
        keys += automaton.add_word(t[o : o + window], keys)
    automaton.make_automaton()
    best: list[tuple[tuple, int] | None] = [None] * keys
    hits: list[list[tuple[int, int]]] = []
    for t, own in zip(tokens, firsts, strict=True):
        hits.append([(end - window + 1, n) for end, n in automaton.iter(t)])
        for o, n in hits[-1]:
            if best[n] is None or own[o] < best[n]:
                best[n] = own[o]
    for own, found in zip(firsts, hits, strict=True):
        for o, n in found:
            own[o] = best[n]
    return firsts


FIRSTS = "passage string, copies long, first_id array<long>, first_tie array<long>, first_start array<int>"


def _shards(passages: DataFrame, window: int) -> DataFrame:
    """``passage, copies, first_id, first_tie, first_start`` for distinct passages that have a copy or a window that is found earlier."""

    def shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []

        def flush():
            out = ([], [], [], [], [])
            firsts = first_occurrences([(words, (i, tie), start) for _, _, words, i, tie, start, _ in rows], window)
            for (_, passage, _, i, tie, start, copies), own in zip(rows, firsts, strict=True):
                if copies > 1 or any(f != ((i, tie), start + o) for o, f in enumerate(own)):
                    for column, value in zip(out, (passage, copies, [f[0][0] for f in own], [f[0][1] for f in own], [f[1] for f in own]), strict=True):
                        column.append(value)
            kinds = (pa.string(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int32()))
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=["passage", "copies", "first_id", "first_tie", "first_start"])

        for b in batches:
            for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if len(rows) >= SHARD and row[0] != rows[-1][0]:
                    yield flush()
                    rows = []
                rows.append(row)
        if rows:
            yield flush()

    dealt = passages.select("phrase", "passage", "words", "first.id", "first.tie", "first.start", "copies").repartition(partitions(passages.sparkSession), "phrase")
    return dealt.sortWithinPartitions("phrase").mapInArrow(shard, FIRSTS)


def _by_window(passages: DataFrame, window: int) -> DataFrame:
    """What ``_shards`` gives, for phrases with any number of passages: each window is a row, and the first of equal ones wins."""
    spot = F.posexplode(F.transform(F.sequence(F.lit(0), F.size("w") - window), lambda o: F.sha2(F.concat_ws(" ", F.slice("w", o + 1, window)), 256))).alias("o", "key")
    rows = passages.withColumn("w", F.split("words", " ")).select("passage", "copies", "first", spot)
    rows = rows.select("passage", "copies", "o", "key", F.struct("first.id", "first.tie", (F.col("first.start") + F.col("o")).alias("at")).alias("here"))
    least = rows.groupBy("key").agg(F.min("here").alias("f"))
    placed = rows.join(least, "key").groupBy("passage", "copies").agg(F.array_sort(F.collect_list(F.struct("o", "f"))).alias("all"), F.bool_or(F.col("f") != F.col("here")).alias("found"))
    columns = (F.col("all.f.id").alias("first_id"), F.col("all.f.tie").alias("first_tie"), F.col("all.f.at").cast("array<int>").alias("first_start"))
    return placed.filter("found OR copies > 1").select("passage", "copies", *columns)


def _without(docs: DataFrame, later: DataFrame, window: int) -> DataFrame:
    """``id, tie, n_removed, kept_sha256`` of the documents in ``later(id, tie, starts)``, whose windows at those starts go."""
    met = _with_texts(docs, later).select("id", "tie", "no_id", "text", "starts")

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for k in range(b.num_rows):
                text, tie = b.column(3)[k].as_py().encode(), b.column(1)[k].as_py()
                if digest_and_tie(text, b.column(2)[k].as_py())[1] == tie:
                    kept, gone = keep_words(text.split(), b.column(4)[k].values.to_numpy(zero_copy_only=False), window)
                    rows.append((b.column(0)[k].as_py(), tie, gone, hashlib.sha256(b" ".join(kept)).hexdigest()))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], k) for c, k in enumerate(kinds)], names=["id", "tie", "n_removed", "kept_sha256"])

    # Rows that repeat id and words are one document.
    return met.mapInArrow(remove, "id long, tie long, n_removed long, kept_sha256 string").dropDuplicates(DOC)


def keep_words(words: list[bytes], starts: np.ndarray, window: int) -> tuple[list[bytes], int]:
    """The words that no window at ``starts`` covers, and how many it covers."""
    starts = np.asarray(starts)
    starts = starts[starts <= len(words) - window]
    depth = np.zeros(len(words) + window + 1, np.int64)
    np.add.at(depth, starts, 1)
    np.add.at(depth, starts + window, -1)
    covered = np.cumsum(depth)[: len(words)] > 0
    return [w for w, gone in zip(words, covered.tolist(), strict=True) if not gone], int(covered.sum())


def repeated_windows(docs: DataFrame, window: int = WINDOW) -> tuple[DataFrame, DataFrame]:
    """The survey of all documents with the first holder of each word sequence (``id, tie, n_words, sha256, first``), and
    ``id, tie, starts`` of the windows of such first holders that are found earlier."""
    scratch = Scratch(docs.sparkSession, "substring-dedup")
    survey = scratch.keep(_survey(docs, window), "survey")
    seen = scratch.keep(survey.select(*DOC, "n_words", "sha256"), "seen")
    same = scratch.keep(seen.groupBy("sha256").agg(F.min(F.struct(*DOC)).alias("first"), F.count(F.lit(1)).alias("copies")), "same")
    held = survey.filter(F.col("n_words") >= window).join(same.select("sha256", "first.id", "first.tie"), ["sha256", *DOC], "left_semi")
    held = scratch.keep(held.select(*DOC, "hot", "once", "again"), "held")
    scratch.drop("survey")
    keyed = held.select(*DOC, F.explode("once").alias("phrase")).withColumn("again", F.lit(False)).unionByName(
        held.select(*DOC, F.explode("again").alias("phrase")).withColumn("again", F.lit(True))
    )
    recurring = recurring_keys(keyed.select("phrase", *DOC, "again"), "phrase", "again", alone=True).select(*DOC, "phrase")
    recurring = recurring.unionByName(held.select(*DOC, F.explode("hot").alias("phrase")))
    wanted = scratch.keep(recurring.groupBy(*DOC).agg(F.collect_set("phrase").alias("phrases")), "wanted")
    placed = scratch.keep(_passages(docs, wanted, window).withColumn("passage", F.sha2("words", 256)), "passages")
    distinct = placed.groupBy("phrase", "passage").agg(F.min(F.struct(*DOC, "start")).alias("first"), F.count(F.lit(1)).alias("copies"), F.first("words").alias("words"))
    distinct = scratch.keep(distinct, "distinct")
    many = scratch.keep(distinct.groupBy("phrase").count().filter(F.col("count") > SHARD).select("phrase"), "many")
    firsts = _shards(distinct.join(many, "phrase", "left_anti"), window).unionByName(_by_window(distinct.join(many, "phrase", "left_semi"), window))
    firsts = scratch.keep(firsts, "firsts")
    found = join_groups(placed.select("passage", *DOC, "start"), firsts, "passage", "copies")
    before = "first_id[o] < id OR (first_id[o] = id AND (first_tie[o] < tie OR (first_tie[o] = tie AND first_start[o] < start + o)))"
    later = found.select(*DOC, F.expr(f"transform(filter(sequence(0, size(first_id) - 1), o -> {before}), o -> start + o)").alias("starts")).filter(F.size("starts") > 0)
    later = scratch.keep(later.groupBy(*DOC).agg(F.flatten(F.collect_list("starts")).alias("starts")), "later")
    scratch.drop_all_but("seen", "same", "later")
    everyone = join_groups(seen, same, "sha256", "copies").drop("copies")
    return everyone, later


def substring_dedup(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """``doc_id, n_words, n_removed, kept_sha256`` for every row of ``docs(doc_id, text, ...)``.

    A window of ``window`` words that also starts earlier (in a smaller id, or
    earlier in the same document) is removed with all its words; windows are judged on
    the input. Null is a text without words; rows without an id come after all others. Rows that
    repeat id and words are one document, a row each with the same result; rows that share only the id, or have none, are
    different documents in the order of their words' digests. Other columns are not read.

    1. Each window is known by the smallest hash of its phrases of PHRASE words; a phrase that occurs once in the
       corpus can't be in a repeated window.
    2. Passages around the others go to the shard of their phrase, equal ones once, with the place of the first.
    3. A shard compiles the windows whose hash recurs to an automaton and streams its passages
       through it, which confirms every occurrence word by word. Phrases with more than SHARD different passages have their windows grouped instead.
    Documents of equal words need no search: all but the first lose everything.
    """
    everyone, later = repeated_windows(docs, window)
    gone = _without(docs, later, window)
    is_first = F.struct(*DOC) == F.col("first")
    copy = (F.col("n_words") >= window) & ~is_first
    return everyone.join(gone, DOC, "left").select(
        F.when(F.col("tie") < F.lit(1 << TIE_BITS), F.col("id")).alias("doc_id"),
        "n_words",
        F.when(copy, F.col("n_words")).when(is_first, F.coalesce("n_removed", F.lit(0))).otherwise(0).cast("long").alias("n_removed"),
        F.when(copy, F.lit(EMPTY)).when(is_first, F.coalesce("kept_sha256", "sha256")).otherwise(F.col("sha256")).alias("kept_sha256"),
    )


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(documents(spark, sf_dir).select("doc_id", "text"))


OP5_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
w AS (
  SELECT doc_id, i, md5(array_to_string(ws[i:i + 19], ' ')) AS g FROM d, unnest(range(1, len(ws) - 18)) AS t(i)
), r AS (
  SELECT doc_id, i, row_number() OVER (PARTITION BY g ORDER BY doc_id, i) AS k FROM w
), c AS (
  SELECT DISTINCT doc_id, i + o AS p FROM r, range(20) AS t(o) WHERE k > 1
), x AS (
  SELECT d.doc_id, p, ws[p] AS word FROM d, unnest(range(1, len(ws) + 1)) AS t(p)
), y AS (
  SELECT x.doc_id, string_agg(word, ' ' ORDER BY x.p) FILTER (WHERE c.p IS NULL) AS kept, count(c.p) AS n_removed
  FROM x LEFT JOIN c ON c.doc_id = x.doc_id AND c.p = x.p GROUP BY x.doc_id
)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN y USING (doc_id)
"""
