"""Exact Jaccard join of documents on word n-grams: size-banded tiles, bitmap bounds, then sorted intersections."""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import Scratch, arrays, documents, join_groups, maybe_in, partitions, recurring_keys, smallest_labels
from tierflow.llm.wordhash import U, chunks, mix, ngrams, word_hashes

WORDS = 4
#: Two sets link when 100 * intersection >= PERCENT * union.
PERCENT = 85
#: 64-bit words of a bitmap signature. A set of more than 64 * BITMAP shingles has a wide one besides: four times as many words, again and again, until there is a bit for each.
BITMAP = 8
#: Rows of a tile's side, and members of a verification group.
TILE = 256
#: Shingles in at least HOT_TEXTS of one text in HOT_ONE_IN stand last in the order of shingles, at most HOT_MOST of them. This moves work, not results.
HOT_ONE_IN, HOT_TEXTS, HOT_MOST = 16, 4, 100_000


def shingle_sets(texts: list[bytes], words: int = WORDS) -> list[np.ndarray]:
    """The sorted distinct n-gram hashes of each text, A-Z lower-cased; one hash of all words where they are fewer."""
    hashes, _, _, first, _ = word_hashes(texts, lower=True)
    grams = ngrams(hashes, words)
    found = []
    for lo, hi in zip(first[:-1], first[1:], strict=True):
        own = grams[lo : hi - words + 1] if hi - lo >= words else ngrams(hashes[lo:hi], hi - lo) if hi > lo else grams[:0]
        found.append(np.unique(own))
    return found


def bitmap(shingles: np.ndarray, wide: bool = False) -> np.ndarray:
    """Parity of the shingles at each of the signature's bits: sets that differ in d shingles differ in at most d bits."""
    bits = 64 * BITMAP
    while wide and bits < len(shingles):
        bits *= 4
    spots = np.bincount((shingles % U(bits)).astype(np.int64), minlength=bits) & 1
    return np.packbits(spots.astype(np.uint8)).view(np.int64)


def _hot_shingles(docs: DataFrame, words: int) -> np.ndarray:
    """Shingles that many texts share, by a look at some texts."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for _, texts in chunks([], b.column(0).cast(pa.binary()).to_pylist()):
                values, counts = np.unique(np.concatenate(shingle_sets(texts, words)), return_counts=True)
                yield pa.RecordBatch.from_pydict({"s": values.view(np.int64), "n": counts})

    some = docs.filter((F.xxhash64("doc_id") % HOT_ONE_IN == 0) & F.col("text").isNotNull()).select("text")
    counted = some.mapInArrow(emit, "s long, n long").groupBy("s").agg(F.sum("n").alias("n")).filter(F.col("n") >= HOT_TEXTS)
    return np.sort(arrays(counted.orderBy(F.desc("n"), "s").limit(HOT_MOST).select("s"))["s"].view(U))


def _signatures(docs: DataFrame, words: int, percent: int) -> DataFrame:
    """``doc_id, n, dig_a, dig_b, bits, wide, prefix, n_index`` of each document.

    Shingles have one order for all: those not hot by hash, then the hot ones.
    The prefix is so long that two linked sets share one of its shingles, and the first ``n_index`` of it
    are enough on the side of the smaller set.
    """
    hot = docs.sparkSession.sparkContext.broadcast(_hot_shingles(docs, words))

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        late = hot.value

        def lists(parts):
            flat = np.concatenate(parts) if parts else np.zeros(0, np.int64)
            return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum([len(p) for p in parts])].astype(np.int32)), pa.array(flat))

        for b in batches:
            ids, sizes, dig, bits, wide, prefixes, index = [], [], [], [], [], [], []
            for own, texts in chunks(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist()):
                ids += own
                for s in shingle_sets(texts, words):
                    n = len(s)
                    sizes.append(n)
                    dig.append((mix(s ^ U(0x5851F42D4C957F2D)).sum(dtype=U), mix(s ^ U(0x14057B7EF767814F)).sum(dtype=U)))
                    bits.append(bitmap(s))
                    wide.append(bitmap(s, wide=True) if n > 64 * BITMAP else bits[-1][:0])
                    k = n - (percent * n + 99) // 100 + 1 if n else 0
                    if len(late) and n:
                        at = np.minimum(np.searchsorted(late, s), len(late) - 1)
                        is_late = late[at] == s
                        s = np.concatenate([s[~is_late], s[is_late]])
                    prefixes.append(s[:k].view(np.int64))
                    index.append(n - -(-2 * percent * n // (100 + percent)) + 1 if n else 0)
            both = np.array(dig, U).reshape(-1, 2).view(np.int64)
            columns = [pa.array(ids, pa.int64()), pa.array(sizes, pa.int64()), pa.array(both[:, 0]), pa.array(both[:, 1]), lists(bits), lists(wide), lists(prefixes), pa.array(index, pa.int32())]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n", "dig_a", "dig_b", "bits", "wide", "prefix", "n_index"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInArrow(sign, "doc_id long, n long, dig_a long, dig_b long, bits array<long>, wide array<long>, prefix array<long>, n_index int")


def _size_fits(a: str, b: str, percent: int) -> Column:
    return F.least(a, b) * 100 >= F.greatest(a, b) * percent


def _may_link(differ: Column, na: str, nb: str, percent: int) -> Column:
    """False only where so many differing shingles leave too small an intersection."""
    return (F.col(na) + F.col(nb)) * (100 - percent) >= differ * (100 + percent)


def _bits_differ(a: str, b: str) -> Column:
    return reduce(lambda x, y: x + y, [F.bit_count(F.col(a)[k].bitwiseXOR(F.col(b)[k])) for k in range(BITMAP)])


def _wide_differ(a: str, b: str) -> Column:
    """The same for wide signatures; the longer is folded onto the shorter, and without one on both sides nothing is known."""

    def differ(short: str, long: str) -> str:
        fold = f"{long}[i] ^ {long}[i + size({short})] ^ {long}[i + 2 * size({short})] ^ {long}[i + 3 * size({short})]"
        same = f"aggregate(zip_with({short}, {long}, (x, y) -> bit_count(x ^ y)), 0, (n, x) -> n + x)"
        folded = f"aggregate(zip_with({short}, transform(sequence(0, size({short}) - 1), i -> {fold}), (x, y) -> bit_count(x ^ y)), 0, (n, x) -> n + x)"
        return f"CASE WHEN size({short}) = size({long}) THEN {same} ELSE {folded} END"

    return F.expr(f"CASE WHEN size({a}) = 0 OR size({b}) = 0 THEN 0 WHEN size({a}) <= size({b}) THEN {differ(a, b)} ELSE {differ(b, a)} END")


def _linked(pairs: DataFrame, docs: DataFrame, scratch: Scratch, name: str, words: int, percent: int) -> DataFrame:
    """Those of ``pairs(a, b)`` whose sets are similar enough, by exact intersection.

    The texts of the pairs with one ``b`` meet in groups of TILE, each with a copy of the text of ``b``.
    """
    counts = scratch.keep(pairs.groupBy("b").agg(F.count(F.lit(1)).alias("members")), f"{name}-counts")
    salted = pairs.join(counts, "b").withColumn("salt", F.pmod(F.xxhash64("a"), F.ceil(F.col("members") / TILE)).cast("int"))
    roles = salted.select(F.col("a").alias("id"), "b", "salt", F.lit(1).alias("role")).unionByName(
        counts.select(F.col("b").alias("id"), "b", F.explode(F.sequence(F.lit(0), F.ceil(F.col("members") / TILE).cast("int") - 1)).alias("salt"), F.lit(0).alias("role"))
    )
    roles = scratch.keep(roles, f"{name}-roles")
    wanted = maybe_in(roles.select("id").distinct(), "id")
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text")).filter(wanted(F.col("id"))).join(roles, "id")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, pivots = None, []
        for b in batches:
            ids, at, salts, roles = (b.column(k).to_pylist() for k in range(4))
            out_a, out_b = [], []
            place = 0
            for _, part in chunks(ids, b.column(4).cast(pa.binary()).to_pylist()):
                for own in shingle_sets(part, words):
                    if (at[place], salts[place]) != group:
                        group, pivots = (at[place], salts[place]), []
                    if roles[place] == 0:
                        pivots.append(own)
                    else:
                        for other in pivots:
                            common = len(np.intersect1d(own, other, assume_unique=True))
                            if common and 100 * common >= percent * (len(own) + len(other) - common):
                                out_a.append(ids[place])
                                out_b.append(at[place])
                                break
                    place += 1
            yield pa.RecordBatch.from_pydict({"a": pa.array(out_a, pa.int64()), "b": pa.array(out_b, pa.int64())})

    met = texts.select("id", "b", "salt", "role", F.coalesce("text", F.lit("")).alias("text"))
    met = met.repartition(partitions(docs.sparkSession), "b", "salt").sortWithinPartitions("b", "salt", "role")
    return met.mapInArrow(verify, "a long, b long")


def ngram_jaccard_components(docs: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """``doc_id, n_shingles, component_id`` for every row of ``docs(doc_id, text, ...)``.

    Two documents link when the Jaccard similarity of their sets of word
    n-grams is at least ``percent`` / 100; a component is what links connect,
    named by its smallest id. A text without words has no shingle, links with nothing and is its own component. A
    row without an id links with nothing and has no component. Rows that share an id are one document with the
    links of each. Other columns are not read; an empty table gives no rows.

    1. Equal sets collapse to one representative.
    2. Representatives meet at the shingles of their prefixes; keys of one row
       fall away in a sorted stream.
    3. In each size band of a key all rows are held against its smallest id:
       as many pairs as rows, however large the group. What links is merged.
    4. Keys whose rows are still in several components are cut in tiles of a
       size band; bitmaps bound the overlap from above before a pair is made.
    Pairs are confirmed by intersecting the whole sets, so no link is lost and none is false.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "ngram-join")
    signed = scratch.keep(_signatures(docs, words, percent), "signed").withColumn("set_id", F.struct("n", "dig_a", "dig_b"))
    able = signed.filter("n > 0 AND doc_id IS NOT NULL")
    sets = scratch.keep(
        able.groupBy("set_id").agg(
            F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")
        ),
        "sets",
    )
    one = able.join(sets.select(F.col("set_id"), F.col("rep").alias("doc_id")), ["set_id", "doc_id"], "left_semi")
    band = F.floor(F.log(F.col("n")) / F.lit(math.log(100 / percent)) + 1e-9).cast("int")
    keyed = one.select(F.col("doc_id").alias("rep"), "n", "n_index", F.posexplode("prefix").alias("at", "key")).select(
        "key", "rep", "n", (F.col("at") < F.col("n_index")).alias("indexed")
    )
    met = scratch.keep(recurring_keys(keyed, "key", "indexed", alone=False).withColumn("band", band), "met")
    bits = scratch.keep(one.select(F.col("doc_id").alias("rep"), "bits", "wide", "n"), "bits")

    def with_bits(pairs: DataFrame) -> DataFrame:
        """Those of ``pairs(a, b)`` that their sizes and signatures allow."""
        left, right = (bits.select(F.col("rep").alias(x), *(F.col(c).alias(f"{c}_{x}") for c in ("bits", "wide", "n"))) for x in "ab")
        joined = pairs.join(left, "a").join(right, "b").filter(_size_fits("n_a", "n_b", percent) & _may_link(_bits_differ("bits_a", "bits_b"), "n_a", "n_b", percent))
        return joined.filter(_may_link(_wide_differ("wide_a", "wide_b"), "n_a", "n_b", percent)).select("a", "b")

    pivots = scratch.keep(met.groupBy("key", "band").agg(F.min("rep").alias("b")), "pivots")
    star = met.join(pivots, ["key", "band"]).filter("rep <> b").select(F.col("rep").alias("a"), "b").distinct()
    star = scratch.keep(with_bits(scratch.keep(star, "star-all")), "star")
    links = scratch.keep(_linked(star, docs, scratch, "star", words, percent), "star-links")
    labels = scratch.keep(smallest_labels(links, scratch, "star-labels"), "star-labels")

    named = met.join(labels.select(F.col("node").alias("rep"), "label"), "rep", "left").withColumn("label", F.coalesce("label", "rep"))
    named = scratch.keep(named, "named")
    mixed = scratch.keep(named.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo <> hi").select("key"), "mixed")
    left_over = scratch.keep(named.join(mixed, "key", "left_semi").join(bits.select("rep", "bits"), "rep"), "left-over")
    homes = left_over.groupBy("key", "band").agg(F.count(F.lit(1)).alias("homes"))
    blocks = scratch.keep(homes.withColumn("blocks", F.ceil(F.col("homes") / TILE).cast("int")), "blocks")
    right = left_over.join(blocks, ["key", "band"]).withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    right = right.select("key", "band", "block", *(F.col(c).alias(f"{c}_b") for c in ("rep", "n", "label", "indexed", "bits")))
    guests = left_over.withColumn("guest", F.lit(False)).unionByName(left_over.withColumn("band", F.col("band") + 1).withColumn("guest", F.lit(True)))
    left = guests.join(blocks, ["key", "band"]).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    left = left.select("key", "band", "block", "guest", *(F.col(c).alias(f"{c}_a") for c in ("rep", "n", "label", "indexed", "bits")))
    tiles = left.join(right, ["key", "band", "block"]).filter(
        (F.col("guest") | (F.col("rep_a") < F.col("rep_b")))
        & (F.col("label_a") != F.col("label_b"))
        & _size_fits("n_a", "n_b", percent)
        & F.when(F.col("n_a") < F.col("n_b"), F.col("indexed_a")).when(F.col("n_a") > F.col("n_b"), F.col("indexed_b")).otherwise(F.col("indexed_a") | F.col("indexed_b"))
        & _may_link(_bits_differ("bits_a", "bits_b"), "n_a", "n_b", percent)
    )
    rest = scratch.keep(tiles.select(F.greatest("rep_a", "rep_b").alias("a"), F.least("rep_a", "rep_b").alias("b")).distinct(), "rest-all")
    rest = scratch.keep(with_bits(rest), "rest")
    if rest.head(1):
        more = _linked(rest, docs, scratch, "rest", words, percent)
        links = scratch.keep(more.unionByName(labels.select(F.col("node").alias("a"), F.col("label").alias("b"))), "all-links")
        labels = scratch.keep(smallest_labels(links, scratch, "labels"), "labels")
    merged = sets.join(labels.select(F.col("node").alias("rep"), "label"), "rep", "left").select("set_id", F.coalesce("label", "rep").alias("component_id"), "copies")
    merged = scratch.keep(merged, "merged")
    scratch.drop_all_but("signed", "merged")
    placed = join_groups(able.select("doc_id", "n", "set_id"), merged, "set_id", "copies").select("doc_id", "n", "component_id")
    alone = signed.filter("NOT (n > 0 AND doc_id IS NOT NULL)").select("doc_id", "n", F.col("doc_id").alias("component_id"))
    return placed.unionByName(alone).select("doc_id", F.col("n").alias("n_shingles"), "component_id")


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_jaccard_components(documents(spark, sf_dir).select("doc_id", "text"))


OP1_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents
), s AS (
  SELECT DISTINCT doc_id, array_to_string(ws[i:i + 3], ' ') AS g
  FROM w, unnest(range(1, greatest(len(ws) - 2, least(len(ws), 1) + 1))) AS t(i)
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common
  FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL
), l AS (
  SELECT x, y FROM p JOIN n na ON na.doc_id = x JOIN n nb ON nb.doc_id = y
  WHERE 100 * common >= 85 * (na.n + nb.n - common)
), e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (
  SELECT doc_id AS v, doc_id AS c FROM documents
  UNION
  SELECT e.y, r.c FROM r JOIN e ON e.x = r.v
)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.component_id
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT v, min(c) AS component_id FROM r GROUP BY v) m ON m.v = d.doc_id
"""
