"""Token counts by a two-tier table of pre-token lengths, without a shuffle of pre-tokens."""

from __future__ import annotations

import uuid
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import bound_batches

#: Rows that seed the table of frequent pre-tokens, and its size. Both change the speed only: what the table lacks is encoded.
SEED_ROWS, SEED_CHARS = 2_000, 10_000
FREQUENT = 50_000
#: Entries of a worker's cache; beyond them it starts again from the frequent ones.
CACHE = 1_500_000
#: Longer pre-tokens are encoded each time and not kept.
LONGEST_KEPT = 64

_encoders: dict[str, object] = {}
_caches: dict[tuple, dict[bytes, int]] = {}


def _encoder(path: str):
    if path not in _encoders:
        from tokenizers import Tokenizer

        _encoders[path] = Tokenizer.from_file(path)
    return _encoders[path]


def vocabulary_path(name: str) -> str:
    """Where this machine has the vocabulary file: every worker has its own copy of the package."""
    from tierflow import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encoded_lengths(vocabulary: str, pieces: list[bytes]) -> list[int]:
    found = _encoder(vocabulary_path(vocabulary)).encode_batch_fast([p.decode() for p in pieces], add_special_tokens=False)
    return [len(x) for x in found]


def frequent_lengths(docs: DataFrame, vocabulary: str) -> dict[bytes, int]:
    """Lengths of the most frequent pieces of the beginnings of ``SEED_ROWS`` rows, at most ``FREQUENT`` of them.

    The rows are the first that a split or a few give, so the table costs the same at any size of input. It is a cache
    to begin with: whatever it lacks is encoded.
    """
    seen: Counter = Counter()
    for r in docs.filter("text IS NOT NULL").select(F.left("text", F.lit(SEED_CHARS)).alias("t")).limit(SEED_ROWS).collect():
        seen.update(r.t.encode().split())
    top = [w for w, _ in seen.most_common(FREQUENT) if len(w) <= LONGEST_KEPT]
    return dict(zip(top, encoded_lengths(vocabulary, top), strict=True))


# Texts that tell whether a vocabulary's pre-tokens end at white space and carry none of it.
PROBES = ("the cat sat", "a  b", "x\n\ny", " lead", "trail ", "tab\tbed", "Été à l\u2019eau", "1 2 3")


def require_pieces(vocabulary: str) -> None:
    """Raises ValueError for a vocabulary under which a text's count is not the sum over its pieces between white space."""
    for text in PROBES:
        pieces = text.encode().split()
        if encoded_lengths(vocabulary, [text.encode()])[0] != sum(encoded_lengths(vocabulary, pieces)):
            raise ValueError(f"{vocabulary}: tokens carry white space, so pieces can't be counted apart")


def count_tokens(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", limit: int = 2048) -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit`` for every row of ``docs(doc_id, text, ...)``.

    The pre-tokenizer of the vocabulary breaks at all white space and its
    normaliser joins nothing across it, so the count of a text is the sum over
    its pieces between ASCII white space. Null and empty texts have 0 tokens;
    repeated rows are counted each; other columns are not read. Memory is
    bounded by one Arrow batch and ``CACHE`` entries a worker. A vocabulary whose tokens carry white space is refused.
    """
    require_pieces(vocabulary)
    bound_batches(docs.sparkSession)
    seed = uuid.uuid4().hex
    common = docs.sparkSession.sparkContext.broadcast(frequent_lengths(docs, vocabulary))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _caches.get((vocabulary, seed))
        if known is None:
            _caches.clear()
            known = _caches[vocabulary, seed] = dict(common.value)
        length = known.__getitem__
        for b in batches:
            totals = []
            for text in b.column(1):
                pieces = text.as_py().encode().split()
                missing = set(pieces).difference(known)
                if missing:
                    if len(known) + len(missing) > CACHE:
                        known.clear()
                        known.update(common.value)
                        missing = set(pieces).difference(known)
                    new = list(missing)
                    known.update(zip(new, encoded_lengths(vocabulary, new), strict=True))
                totals.append(sum(map(length, pieces)))
                if missing:
                    for w in missing:
                        if len(w) > LONGEST_KEPT:
                            del known[w]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(totals, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.octet_length(text).cast("long").alias("n_bytes"))
    counted = rows.mapInArrow(count, "doc_id long, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
