"""Toxicity scores: voters, a generative label model over them, and a linear classifier of text features on its posteriors."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import arrays, bound_batches, documents, fold
from tierflow.llm.wordhash import U, chunks, mix, word_hashes

#: The fit sees at most this many labelled texts of each class, those with the smallest hashes of their ids.
SAMPLE = 4_000
#: Words and beginnings of words that vote at most, and how often one must occur among the toxic texts of the sample.
LEXICON = 64
LEAST_SHARE, LEAST_TEXTS = 0.02, 3
#: An entry is this many times as likely in a toxic text. Toxic texts that this many entries already find don't count for further ones.
LEAST_ODDS, ENOUGH = 30.0, 3
#: Lengths of beginnings of words.
STARTS = range(3, 8)
ROUNDS = 30
#: Before any vote a voter counts as right in this share of so many rows.
PRIOR, PRIOR_ROWS = 0.9, 10

#: Features of a text: hashes of so many bits, of words and of beginnings of these lengths; steps of the fit; its penalty a row.
FEATURE_BITS, HEADS, STEPS, PENALTY = 18, (4, 5, 7), 200, 3e-4

WORDS = re.compile(r"[^\W\d_]+")
# Forms that may mark abuse whatever the words are.
PATTERNS = {
    "shouting": re.compile(r"\b[A-Z]{4,}(?:\W+[A-Z]{4,}){2}"),
    "exclaiming": re.compile(r"[!?]{3}"),
    "masked_letters": re.compile(r"\b\w+[*@#$]+\w+\b"),
    "addressing": re.compile(r"\byou(?:\s+are|'re|r)?\s+(?:an?\s+|such\s+an?\s+)?\w+", re.I),
    "stretched": re.compile(r"(\w)\1{3}"),
}
EXTRA = tuple(PATTERNS)


def words_of(text: str) -> set[str]:
    return set(WORDS.findall(text.lower()))


def entries_of(words: set[str]) -> set[str]:
    """Whole words, closed by ``$``, and their beginnings."""
    return {w + "$" for w in words}.union(*({w[:k] for w in words if len(w) >= k} for k in STARTS))


class Voters:
    """The lexicon, looked up by the first letters of a word; each entry and each pattern is a voter."""

    def __init__(self, lexicon: list[str]):
        self.size = len(lexicon) + len(EXTRA)
        self.entries = len(lexicon)
        self.by_head: dict[str, list[tuple[str, int]]] = {}
        for i, entry in enumerate(lexicon):
            self.by_head.setdefault(entry.rstrip("$")[: STARTS[0]], []).append((entry, i))

    def votes(self, text: str) -> np.ndarray:
        """1 where a voter calls the text toxic, 0 where it doesn't fire; the lexicon first, then EXTRA."""
        found = np.zeros(self.size, np.float32)
        words, heads = words_of(text), self.by_head
        hits = [(w, i) for w in words if w[: STARTS[0]] in heads for entry, i in heads[w[: STARTS[0]]] if (w == entry[:-1] if entry[-1] == "$" else w.startswith(entry))]
        found[[i for _, i in hits]] = 1
        found[self.entries :] = [bool(p.search(text)) for p in PATTERNS.values()]
        return found


def choose_lexicon(texts: list[str], toxic: np.ndarray) -> list[str]:
    """Entries far more likely in toxic texts, chosen one by one for what they add to those before."""
    inside, outside = Counter(), Counter()
    for t, y in zip(texts, toxic, strict=True):
        (inside if y else outside).update(entries_of(words_of(t)))
    a, b = max(int(toxic.sum()), 1), max(int((1 - toxic).sum()), 1)
    least = max(LEAST_TEXTS, LEAST_SHARE * a)
    odds = {w: np.log((n + 0.5) / (a + 1)) - np.log((outside[w] + 0.5) / (b + 1)) for w, n in inside.items() if n >= least}
    odds = {w: x for w, x in odds.items() if x >= np.log(LEAST_ODDS)}
    where: dict[str, list[int]] = {w: [] for w in odds}
    for i, (t, y) in enumerate(zip(texts, toxic, strict=True)):
        if y:
            for w in entries_of(words_of(t)) & where.keys():
                where[w].append(i)
    rows = {w: np.array(x) for w, x in where.items()}
    found, chosen = np.zeros(len(texts), int), []
    while rows and len(chosen) < LEXICON:
        # Of entries that add alike, the longer and then the first.
        adds = {w: float((found[x] < ENOUGH).sum()) for w, x in rows.items()}
        best = max(rows, key=lambda w: (odds[w] * np.sqrt(adds[w]) if adds[w] >= least / 2 else 0.0, len(w), w))
        if adds[best] < least / 2:
            break
        chosen.append(best)
        found[rows.pop(best)] += 1
    return chosen


def label_model(fired: np.ndarray) -> np.ndarray:
    """Posterior that each row of votes is toxic, by a generative model fitted without labels.

    A voter that fires says toxic and is right with an accuracy of its own; one
    that doesn't fire abstains, and where all abstain a further voter says clean.
    Expectation and maximisation estimate the accuracies under a beta prior.
    Voters that fire together more than the classes explain are correlated:
    the evidence of each is divided by one plus the correlations with the
    others that fire, and the accuracies are estimated again.
    """
    n, k = fired.shape
    silent = fired.sum(1) == 0
    post = np.where(silent, 1 - PRIOR, PRIOR)
    together = np.zeros((k, k))
    for step in range(ROUNDS):
        right = (post @ fired + PRIOR * PRIOR_ROWS) / (fired.sum(0) + PRIOR_ROWS)
        clean = ((1 - post)[silent].sum() + PRIOR * PRIOR_ROWS) / (silent.sum() + PRIOR_ROWS)
        if step == ROUNDS // 2:
            rate = (post @ fired) / max(post.sum(), 1e-9)
            left = fired - np.outer(post, rate)
            cov = left.T @ left / max(n, 1)
            dev = np.sqrt(np.maximum(np.diag(cov), 1e-9))
            together = np.maximum(cov / np.outer(dev, dev), 0)
            np.fill_diagonal(together, 0)
        share = fired / (1 + fired @ together)
        z = share @ np.log(right / (1 - right)) - silent * np.log(clean / (1 - clean))
        post = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    return post


def text_features(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of the features of all texts, those of a text once each and together, and where each text begins.

    A feature is a word or one of its beginnings, A-Z lower-cased, hashed to ``2 ** FEATURE_BITS`` numbers; one more, the bias, is in every text.
    """
    words, starts, ends, first, joined = word_hashes(texts, lower=True, bare=True)
    raw = np.frombuffer(joined.lower() + bytes(max(HEADS)), np.uint8)
    size, code, kinds = ends - starts, np.zeros(len(starts), U), [words]
    for k in range(max(HEADS)):
        code = code | (raw[starts + k].astype(U) << U(8 * k))
        if k + 1 in HEADS:
            kinds.append(np.where(size > k, mix(code ^ U(k + 1)), words))
    numbers = np.stack(kinds, axis=1) >> U(64 - FEATURE_BITS)
    own = [np.append(np.unique(numbers[lo:hi]), U(1 << FEATURE_BITS)) for lo, hi in zip(first[:-1], first[1:], strict=True)]
    sizes = np.array([len(x) for x in own], np.int64)
    return np.concatenate(own).astype(np.int64), np.cumsum(sizes) - sizes


def fit_linear(numbers: np.ndarray, starts: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Weights of a logistic regression on soft targets, the bias last.

    Proximal steps of adaptive size. A weight is never negative, so that no amount of other words hides an abusive one, and an absolute
    penalty leaves only features that the targets call for. Features of fewer than LEAST_TEXTS texts have none.
    """
    bias = 1 << FEATURE_BITS
    often = np.bincount(numbers, minlength=bias + 1) >= LEAST_TEXTS
    sizes = np.diff(np.append(starts, len(numbers)))
    rows = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
    keep = often[numbers] | (numbers == bias)
    numbers, rows = numbers[keep], rows[keep]
    starts = np.searchsorted(rows, np.arange(len(sizes)))
    w, seen = np.zeros(bias + 1), np.full(bias + 1, 1e-8)
    for _ in range(STEPS):
        p = 1 / (1 + np.exp(-np.clip(np.add.reduceat(w[numbers], starts), -30, 30)))
        grad = np.bincount(numbers, (p - target)[rows], bias + 1)
        seen += grad * grad
        step = 0.5 / np.sqrt(seen)
        w -= step * grad
        w[:bias] = np.maximum(w[:bias] - step[:bias] * (PENALTY * len(sizes)), 0)
    return w


def fit(texts: list[str], toxic: np.ndarray) -> np.ndarray:
    """Weights of the features of a text. Labels choose the lexicon of the voters; the label model's posteriors train the weights."""
    lexicon = choose_lexicon(texts, toxic)
    w = np.zeros((1 << FEATURE_BITS) + 1)
    if not lexicon or not toxic.any() or toxic.all():
        w[-1] = 4.0 if len(toxic) and toxic.all() else -4.0
        return w
    voters = Voters(lexicon)
    fired = np.array([voters.votes(t) for t in texts], np.float32)
    fired *= fired[toxic == 1].mean(0) >= 2 * fired[toxic == 0].mean(0)  # a pattern that speaks for neither class casts no vote
    numbers, starts, before = [], [], 0
    for _, part in chunks([], [t.encode() for t in texts]):
        found, at = text_features(part)
        numbers.append(found.astype(np.int32))
        starts.append(at + before)
        before += len(found)
    return fit_linear(np.concatenate(numbers), np.concatenate(starts), label_model(fired))


def toxicity(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every row of ``docs(doc_id, text, ...)``.

    The model is fitted on at most ``sample`` rows of either class of
    ``labels(doc_id, toxic, ...)`` outside the held-out fold, then each whole
    text is scored where it is read. Null and empty texts have no words and get
    the bias alone; repeated rows a row each. Without labels all scores are
    those of the bias of a clean text. Rows of ``labels`` with nulls are not used.
    """
    spark = docs.sparkSession
    usable = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).filter("doc_id IS NOT NULL AND toxic IN (0, 1)").filter(fold() != 0)
    # At most `sample` ids of a class, so the broadcast has a fixed bound.
    chosen = None
    for y in (0, 1):
        some = usable.filter(F.col("toxic") == y).groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
        chosen = some if chosen is None else chosen.unionByName(some)
    train = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("text IS NOT NULL").join(F.broadcast(chosen), "doc_id").select("text", "toxic")

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts, toxic = [], []
        for b in batches:
            texts += b.column(0).to_pylist()
            toxic += b.column(1).to_pylist()
        order = sorted(range(len(texts)), key=lambda i: (texts[i], toxic[i]))
        w = fit([texts[i] for i in order], np.array([toxic[i] for i in order], np.int8))
        at = np.flatnonzero(w)
        yield pa.RecordBatch.from_pydict({"at": pa.array(at), "w": pa.array(w[at])})

    found = arrays(train.repartition(1).mapInArrow(learn, "at long, w double"))  # a weight for each feature at most
    weights = np.zeros((1 << FEATURE_BITS) + 1)
    weights[-1] = -4.0
    if len(found["at"]):
        weights[:] = 0
        weights[found["at"]] = found["w"]
    shared = spark.sparkContext.broadcast(weights)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = shared.value
        for b in batches:
            for ids, texts in chunks(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist()):
                numbers, starts = text_features(texts)
                z = np.add.reduceat(w[numbers], starts)
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(1 / (1 + np.exp(-np.clip(z, -30, 30))))], names=["doc_id", "score"])

    bound_batches(spark)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    scored = rows.mapInArrow(score, "doc_id long, score double")
    return scored.select("doc_id", F.coalesce(fold() == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))
