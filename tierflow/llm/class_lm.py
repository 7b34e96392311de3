"""Class-based bigram language model: exchange clustering, class transitions, word emissions."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import Scratch, arrays, documents, fold, partitions, slices

#: The most frequent words, which exchange moves between classes, and rounds of that. Every further word is then put in its best class.
CORE = 1_500
ROUNDS = 6
#: Classes: the cube root of the number of different words, this many at least.
LEAST_CLASSES = 16
#: Words whose counts and classes every worker holds. Those of all others are joined; this moves work, not results.
FREQUENT = 60_000
#: Distinct words that a task holds before it hands them on.
FLUSH = 100_000


def tokens_of(text: bytes) -> list[bytes]:
    """Words between ASCII white space, A-Z lower-cased."""
    return text.lower().split()


def count_words(texts: DataFrame) -> DataFrame:
    """``word, n`` over all of ``texts(text)``: counted in the tasks that read, then by a shuffle of words."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def flush():
            return pa.RecordBatch.from_pydict({"word": pa.array(list(seen), pa.binary()), "n": pa.array(list(seen.values()), pa.int64())})

        for b in slices(batches):
            for text in b.column(0).cast(pa.binary()):
                seen.update(tokens_of(text.as_py()))
                if len(seen) > FLUSH:
                    yield flush()
                    seen.clear()
        yield flush()

    return texts.mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def _f(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def exchange_clusters(first: np.ndarray, second: np.ndarray, counts: np.ndarray, mass: np.ndarray, classes: int, rounds: int = ROUNDS) -> np.ndarray:
    """The class of each type, by moving one type at a time to where the likelihood of the type bigrams is largest.

    ``mass`` has the number of tokens of each type. Types start dealt out by
    frequency; the first of equal classes wins, so reruns agree.
    """
    types = len(mass)
    classes = min(classes, types)
    order = np.lexsort((np.arange(types), -mass))
    of = np.empty(types, np.int64)
    of[order] = np.arange(types) % classes
    pair = np.zeros((types, types))
    np.add.at(pair, (first, second), counts)
    onehot = np.eye(classes)[of]
    after, before = pair @ onehot, pair.T @ onehot
    matrix = onehot.T @ after
    total = onehot.T @ mass.astype(float)
    f = _f
    for _ in range(rounds):
        moved = 0
        for w in order:
            if not mass[w]:
                continue
            a, self_pairs, n = of[w], pair[w, w], float(mass[w])
            out, into = after[w].copy(), before[w].copy()
            matrix[a] -= out
            matrix[:, a] -= into
            matrix[a, a] += self_pairs
            out[a] -= self_pairs
            into[a] -= self_pairs
            total[a] -= n
            here = f(matrix)
            rows, cols = f(matrix + out) - here, f(matrix.T + into) - here.T
            own = np.diag(matrix)
            gain = rows.sum(1) - np.diag(rows) + cols.sum(1) - np.diag(cols) + f(own + out + into + self_pairs) - f(own) - 2 * (f(total + n) - f(total))
            best = int(np.argmax(gain))
            if gain[best] <= gain[a] + 1e-9 * abs(gain[a]):
                best = a
            if best != a:
                moved += 1
                of[w] = best
                after[:, a] -= pair[:, w]
                after[:, best] += pair[:, w]
                before[:, a] -= pair[w]
                before[:, best] += pair[w]
            matrix[best] += out
            matrix[:, best] += into
            matrix[best, best] += self_pairs
            total[best] += n
        if moved <= types // 500:
            break
    return of


class Core:
    """The core words and the end of a text as numbers; all other words have none."""

    def __init__(self, words: list[bytes]):
        self.number = {w: i for i, w in enumerate(words)}
        self.end = len(words)
        self.size = self.end + 1


def count_core_pairs(texts: DataFrame, core: Core) -> DataFrame:
    """``first, second, n`` of neighbouring core words and ends over all of ``texts(text)``; a text stands between two ends."""
    shared = texts.sparkSession.sparkContext.broadcast(core)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = shared.value
        get, wide = c.number.get, c.size + 1
        sums = None
        for b in slices(batches):
            held, size = [], 0
            for k, text in enumerate(b.column(0).cast(pa.binary())):
                row = np.array([c.end, *[get(w, c.size) for w in tokens_of(text.as_py())], c.end], np.int64)
                held.append(row[:-1] * wide + row[1:])
                size += len(row)
                if size > 200_000 or k == b.num_rows - 1:
                    if sums is None:
                        sums = np.zeros(wide * wide, np.int64)
                    values, counts = np.unique(np.concatenate(held), return_counts=True)
                    sums[values] += counts
                    held, size = [], 0
        if sums is not None:
            inner = sums.reshape(wide, wide)[: c.size, : c.size]
            first, second = np.nonzero(inner)
            yield pa.RecordBatch.from_pydict({"first": first.astype(np.int32), "second": second.astype(np.int32), "n": inner[first, second]})

    return texts.mapInArrow(count, "first int, second int, n long").groupBy("first", "second").agg(F.sum("n").alias("n"))


def count_neighbours(texts: DataFrame, core: Core, of: np.ndarray) -> DataFrame:
    """``word, codes, counts`` for every word outside the core: how often a core word of each class follows it (code: the class) or
    goes before it (code: the class and the number of classes). Counted in the tasks that read, a row a word."""
    classes = int(of.max()) + 1
    shared = texts.sparkSession.sparkContext.broadcast((core, of))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c, of = shared.value
        fresh = {w: i for w, i in c.number.items()}
        seen, keys = dict(fresh), []
        class_of = np.append(of[: c.end], of[c.end])

        def number(w: bytes) -> int:
            # Core words keep their numbers, the end has the next one, further words follow.
            n = seen.get(w)
            if n is None:
                n = seen[w] = len(seen) + 1
            return n

        def fold_up():
            values, counts = np.unique(np.concatenate(keys), return_counts=True) if keys else (np.zeros(0, np.int64),) * 2
            keys.clear()
            return values, counts

        totals: list[tuple[np.ndarray, np.ndarray]] = []

        def flush():
            totals.append(fold_up())
            values = np.concatenate([v for v, _ in totals])
            counts = np.concatenate([n for _, n in totals])
            totals.clear()
            values, back = np.unique(values, return_inverse=True)
            counts = np.bincount(back, counts, len(values)).astype(np.int64)
            words = [b""] * (len(seen) + 1 - c.size)
            for w, n in seen.items():
                if n >= c.size:
                    words[n - c.size] = w
            seen.clear()
            seen.update(fresh)
            owner = values // (2 * classes) - c.size
            edge = np.flatnonzero(np.diff(owner, prepend=-1))
            spans = pa.array(np.append(edge, len(owner)).astype(np.int32))
            lists = [pa.ListArray.from_arrays(spans, pa.array(x)) for x in ((values % (2 * classes)).astype(np.int16), counts)]
            return pa.RecordBatch.from_arrays([pa.array(words, pa.binary()).take(pa.array(owner[edge])), *lists], names=["word", "codes", "counts"])

        pending = 0
        for b in slices(batches):
            for text in b.column(0).cast(pa.binary()):
                row = np.array([c.end, *map(number, tokens_of(text.as_py())), c.end], np.int64)
                known = row < c.size
                after = np.flatnonzero(~known[:-1] & known[1:])
                before = np.flatnonzero(known[:-1] & ~known[1:])
                keys.append(row[after] * (2 * classes) + class_of[row[after + 1]])
                keys.append(row[before + 1] * (2 * classes) + classes + class_of[row[before]])
                pending += len(after) + len(before)
                if pending > 1 << 20:
                    totals.append(fold_up())
                    pending = 0
                if len(seen) > FLUSH + c.size:
                    yield flush()
                    pending = 0
        yield flush()

    return texts.mapInArrow(count, "word binary, codes array<smallint>, counts array<bigint>")


def best_classes(word: np.ndarray, code: np.ndarray, n: np.ndarray, words: int, matrix: np.ndarray, total: np.ndarray) -> np.ndarray:
    """For words ``0..words-1`` the class in which the likelihood of the class bigrams is largest, from their sparse neighbour counts."""
    classes = len(total)
    key, back = np.unique(word * (2 * classes) + code, return_inverse=True)
    n = np.bincount(back, n, len(key))
    word, code = key // (2 * classes), key % (2 * classes)
    gain = np.zeros((words, classes))
    after = code < classes
    columns = np.where(after[:, None], matrix[:, code % classes].T, matrix[code % classes, :])
    np.add.at(gain, word, _f(columns + n[:, None]) - _f(columns))
    # A class that stands on both sides counts once for both.
    both, left, right = np.intersect1d(key[after], key[~after] - classes, assume_unique=True, return_indices=True)
    w, c = both // (2 * classes), both % (2 * classes)
    x, y, m = n[after][left], n[~after][right], matrix[c, c]
    np.add.at(gain, (w, c), _f(m + x + y) - _f(m + x) - _f(m + y) + _f(m))
    mass = np.maximum(np.bincount(word[after], n[after], words), np.bincount(word[~after], n[~after], words))
    return (gain - 2 * (_f(total + mass[:, None]) - _f(total))).argmax(1)


def insert_words(neighbours: DataFrame, matrix: np.ndarray, total: np.ndarray) -> DataFrame:
    """``word, class`` for every word of ``neighbours(word, codes, counts)``: words come sorted, so those of a batch are judged together."""
    shared = neighbours.sparkSession.sparkContext.broadcast((matrix, total))

    def insert(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matrix, total = shared.value
        held: list[pa.RecordBatch] = []

        def judge(rows: pa.Table):
            words = rows.column(0).combine_chunks().dictionary_encode()
            codes, counts = (rows.column(k).combine_chunks() for k in (1, 2))
            word = np.repeat(words.indices.to_numpy().astype(np.int64), codes.value_lengths().to_numpy())
            found = best_classes(word, codes.flatten().to_numpy().astype(np.int64), counts.flatten().to_numpy(), len(words.dictionary), matrix, total)
            return pa.RecordBatch.from_arrays([words.dictionary, pa.array(found.astype(np.int32))], names=["word", "class"])

        for b in batches:
            for at in range(0, b.num_rows, 5_000):
                held.append(b.slice(at, 5_000))
                rows = pa.Table.from_batches(held)
                words = rows.column(0)
                if words[0].as_py() == words[-1].as_py():
                    continue
                # The last word may go on.
                cut = len(words) - 1
                last = words[cut].as_py()
                while words[cut - 1].as_py() == last:
                    cut -= 1
                yield judge(rows.slice(0, cut))
                held = rows.slice(cut).to_batches()
        if held:
            yield judge(pa.Table.from_batches(held))

    dealt = neighbours.repartition(partitions(neighbours.sparkSession), "word").sortWithinPartitions("word")
    return dealt.mapInArrow(insert, "word binary, class int")


class ClassModel:
    """Log-probabilities of classes after classes, and what each class takes off a word's log count."""

    def __init__(self, jump: np.ndarray, tokens: np.ndarray, words: np.ndarray):
        """``jump``: counts of classes after classes; ``tokens`` and different ``words`` of each class."""
        room = tokens + 0.5 * (words + 1)  # the words of a class, and one unknown word
        alone = room / room.sum()
        seen, ways = jump.sum(1, keepdims=True), (jump > 0).sum(1, keepdims=True)
        keep = np.divide(seen, seen + ways, out=np.zeros_like(seen), where=seen > 0)
        share = np.divide(jump, seen, out=np.zeros_like(jump), where=seen > 0)
        self.jump = np.log10(keep * share + (1 - keep) * alone)
        self.room = np.log10(room)

    def fixed(self, classes: np.ndarray) -> float:
        """Of a text's classes, from the end before it to the end after it: all but the log counts of its words."""
        return float(self.jump[classes[:-1], classes[1:]].sum() - self.room[classes[1:]].sum())


def class_table(learn: DataFrame, vocabulary: DataFrame, texts: int, kinds: int, scratch: Scratch) -> tuple[DataFrame, int]:
    """``word, n, class`` of every word of ``vocabulary(word, n)``, and the class of a text's end.

    Exchange clustering settles the core; each further word then goes where it fits best among the classes of the core.
    """
    spark = learn.sparkSession
    core_words = vocabulary.orderBy(F.desc("n"), "word").limit(CORE).collect()
    core = Core([bytes(r.word) for r in core_words])
    mass = np.array([*(r.n for r in core_words), texts], np.int64)
    pairs = arrays(count_core_pairs(learn, core))  # at most core.size ** 2 rows
    first, second, n = (pairs[c].astype(np.int64) for c in ("first", "second", "n"))
    of = exchange_clusters(first, second, n, mass, max(LEAST_CLASSES, round(kinds ** (1 / 3))))
    classes = int(of.max()) + 1
    matrix = np.zeros((classes, classes))
    np.add.at(matrix, (of[first], of[second]), n)
    found = insert_words(count_neighbours(learn, core, of), matrix, np.bincount(of, mass, classes).astype(float))
    settled = spark.createDataFrame([(bytearray(r.word), int(c)) for r, c in zip(core_words, of, strict=False)], "word binary, class int")
    # A word that never stands beside one of the core goes to the class of the least common core word.
    table = vocabulary.join(found.unionByName(settled), "word", "left").select("word", "n", F.coalesce("class", F.lit(int(of[core.end - 1] if core_words else of[core.end]))).alias("class"))
    return scratch.keep(table, "classes"), int(of[core.end])


def score_texts(docs: DataFrame, learn: DataFrame) -> DataFrame:
    """Rows of ``docs(row, doc_id, held_out, text)`` with the counts and scores of a model learned from ``learn(text)``, those that are not held out."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "class-lm")
    vocabulary = scratch.keep(count_words(learn), "vocabulary")
    texts = learn.count()
    words, tokens = vocabulary.agg(F.count(F.lit(1)), F.coalesce(F.sum("n"), F.lit(0))).first()
    total, kinds = tokens + texts, words + (texts > 0)
    table, end_class = class_table(learn, vocabulary, texts, kinds, scratch)
    sizes = table.groupBy("class").agg(F.sum("n").alias("tokens"), F.count(F.lit(1)).alias("words")).collect()  # a row a class
    classes = max([end_class, *(r["class"] for r in sizes)]) + 1
    class_tokens, class_words = np.zeros(classes), np.zeros(classes)
    for r in sizes:
        class_tokens[r["class"]], class_words[r["class"]] = r.tokens, r.words
    class_tokens[end_class] += texts
    class_words[end_class] += texts > 0
    # Unknown words go where most different words are.
    unknown = int(class_words.argmax())
    top = arrays(table.orderBy(F.desc("n"), "word").limit(FREQUENT))
    shared = spark.sparkContext.broadcast(({bytes(w): i for i, w in enumerate(top["word"])}, top["n"], top["class"].astype(np.int64), texts))

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frequent, counts_of, class_of, ends = shared.value
        end, get = len(frequent), frequent.get
        logs = np.log10(np.r_[counts_of, ends, 0.0] + 0.5)
        kinds = np.r_[class_of, end_class, -1].astype("<i2")
        for b in slices(batches):
            known, sizes, counted, codes, rare, places, offsets = [], [], [], [], [], [], [0]
            for text in b.column(1).cast(pa.binary()):
                words = tokens_of(text.as_py())
                spots = np.array([end, *[get(w, -1) for w in words], end], np.int64)
                missing = np.flatnonzero(spots < 0)
                codes.append(kinds[spots].tobytes())
                counts = logs[spots[1:]]
                counts[missing - 1] = 0
                rare += [words[k - 1] for k in missing.tolist()]
                places.append(missing)
                offsets.append(len(rare))
                counted.append(float(counts.sum()))
                sizes.append(len(words) + 1)
                known.append(len(words) - len(missing) + (ends > 0))
            spans = pa.array(np.array(offsets, np.int32))
            yield pa.RecordBatch.from_arrays(
                [
                    b.column(0), b.column(2), b.column(3), pa.array(sizes, pa.int64()), pa.array(known, pa.int64()), pa.array(counted, pa.float64()), pa.array(codes, pa.binary()),
                    pa.ListArray.from_arrays(spans, pa.array(rare, pa.binary())), pa.ListArray.from_arrays(spans, pa.array(np.concatenate(places) if places else np.zeros(0), pa.int32())),
                ],
                names=["row", "doc_id", "held_out", "n_tokens", "known", "counted", "codes", "rare", "places"],
            )

    schema = "row long, doc_id long, held_out boolean, n_tokens long, known long, counted double, codes binary, rare array<binary>, places array<int>"
    coded = scratch.keep(docs.select("row", "text", "doc_id", "held_out").mapInArrow(code, schema), "coded")
    least = int(top["n"][-1]) if len(top["n"]) == FREQUENT else 0
    others = table.filter(F.col("n") <= least)
    spread = coded.select("row", F.explode(F.arrays_zip("rare", "places")).alias("w")).select("row", F.col("w.rare").alias("word"), F.col("w.places").alias("place"))
    found = spread.join(others, "word", "left").select("row", "place", F.coalesce("class", F.lit(unknown)).cast("int").alias("class"), F.coalesce("n", F.lit(0)).alias("n"))
    holes = found.groupBy("row").agg(
        F.collect_list(F.struct("place", "class")).alias("fill"), F.sum(F.log10(F.col("n") + 0.5)).alias("more"), F.count_if(F.col("n") > 0).alias("more_known")
    )
    rows = coded.drop("rare", "places").join(holes, "row", "left")

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            out = []
            fills = b.column(b.num_columns - 1)
            for codes, own in zip(b.column(b.num_columns - 2), fills, strict=True):
                row = np.frombuffer(codes.as_py(), "<i2").copy()
                if own.is_valid:
                    row[own.values.field(0).to_numpy()] = own.values.field(1).to_numpy()
                out.append(row.tobytes())
            yield pa.RecordBatch.from_arrays([*b.columns[:-2], pa.array(out, pa.binary())], names=[*b.schema.names[:-2], "codes"])

    word_logs = F.col("counted") + F.coalesce("more", F.lit(0.0))
    filled = rows.select("row", "doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("more_known", F.lit(0))).cast("long").alias("n_known"), word_logs.alias("word_logs"), "codes", "fill")
    filled = scratch.keep(filled.mapInArrow(fill, "row long, doc_id long, held_out boolean, n_tokens long, n_known long, word_logs double, codes binary"), "filled")
    scratch.drop_all_but("filled")

    def jumps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros(classes * classes, np.int64)
        for b in batches:
            for codes in b.column(0):
                row = np.frombuffer(codes.as_py(), "<i2").astype(np.int64)
                np.add.at(sums, row[:-1] * classes + row[1:], 1)
        at = np.flatnonzero(sums)
        yield pa.RecordBatch.from_pydict({"at": at, "n": sums[at]})

    counted = arrays(filled.filter("NOT held_out").select("codes").mapInArrow(jumps, "at long, n long").groupBy("at").agg(F.sum("n").alias("n")))  # at most classes ** 2 rows
    jump = np.zeros(classes * classes)
    jump[counted["at"]] = counted["n"]
    model = spark.sparkContext.broadcast(ClassModel(jump.reshape(classes, classes), class_tokens, class_words))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model.value
        for b in batches:
            fixed = [m.fixed(np.frombuffer(x.as_py(), "<i2").astype(np.int64)) for x in b.column(5)]
            yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(fixed, pa.float64())], names=["doc_id", "held_out", "n_tokens", "n_known", "word_logs", "fixed"])

    scored = filled.select("doc_id", "held_out", "n_tokens", "n_known", "word_logs", "codes").mapInArrow(score, "doc_id long, held_out boolean, n_tokens long, n_known long, word_logs double, fixed double")
    room = float(np.log10(total + 0.5 * (kinds + 1)))
    return scored.select(
        "doc_id",
        "held_out",
        "n_tokens",
        "n_known",
        F.lit(int(total)).cast("long").alias("train_tokens"),
        (F.col("word_logs") - F.col("n_tokens") * room).alias("base_score"),
        (F.col("word_logs") + F.col("fixed")).alias("score"),
    )


def class_lm_scores(docs: DataFrame) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` for every row of ``docs(doc_id, text, ...)``.

    Words and neighbouring types are counted over all rows outside the held-out
    fold; classes come from exchange clustering of the most frequent words, and every other word of these rows is put in
    the class that suits its neighbours best. The probability of a token is that of its class after
    the class before it, times its smoothed share of the class, which leaves room
    for one unknown word. Transitions are interpolated with the classes' shares.
    Null is an empty text, which still has its end; a null id counts as outside the held-out fold;
    repeated rows count and score each. Other columns are not read. Without rows to learn from all tokens are unknown.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("held_out", F.coalesce(fold() == 1, F.lit(False)))
    learn = rows.filter("NOT held_out").select("text")
    return score_texts(rows.withColumn("row", F.monotonically_increasing_id()), learn)


def op6_class_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return class_lm_scores(documents(spark, sf_dir).select("doc_id", "text"))
