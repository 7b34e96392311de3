"""The training-data operators against brute force, on given tables and on odd rows."""

from __future__ import annotations

import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.llm import brute
from tierflow.llm import catalog, class_lm, decontaminate, exact_dedup, html_extract, mixing, ngram_join, quality, shared, substring_dedup, token_counts, toxicity

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, salt string, n string, id string, words string"


def vocabulary(seed=1, n=400):
    r = random.Random(seed)
    return ["".join(r.choice("abcdeéfghiñ") for _ in range(r.randint(1, 8))) for _ in range(n)]


def odd_documents(spark):
    """Nulls, empty and white texts, a very long text, ties, copies, near copies, repeated passages, clashing columns."""
    r, v = random.Random(7), vocabulary()
    base = [r.choice(v) for _ in range(120)]
    passage = [r.choice(v) for _ in range(30)]
    texts = [None, "", " \t\n", "one", "One two THREE", "one two three"]
    for k in range(12):
        w = list(base)
        for _ in range(k % 4):
            w[r.randrange(len(w))] = r.choice(v)
        texts.append(" ".join(w))
    texts += [" ".join(base), "  ".join(base), " ".join(base) + "\n"]
    for k in range(6):
        own = [r.choice(v) for _ in range(40)]
        texts.append("\n".join([*own[:20], *passage, *own[20:]]))
    texts.append(" ".join(r.choice(v) for _ in range(30_000)))
    texts.append("ab " * 200)
    texts += [" ".join(passage)] * 3
    rows = [(i * 3, t, (None, "en", "fr")[i % 3], (None, "a", "b", "")[i % 4], None if t is None else len(t), "x", "n", "i", "w") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3), [(a, t) for a, t, *_ in rows]


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def found(df, key, *columns):
    return {r[key]: tuple(r[c] for c in columns) for r in df.collect()}


def test_ngram_join_against_all_pairs(spark):
    docs, rows = odd_documents(spark)
    assert found(ngram_join.ngram_jaccard_components(docs), "doc_id", "n_shingles", "component_id") == brute.components(rows)
    assert found(ngram_join.ngram_jaccard_components(docs, 5, 80), "doc_id", "n_shingles", "component_id") == brute.components(rows, 5, 80)
    assert ngram_join.ngram_jaccard_components(empty(spark)).count() == 0


def test_ngram_join_loses_no_link_at_the_threshold(spark):
    r, v = random.Random(3), vocabulary(3, 5000)
    rows = []
    for k in range(60):
        w = [r.choice(v) for _ in range(r.choice((8, 20, 60, 150)))]
        rows.append((len(rows), " ".join(w)))
        for _ in range(3):
            for _ in range(max(1, len(w) // 60)):
                w[r.randrange(len(w))] = r.choice(v)
            rows.append((len(rows), " ".join(w)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert found(ngram_join.ngram_jaccard_components(docs), "doc_id", "n_shingles", "component_id") == brute.components(rows)


def test_ngram_join_rows_without_id_or_repeated(spark):
    docs = spark.createDataFrame([(None, "a b c d e"), (1, "a b c d e"), (1, "a b c d e"), (2, "a b c d e")], "doc_id long, text string")
    rows = sorted(ngram_join.ngram_jaccard_components(docs).collect(), key=str)
    assert [(r.doc_id, r.component_id) for r in rows] == [(1, 1), (1, 1), (2, 1), (None, None)]


def test_mixing(spark):
    docs, rows = odd_documents(spark)
    out = mixing.mix_schedule(docs).collect()
    sizes = {i: len(brute.words(t)) for i, t in rows}
    assert {r.doc_id: r.size for r in out} == sizes
    assert all(0 <= r.taken <= 2 * r.size and r.taken % max(r.size, 1) == 0 for r in out)
    assert abs(sum({r.source: r.target for r in out}.values()) - 1.5 * sum(sizes.values())) < 1e-6
    assert sum(r.taken for r in out) <= 1.5 * sum(sizes.values())
    assert all(r.target <= 2 * r.source_size + 1e-9 for r in out)
    assert sorted(map(str, out)) == sorted(map(str, mixing.mix_schedule(docs).collect()))
    assert mixing.mix_schedule(empty(spark)).count() == 0
    served = mixing.serve(docs).collect()
    assert sum(len(brute.words(r.text)) for r in served) == sum(r.taken for r in out)


def test_served_rows_with_one_id_come_once_a_copy(spark):
    rows = [(1, "a b", "s", "k")] * 3 + [(1, "a b c", "s", "k"), (2, "c", "t", "k"), (None, "d e", None, "k")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, finish string")
    plan, served = mixing.mix_schedule(docs).collect(), mixing.serve(docs).collect()
    assert len(served) == sum(r.taken // r.size for r in plan if r.size)


def test_mixing_comes_near_targets(spark):
    out = mixing.op2_mix_sources(spark, SF).collect()
    sources = {r.doc_id: r.source for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    taken, goal, largest = {}, {}, {}
    for r in out:
        s = sources[r.doc_id]
        taken[s] = taken.get(s, 0) + r.taken
        goal[s], largest[s] = r.target, max(largest.get(s, 0), r.size)
    assert all(abs(taken[s] - goal[s]) <= 2 * max(largest.values()) for s in goal)


def test_decontamination(spark):
    r, v = random.Random(5), vocabulary(5, 3000)
    items = [(k, " ".join(r.choice(v) for _ in range(30))) for k in range(8)] + [(8, None), (9, ""), (10, "tiny item")]
    docs, leaks = [], set()
    for k in range(80):
        w = [r.choice(v) for _ in range(100)]
        if k % 4 == 0:
            copy = items[k % 8][1].split()
            for _ in range(k % 3 * 2):
                copy[r.randrange(len(copy))] = r.choice(v)
            w[50:50] = copy
            leaks.add((k, k % 8))
        docs.append((k, " ".join(w).upper() if k % 8 == 0 else " ".join(w)))
    docs += [(200, None), (201, ""), (202, "here is a Tiny item.")]
    leaks.add((202, 10))
    table, bench = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    assert {(x.doc_id, x.item_id) for x in decontaminate.contaminated(table, bench).collect()} == leaks
    kept = {x.doc_id for x in decontaminate.drop_contaminated(table, bench).collect()}
    assert kept == {i for i, _ in docs} - {i for i, _ in leaks}
    assert decontaminate.contaminated(table, bench.limit(0)).count() == 0
    assert decontaminate.contaminated(empty(spark), bench).count() == 0


def test_decontamination_finds_any_number_of_equal_copies(spark):
    r, v = random.Random(7), vocabulary(7, 3000)
    whole = [r.choice(v) for _ in range(36)]
    edited = [*whole[:9], "x1", *whole[10:18], "x2", *whole[19:27], "x3", *whole[28:]]
    for many, other in ((edited, edited), (whole[:25], whole[:25]), (edited, whole)):
        docs = [(k, " ".join([*(r.choice(v) for _ in range(20)), *(many if k >= 5 else other), *(r.choice(v) for _ in range(20))])) for k in range(1000)]
        docs += [(k, " ".join([*(r.choice(v) for _ in range(20)), *whole[:5], *(r.choice(v) for _ in range(20))])) for k in range(1000, 1100)]
        out = decontaminate.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(1, " ".join(whole))], "item_id long, text string"))
        assert {x.doc_id for x in out.collect()} == set(range(1000))


def test_seeds_find_what_exhaustive_alignment_finds(spark):
    """Every item of the given benchmark aligned with every given document, without seeds."""
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect() if r.text and len(r.text) < 4000]
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect() if r.text][:40]
    items = decontaminate.Items([(i, t.lower()) for i, t in bench])
    hashes, _, _, first, _ = decontaminate.word_hashes([t.lower().encode() for _, t in docs], lower=True, bare=True)
    want = set()
    for (i, _), a, b in zip(docs, first[:-1], first[1:], strict=True):
        for (k, _), w in zip(bench, items.words, strict=True):
            # No alignment scores more than the words in common.
            if len(w) and np.isin(w, hashes[a:b]).sum() >= decontaminate.THRESHOLD * len(w) and decontaminate.align(w, hashes[a:b])[0] >= decontaminate.THRESHOLD * len(w):
                want.add((i, k))
    table, tests = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(bench, "item_id long, text string")
    found = {(x.doc_id, x.item_id) for x in decontaminate.contaminated(table, tests).collect()}
    assert want and found <= want and len(found) >= 0.9 * len(want)


def test_decontamination_of_rows_without_id_or_repeated(spark):
    item = " ".join(f"t{i}" for i in range(20))
    docs = spark.createDataFrame([(None, item), (1, item), (1, item), (2, "other words")], "doc_id long, text string")
    bench = spark.createDataFrame([(5, item), (5, item), (None, item)], "item_id long, text string")
    out = decontaminate.contaminated(docs, bench).collect()
    assert len(out) == 9 and {r.doc_id for r in out} == {None, 1}
    assert [r.doc_id for r in decontaminate.drop_contaminated(docs, bench).collect()] == [2]


def test_alignment_is_the_textbook_one():
    r = random.Random(2)
    for _ in range(50):
        a, b = ([r.randrange(5) for _ in range(r.randint(1, 12))] for _ in range(2))
        table = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a, 1):
            for j, y in enumerate(b, 1):
                table[i][j] = max(0, table[i - 1][j - 1] + (1 if x == y else -1), table[i - 1][j] - 1, table[i][j - 1] - 1)
        assert decontaminate.align(np.array(a), np.array(b))[0] == max(map(max, table))


def test_quality(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    out = quality.classify_quality(docs, labels)
    kept = found(out, "doc_id", "kept")
    assert len(kept) == docs.count()
    marks = {r.doc_id: r.quality for r in labels.collect()}
    assert sum(kept[i][0] for i, q in marks.items() if q == 1) >= 0.95 * sum(marks.values())
    stage = quality.keep_quality(docs, labels)
    assert stage.columns == docs.columns
    assert {r.doc_id for r in stage.collect()} == {i for i, (k,) in kept.items() if k}
    odd, rows = odd_documents(spark)
    assert quality.classify_quality(odd, labels.limit(0)).filter("kept").count() == len(rows)
    assert quality.classify_quality(empty(spark), labels).count() == 0


def test_quality_drops_bad_documents(spark):
    d = "/root/testdata/sf0.1"
    out = quality.op4_quality_classifier(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id")
    bad, gone = out.filter("quality = 0").agg(F.count("*"), F.count_if(~F.col("kept"))).first()
    good, lost = out.filter("quality = 1").agg(F.count("*"), F.count_if(~F.col("kept"))).first()
    assert gone >= 0.85 * bad and lost <= 0.02 * good


def test_quality_is_fitted_on_all_trusted_texts_of_its_half(spark, monkeypatch):
    monkeypatch.setattr(quality, "BROADCAST_IDS", 9_000, raising=False)
    docs = spark.range(50_000).select(F.col("id").alias("doc_id"), F.concat(F.lit("t"), F.col("id").cast("string")).alias("text"))
    labels = spark.range(50_000).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality"), F.lit(0).alias("toxic"))
    n, size = docs.filter("crc32(cast(doc_id AS string)) % 2 = 0").agg(F.count("*"), F.sum(F.length("text"))).first()
    assert n > 20_000
    assert quality.fit_quality(docs, labels).counts.sum() == size


def test_quality_of_repeated_rows_and_rows_without_id(spark):
    labels = spark.createDataFrame([(1, 1, 0), (2, None, None), (None, 1, 0)], "doc_id long, quality int, toxic int")
    docs = spark.createDataFrame([(1, "a b", "en"), (1, "a b", "en"), (None, "a b", None), (2, None, "en")], "doc_id long, text string, lang string")
    out = quality.classify_quality(docs, labels).collect()
    assert len(out) == 4 and len({r.score for r in out if r.doc_id != 2}) == 1


def test_kneser_ney_is_the_recursive_one():
    r = np.random.default_rng(2)
    text = r.integers(0, 5, 300).tolist()
    codes = [text[i] * 25 + text[i + 1] * 5 + text[i + 2] for i in range(298)]
    grams, counts = np.unique(codes, return_counts=True)
    table = quality.kneser_ney(grams, counts, 3, 5)
    p = brute.kneser_ney(text, 5, 3, lambda n: quality.discounts(np.array(n)))
    for code in range(125):
        assert abs(table[code] - p((code // 25, code // 5 % 5), code % 5, 0)) < 1e-5


def test_kneser_ney_sums_to_one():
    r = np.random.default_rng(1)
    grams, counts = np.unique(r.zipf(1.4, 5000) % 8**4, return_counts=True)
    table = quality.kneser_ney(grams, counts, 4, 8).astype(float).reshape(-1, 8)
    assert np.allclose(table.sum(1), 1, atol=1e-4) and (table > 0).all()


def test_quality_model_knows_every_byte(spark):
    """Bytes that are rare in trusted text have counts of their own; digits are one symbol."""
    r = np.random.default_rng(3)
    text = "".join(chr(c) for c in r.integers(32, 127, 600)) + "11 11 11 27 ø" * 5
    labels = spark.range(40).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality"), F.lit(0).alias("toxic")).filter("crc32(cast(doc_id AS string)) % 2 = 0").limit(1)
    model = quality.fit_quality(labels.select("doc_id", F.lit(text).alias("text"), F.lit("en").alias("lang")), labels)

    def raw(t):
        return [255] * 3 + [48 if 48 <= c < 58 else c for c in t.encode()]

    p = brute.kneser_ney(raw(text), 256, 4, lambda n: quality.discounts(np.array(n)))

    def total(t):
        x = raw(t)
        return -sum(np.log10(p(tuple(x[i - 3 : i]), x[i], 0)) for i in range(3, len(x)))

    average, k = total(text) / len(text.encode()), quality.AVERAGE_BYTES
    texts = [text[:80], "11 11", "(|)", "ø", "é", "{~}", "", "\0a"]
    want = [(k * average + total(t)) / (k + len(t.encode())) for t in texts]
    assert np.allclose(model.scores([t.encode() for t in texts]), want, rtol=2e-3)
    assert len({round(x, 4) for x in want}) == len(texts)


def test_substring_dedup(spark):
    docs, rows = odd_documents(spark)
    assert found(substring_dedup.substring_dedup(docs), "doc_id", "n_words", "n_removed", "kept_sha256") == brute.substring(rows)
    assert substring_dedup.substring_dedup(empty(spark)).count() == 0


def test_substring_dedup_of_rows_without_id_or_with_one_id(spark):
    w, v = (" ".join(f"{x}{i}" for i in range(30)) for x in "wv")
    rows = [(1, w), (2, w + " x y"), (2, v), (2, v), (2, "q " + v), (None, v), (None, v + " z"), (2**63 - 1, w + " k")]
    out = substring_dedup.substring_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    # The same rows under ids of their own, in the order of documents: rows that repeat both are one document.
    digest = lambda t: hashlib.sha256(t.encode()).hexdigest()
    order = sorted({(i is None, i or 0, digest(t), t) for i, t in rows})
    want = brute.substring([(k, t) for k, (_, _, _, t) in enumerate(order)])
    place = {(None if none else i, t): k for k, (none, i, _, t) in enumerate(order)}
    assert sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in out) == sorted((str(i), *want[place[i, t]]) for i, t in rows)


def test_first_occurrences_by_brute_force():
    r = random.Random(8)
    passages = [(" ".join(r.choice("abc") for _ in range(r.randint(6, 14))), (i, 0), 0) for i in range(40)]
    first = {}
    for words, i, _ in passages:
        w = words.split()
        for o in range(len(w) - 5):
            first.setdefault(tuple(w[o : o + 6]), (i, o))
    found = substring_dedup.first_occurrences(passages, 6)
    assert found == [[first[tuple(words.split()[o : o + 6])] for o in range(len(words.split()) - 5)] for words, _, _ in passages]


def test_substring_dedup_of_phrases_with_many_passages(spark, monkeypatch):
    docs, rows = odd_documents(spark)
    monkeypatch.setattr(substring_dedup, "SHARD", 1)
    assert found(substring_dedup.substring_dedup(docs), "doc_id", "n_words", "n_removed", "kept_sha256") == brute.substring(rows)


def test_class_lm(spark):
    docs, rows = odd_documents(spark)
    out = class_lm.class_lm_scores(docs).collect()
    want = brute.base_scores(rows)
    for r in out:
        n, known, train, base = want[r.doc_id]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (n, known, train)
        assert abs(r.base_score - base) < 1e-6 * max(1, abs(base))
        assert r.score <= 0
    assert class_lm.class_lm_scores(empty(spark)).count() == 0


def test_class_lm_beats_the_base_on_held_out_texts(spark):
    out = class_lm.op6_class_lm(spark, "/root/testdata/sf0.01").filter("held_out").agg(F.sum("score").alias("s"), F.sum("base_score").alias("b")).first()
    assert out.s > out.b


def test_class_model_sums_to_one():
    tokens, words = np.array([10.0, 4, 2]), np.array([4.0, 2, 1])
    m = class_lm.ClassModel(np.array([[3.0, 5, 2], [3, 0, 1], [0, 0, 0]]), tokens, words)
    assert np.allclose((10.0**m.jump).sum(1), 1)
    # The words of a class and one unknown word share all of it.
    assert np.allclose((tokens + 0.5 * words + 0.5) / 10.0**m.room, 1)


def test_class_scores_are_the_counted_ones(spark, monkeypatch):
    """Words of three ranks: exchanged, inserted and held by all workers, inserted and joined."""
    monkeypatch.setattr(class_lm, "CORE", 30)
    monkeypatch.setattr(class_lm, "FREQUENT", 60)
    docs, rows = odd_documents(spark)
    learn = docs.filter(F.crc32(F.col("doc_id").cast("string")) % 5 != 1).select(F.coalesce("text", F.lit("")).alias("text"))
    vocabulary = class_lm.count_words(learn).cache()
    table, end = class_lm.class_table(learn, vocabulary, learn.count(), vocabulary.count() + 1, shared.Scratch(spark, "test"))
    of = {bytes(r.word).decode(): r["class"] for r in table.collect()} | {None: end}
    assert len(of) == vocabulary.count() + 1
    want = brute.class_scores(rows, of, max(of.values()) + 1)
    for r in class_lm.class_lm_scores(docs).collect():
        assert abs(r.score - want[r.doc_id]) < 1e-6 * max(1, abs(want[r.doc_id]))


def test_insertion_is_the_best_of_all_classes():
    """The sparse gain against the likelihood computed anew with the word in each class."""
    r = np.random.default_rng(5)
    matrix = r.integers(0, 30, (5, 5)).astype(float)
    total = matrix.sum(1) + r.integers(1, 9, 5)
    out, into = r.integers(0, 4, (40, 5)), r.integers(0, 4, (40, 5))
    f = lambda x: np.where(x > 0, x * np.log(np.maximum(x, 1)), 0)
    want = []
    for a, b in zip(out, into, strict=True):
        gains = []
        for c in range(5):
            m = matrix.copy()
            m[c] += a
            m[:, c] += b
            gains.append(f(m).sum() - 2 * (f(total[c] + max(a.sum(), b.sum())) - f(total[c])))
        want.append(int(np.argmax(gains)))
    word, code = np.nonzero(np.hstack([out, into]))
    n = np.hstack([out, into])[word, code].astype(float)
    rows = out.any(1) | into.any(1)
    found = class_lm.best_classes(word, code, n, 40, matrix, total)
    assert found[rows].tolist() == np.array(want)[rows].tolist()


def test_class_lm_rows_without_id_or_repeated(spark):
    docs = spark.createDataFrame([(None, "a b"), (1, "a b"), (1, "a b"), (2, None)], "doc_id long, text string")
    out = class_lm.class_lm_scores(docs).collect()
    assert sorted((str(r.doc_id), r.n_tokens) for r in out) == [("1", 3), ("1", 3), ("2", 1), ("None", 3)]
    assert {r.held_out for r in out if r.doc_id is None} == {False}


def test_token_counts_are_the_library_s(spark):
    docs, rows = odd_documents(spark)
    extra = [(900, "Ça va <|endoftext|> it's   l'été x", None, None, 0, "", "", "", ""), (901, "á é\x1c b", None, None, 0, "", "", "", "")]
    docs = docs.unionByName(spark.createDataFrame(extra, SCHEMA))
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(token_counts.vocabulary_path("word_bpe_49k.json"))
    want = {}
    for i, text in [*rows, *((a, b) for a, b, *_ in extra)]:
        n = len(t.encode(text or "", add_special_tokens=False))
        want[i] = (len((text or "").encode()), n, n > 2048)
    assert found(token_counts.count_tokens(docs), "doc_id", "n_bytes", "n_tokens", "over_limit") == want
    assert token_counts.count_tokens(empty(spark)).count() == 0


def test_vocabulary_whose_tokens_carry_white_space_is_refused(spark):
    token_counts.require_pieces("word_bpe_49k.json")
    with pytest.raises(ValueError):
        token_counts.count_tokens(empty(spark), "byte_bpe_50k.json")


def test_token_counts_of_rows_without_id_or_repeated(spark):
    docs = spark.createDataFrame([(None, "a b"), (1, "a b"), (1, "a b"), (2, None)], "doc_id long, text string")
    assert sorted((str(r.doc_id), r.n_tokens > 0) for r in token_counts.count_tokens(docs).collect()) == [("1", True), ("1", True), ("2", False), ("None", True)]


def test_toxicity(spark):
    d = "/root/testdata/sf0.1"
    out = toxicity.op8_toxicity(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id")
    held = out.filter("held_out")
    toxic, caught = held.filter("toxic = 1").agg(F.count("*"), F.sum("predicted")).first()
    clean, wrong = held.filter("toxic = 0").agg(F.count("*"), F.sum("predicted")).first()
    assert caught >= 0.75 * toxic and wrong <= 0.02 * clean
    docs, rows = odd_documents(spark)
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    scores = toxicity.toxicity(docs, labels).collect()
    assert len(scores) == len(rows) and all(0 <= r.score < 0.5 for r in scores)
    assert toxicity.toxicity(empty(spark), labels).count() == 0


def test_toxicity_of_rows_without_id_or_repeated(spark):
    texts = ["what a fine day it is", "you are such a zzbad person", "nothing to see here", "zzbad zzbad and more"]
    rows = [(i, texts[i % 4] + f" w{i}") for i in range(400)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)] + [(None, 1), (7, None)], "doc_id long, toxic int")
    docs = spark.createDataFrame([*rows, (None, texts[1]), (1, texts[1]), (1, texts[1]), (9999, ""), (9998, None)], "doc_id long, text string")
    out = toxicity.toxicity(docs, labels).collect()
    assert len(out) == 405 and all(r.predicted == 1 for r in out if r.doc_id in (None, 1))
    assert {r.predicted for r in out if r.doc_id in (9998, 9999)} == {0}


def test_linear_model_sees_words_that_no_voter_has():
    texts = [f"plain words number {i}" for i in range(60)] + [f"slurx slury number {i}" for i in range(20)]
    w = toxicity.fit_linear(*toxicity.text_features([t.encode() for t in texts]), np.r_[np.zeros(60), np.ones(20)])
    numbers, starts = toxicity.text_features([b"slury alone", b"plain alone"])
    assert (w[:-1] >= 0).all() and (np.add.reduceat(w[numbers], starts) > 0).tolist() == [True, False]


PAGES = [
    (None, ""),
    ("", ""),
    ("   ", ""),
    ("plain text", "plain text"),
    ("<html><body><nav><a href=/>Home</a></nav><article><h1>T &amp; U</h1><p>One <b>two</b>\n three.<p>Four<br>five</article><footer>x</footer></body></html>", "T & U\nOne two three.\nFour five"),
    ("<body><div class='post'><p>First paragraph with many words in it, to be sure.</p><p>Second &lt;one&gt; here with many words as well.</p></div><div id=sidebar>no no no</div><section class=comments><p>nice</p></section></body>", "First paragraph with many words in it, to be sure.\nSecond <one> here with many words as well."),
    ("<main><ul><li>a<li>b</ul><script>if (a < b) { x = '<p>no</p>' }</script><style>p{}</style><!-- <p>no</p> --></main>", "a\nb"),
    ("<article><p>open <i>never closed", "open never closed"),
    ("<body><div class='content has-sidebar'><p>A long text that is the article of this page, really.</p><p>More of it.</p></div><div>tiny</div></body>", "A long text that is the article of this page, really.\nMore of it."),
    ("<body><div class='story share-enabled'><p>A long text that is the article.</p><p>More of it here.</p></div></body>", "A long text that is the article.\nMore of it here."),
    ("<body><div class='ad'>Buy this thing now, it is a very good thing to buy.</div><div><h1>Title</h1><p>Short.</p></div></body>", "Title\nShort."),
]


@pytest.mark.parametrize("html, text", PAGES)
def test_main_text(html, text):
    assert html_extract.main_text(html) == text


def test_html_extraction_of_given_pages(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    out = found(html_extract.extract_main_text(pages), "page_id", "text", "n_chars")
    assert len(out) == pages.count()
    for r in pages.collect():
        body = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        import html

        blocks = (" ".join(html.unescape(re.sub(r"<[^>]*>", " ", b)).split()) for b in re.split(r"</?(?:p|h1)>", body))
        text = "\n".join(b for b in blocks if b)
        assert out[r.page_id] == (text, len(text))
    assert html_extract.extract_main_text(pages.limit(0)).count() == 0


def test_density_leads_without_containers(spark):
    """The given pages with their containers renamed: only the densities say where the article is."""
    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        want = html_extract.main_text(r.html)
        for name in ("div", "div class='story has-sidebar'"):
            assert html_extract.main_text(r.html.replace("<article>", f"<{name}>").replace("</article>", "</div>")) == want


def test_deep_and_repeated_pages(spark):
    deep = "<div>" * 20_000 + "deep text" + "</div>" * 20_000
    pages = spark.createDataFrame([(1, "u", deep, "x"), (1, "u", deep, "x"), (None, None, "<p>a b", "x"), (2, "v", "<p>" + "word " * 300_000, "x")], "page_id long, url string, html string, text string")
    out = html_extract.extract_main_text(pages).collect()
    assert sorted((str(r.page_id), r.n_chars) for r in out) == [("1", 9), ("1", 9), ("2", 5 * 300_000 - 1), ("None", 3)]


def test_exact_dedup(spark):
    docs, rows = odd_documents(spark)
    norm = {i: re.sub(r"[\x20\x09-\x0D]+", " ", t or "") for i, t in rows}
    groups = {}
    for i, t in norm.items():
        groups.setdefault(t, []).append(i)
    want = {i: (min(groups[t]), len(groups[t]), i == min(groups[t]), hashlib.sha256(t.encode()).hexdigest()) for i, t in norm.items()}
    assert found(exact_dedup.exact_dedup(docs), "doc_id", "keep_id", "group_size", "kept", "text_sha256") == want
    assert {r.doc_id for r in exact_dedup.keep_first(docs).collect()} == {i for i, w in want.items() if w[2]}
    assert exact_dedup.exact_dedup(empty(spark)).count() == 0


def test_exact_dedup_goes_on_with_its_index(spark):
    index = exact_dedup.DigestIndex(spark, f"{shared.shared_root(spark)}/test-index", 4)
    one = spark.createDataFrame([(5, "a b"), (6, "c"), (6, "c")], "doc_id long, text string")
    two = spark.createDataFrame([(1, "a  b"), (2, "d"), (None, "d"), (None, "e")], "doc_id long, text string")
    assert found(exact_dedup.exact_dedup(one, index), "doc_id", "keep_id", "kept") == {5: (5, True), 6: (6, True)}
    rows = sorted(exact_dedup.exact_dedup(two, index).select("doc_id", "keep_id", "kept").collect(), key=str)
    assert [tuple(r) for r in rows] == [(1, 5, False), (2, 2, True), (None, 2, False), (None, None, True)]
    again = exact_dedup.DigestIndex(spark, index.path, 4)
    assert again.rows().count() == 4
    assert [r.doc_id for r in exact_dedup.keep_first(one).orderBy("doc_id").collect()] == [5, 6]


def test_native_query_has_no_python(spark):
    from tierflow.plans.explain import plan_text

    text = plan_text(exact_dedup.op10_exact_dedup(spark, SF))
    assert "Python" not in text and "Arrow" not in text and "Pandas" not in text


def test_catalog_names():
    assert [n.split("_")[0] for n in catalog.queries()] == [f"op{k}" for k in range(1, 11)]
    assert set(catalog.oracle_sql()) <= set(catalog.queries())
