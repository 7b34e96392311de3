"""The pipeline's stages, one by one and together."""

from __future__ import annotations

import corpus_pipeline
from tests.llm import brute
from tierflow.llm import decontaminate, quality
from tierflow.llm.shared import DOCUMENT_COLUMNS

SF = "/root/testdata/sf0.001"


def test_stages_follow_each_other(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    labels, bench = spark.read.parquet(f"{SF}/labels.parquet"), spark.read.parquet(f"{SF}/benchmark.parquet")
    kept = {n: {} for n, _ in corpus_pipeline.STAGES}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF).cache()
        kept[name] = [r.asDict() for r in out.collect()]
        if name != "mix":
            assert out.columns == list(DOCUMENT_COLUMNS)
            docs = spark.createDataFrame(out.rdd, out.schema)
    ids = {n: {r["doc_id"] for r in rows} for n, rows in kept.items()}
    texts = {r["doc_id"]: r["text"] for r in kept["quality"]}
    first = {}
    for i in sorted(texts):
        first.setdefault(" ".join(brute.words(texts[i])) if texts[i] else "", i)
    assert ids["exact"] <= ids["quality"] and len(ids["exact"]) >= len(first)
    groups = brute.components([(i, texts[i]) for i in ids["exact"]], 5, 80)
    assert ids["near"] == {i for i, (_, c) in groups.items() if c == i}
    bad = {r.doc_id for r in decontaminate.contaminated(spark.createDataFrame(kept["near"], docs.schema), bench).collect()}
    assert ids["decontaminate"] == ids["near"] - bad
    assert ids["mix"] <= ids["decontaminate"]
    good = quality.classify_quality(spark.read.parquet(f"{SF}/documents.parquet"), labels).filter("kept")
    assert ids["quality"] == {r.doc_id for r in good.collect()}


def test_run_is_the_stages(spark):
    out = corpus_pipeline.run(spark, SF)
    rows = out.collect()
    assert rows and all(r.taken > 0 for r in rows)


def test_stages_take_empty_tables_and_more_columns(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long, extra string, label string"
    for rows in ([], [(1, None, None, None, None, "x", "y"), (2, "", "en", "a", 0, "x", "y"), (None, "some words here", None, None, 15, "x", "y")]):
        docs = spark.createDataFrame(rows, schema)
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, SF)
            assert out.count() <= len(rows)
            if name != "mix":
                docs = out
