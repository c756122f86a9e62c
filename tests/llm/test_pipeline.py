"""The pipeline's stages on small documents, and its result as a whole."""

from __future__ import annotations

from pyspark.sql import functions as F

import corpus_pipeline

SMALL = "/root/testdata/sf0.001"


def test_stages_keep_columns_and_take_effect(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    extra = spark.createDataFrame([(10**6, "12 !!", "en", "s", 5), (10**6 + 1, None, None, None, None), (10**6 + 2, "mail me: some.one@mail.example.com " + "la " * 30, None, "s", 9)], docs.schema)
    docs, columns = docs.unionByName(extra), docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = {r["doc_id"]: r["text"] for r in docs.collect()}
        docs = stage(spark, docs, SMALL)
        assert docs.columns == columns
        after = {r["doc_id"]: r["text"] for r in docs.collect()}
        assert set(after) <= set(before)
        if name == "language":
            assert set(before) - set(after) == {10**6, 10**6 + 1} and docs.filter("lang is null").count() == 0
        if name in ("substrings", "personal_data"):
            assert set(after) == set(before) and after != before
    assert not docs.filter("text like '%some.one@mail%'").count()


def test_run(spark):
    pieces = corpus_pipeline.run(spark, SMALL).collect()
    total = {}
    for p in pieces:
        total[p["doc_id"]] = total.get(p["doc_id"], 0) + p["length"]
    assert all(total[p["doc_id"]] == p["doc_tokens"] for p in pieces) and len({p["sequence_id"] for p in pieces}) > 10


def test_columns_with_clashing_names_and_empty_tables(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").limit(40)
    extra = {c: F.lit(k) for k, c in enumerate(("score", "lang_pred", "rest", "kept", "kinds", "k", "h", "node", "fp", "row", "held", "n_entities", "_id", "_rest", "_null", "_lang", "_sure", "_parts", "_found", "_row", "_turns", "_gone", "r", "z", "c0", "places"))}
    docs = docs.withColumns(extra)
    columns = docs.columns
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SMALL)
        assert docs.columns == columns
        assert all(docs.filter(F.col(c) != v).count() == 0 for c, v in extra.items())
        assert stage(spark, docs.limit(0), SMALL).count() == 0
    assert corpus_pipeline.STAGES[-1][1](spark, docs, SMALL).count() > 0


def test_rows_with_repeated_and_null_ids_stay_as_many(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").limit(30)
    clean = "the old harbour keeps its boats in a quiet row and nobody counts them twice before the evening bell has rung over number "
    extra = spark.createDataFrame([(k, clean + " ".join(f"{w}{j}" for w in ("one", "two", "three", "four")), "en", "s", 9) for j, k in enumerate((10**6, 10**6, None, None, None))], docs.schema)
    docs = docs.unionByName(extra)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = sorted(str(r["doc_id"]) for r in docs.collect())
        docs = stage(spark, docs, SMALL)
        after = [str(r["doc_id"]) for r in docs.collect()]
        assert len(after) <= len(before) and all(after.count(k) <= before.count(k) for k in set(after))
        if name != "near_copies":
            assert after.count("1000000") == 2 and after.count("None") == 3
