from __future__ import annotations

import corpus_pipeline
from graphsel.runtime import materialize, table

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = table(spark, SF, "documents")
    columns = docs.columns
    counts = [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        docs = materialize(stage(spark, docs, SF), f"test-{name}")
        counts.append(docs.count())
        if name != "tokens":
            assert docs.columns == columns
    assert counts[1] == counts[0]  # every document has letters of a learned language
    assert counts[2] <= counts[1] and counts[3] < counts[2]
    assert counts[5] == counts[4]
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "lines", "near_duplicates", "mixing", "tokens"]


def test_odd_rows(spark):
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, "same words here now and then", "en", "a", 28), (3, "same words here now and then", "en", "a", 28), (4, "12345", None, "b", 5)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for name, stage in corpus_pipeline.STAGES:
        docs = materialize(stage(spark, docs, SF), f"odd-{name}")
    assert {r["doc_id"] for r in docs.collect()} == {3}
    nothing = spark.createDataFrame([], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for name, stage in corpus_pipeline.STAGES:
        nothing = materialize(stage(spark, nothing, SF), f"none-{name}")
    assert nothing.count() == 0
