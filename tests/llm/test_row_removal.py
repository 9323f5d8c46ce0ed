"""A pipeline stage removes the row it decided on, not every row of that doc_id."""

import corpus_pipeline


def test_exact_stage_on_odd_ids(spark):
    rows = [(1, "one text"), (2, "one text"), (2, "unique text"), (None, "one text"), (None, "text without an id"), (3, None), (4, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r["doc_id"], r["text"]) for r in corpus_pipeline.exact(spark, docs, "").collect()), key=str)
    assert got == sorted([(1, "one text"), (2, "unique text"), (None, "text without an id"), (3, None)], key=str)
