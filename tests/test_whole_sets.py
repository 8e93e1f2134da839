"""Sets of words keep every word, however many documents hold it."""

from __future__ import annotations

from catflow.operators.sets import token_sets


def test_token_sets_keep_common_and_rare_words(spark):
    docs = spark.createDataFrame([(i, f"The w{i}") for i in range(500)] + [(900, ""), (901, None)], "doc_id long, text string")
    got = [(r["set_id"], r["node_id"]) for r in token_sets(docs).collect()]
    assert sorted(got) == sorted((i, w) for i in range(500) for w in ("the", f"w{i}"))
