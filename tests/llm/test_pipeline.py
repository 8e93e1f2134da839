"""The corpus pipeline, stage by stage, on a small table against plain rules."""

from __future__ import annotations

import os

import pytest

from catflow.llm import jaccard, pieces
from tests.conftest import ROOT, SMALL
from tests.llm.test_operators import WORD, classes_slowly, removals_slowly

if not os.path.exists(os.path.join(ROOT, "corpus_pipeline.py")):
    pytest.skip("no pipeline", allow_module_level=True)


@pytest.mark.parametrize("rows", [0, 12])
def test_stages_on_odd_tables(spark, rows):
    """Nulls in every column, empty, repeated, tied and long texts, or none at all, from the first stage to the last."""
    import corpus_pipeline as cp

    passage = " ".join(f"word{i % 37} of{i % 11}" for i in range(80))
    odd = [(1, passage, "en", "a", 1), (2, passage, "en", "a", 1), (2, passage, "en", "a", 1), (3, None, None, None, None), (4, "", "en", "b", 0), (5, "  \n\t ", None, "b", 5), (None, passage + " tail", "de", None, None), (6, "é" * 130 + passage, "fr", "c", 9), (7, "x", "en", "a", 1), (8, "☃ 123 !!", "en", "a", 8), (9, "ab" * 40_000, "en", "b", None), (10, passage.upper(), "en", "c", 2)]
    docs = spark.createDataFrame(odd[:rows], "doc_id long, text string, lang string, source string, n_chars long")
    for name, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, SMALL)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
        docs = spark.createDataFrame(docs.collect(), docs.schema)
        assert not rows or {7, 8} <= {r["doc_id"] for r in docs.collect()}
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    model = pieces.Pieces.load()
    got = cp.STAGES[-1][1](spark, docs, SMALL).collect()
    assert sorted((r["doc_id"] or -1, model.decode(r["ids"])) for r in got) == sorted((r["doc_id"] or -1, r["text"]) for r in docs.collect())
    assert not rows or (3 not in texts and 4 not in texts)  # the mix takes no empty documents


def test_stages(spark):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    seen = {}
    for name, stage in cp.STAGES:
        before = docs.collect()
        docs = stage(spark, docs, SMALL)
        seen[name] = (before, docs.collect())
        if name != cp.STAGES[-1][0]:
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    before, after = seen["ngram_jaccard_join"]
    want = classes_slowly([(r["doc_id"], r["text"]) for r in before], 5, 80)
    assert sorted(r["doc_id"] for r in after) == sorted(i for i, (_, c) in want.items() if i == c)
    before, after = seen["suffix_array_dedup"]
    gone = {i: n for i, _, n, _, _ in removals_slowly([(r["doc_id"], r["text"]) for r in before])}
    was = {r["doc_id"]: r["text"] for r in before}
    for r in after:  # at most a cut character stays at either end of a removed run
        assert 0 <= len(r["text"].encode()) - (len(was[r["doc_id"]].encode()) - gone[r["doc_id"]]) <= 6 * 8
    before, after = seen["source_mixing"]
    words = sum(len(WORD.findall(r["text"])) for r in before)
    assert sum(len(WORD.findall(r["text"])) for r in after) == pytest.approx(1.5 * words, abs=25)
    before, after = seen["sentencepiece"]
    model = pieces.Pieces.load()
    assert sorted((r["doc_id"], model.decode(r["ids"])) for r in after) == sorted((r["doc_id"], r["text"]) for r in before)
    assert cp.run(spark, SMALL).count() == len(after)
    assert jaccard.classes(spark.read.parquet(f"{SMALL}/documents.parquet")).count() == spark.read.parquet(f"{SMALL}/documents.parquet").count()
