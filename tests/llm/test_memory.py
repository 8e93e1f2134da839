"""Python workers of the text operators get small batches and remember a bounded amount, with the same results."""

from __future__ import annotations

import pytest

from catflow.llm import common, pieces


def test_remembered_units_are_bounded(monkeypatch):
    sentencepiece = pytest.importorskip("sentencepiece")
    monkeypatch.setattr(pieces, "UNITS_KEPT", 50, raising=False)
    monkeypatch.setattr(pieces, "PAIRS_KEPT", 70, raising=False)
    model, sp = pieces.Pieces.load(), sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL)
    for i in range(60):
        text = " ".join(f"the w{i * j} house{j}" for j in range(40)) + " " + "x" * 90
        assert model.encode(text).tolist() == sp.encode(text)
        assert len(model._memo) <= 51 and len(model._before) <= 51 and len(model._pairs) <= 71


def test_batches_of_text_are_small(spark):
    common.ship(spark)
    big = spark.createDataFrame([(i, "a" * 300_000) for i in range(60)], "doc_id long, text string").coalesce(1)
    sizes = big.mapInArrow(lambda batches: (b.select([]).from_arrays([[b.nbytes]], ["n"]) for b in batches), "n long").collect()
    assert len(sizes) > 1 and max(r["n"] for r in sizes) <= 2 * common.BATCH
