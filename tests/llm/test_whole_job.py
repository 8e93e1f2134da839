"""Cases in which an operator once did less than the whole job."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from catflow.llm import inner_product, language, toxicity

LARGE = "/root/testdata/sf0.1"


def test_toxicity_of_very_long_texts(spark):
    docs, labels = spark.read.parquet(f"{LARGE}/documents.parquet"), spark.read.parquet(f"{LARGE}/labels.parquet")
    model = toxicity.train(docs, labels.where(F.col("doc_id") % 2 == 0))
    reader = model.reader()
    clean = [r["text"] for r in docs.join(labels.where((F.col("toxic") == 0) & (F.col("doc_id") % 2 == 1)), "doc_id").orderBy("doc_id").collect()]
    text = " . ".join(clean)
    assert len(model.sentences(text, reader)[0]) > 10_000
    assert model.score(text, reader) < 0.5
    assert all(model.score(f"{text} . You are a {w} . {text}", reader) > 0.5 for w in ("worthless", "pathetic"))
    assert model.score(docs.where("doc_id = 634").first()["text"], reader) < 0.5


def test_search_with_repeated_rows(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(120, 8))
    near = [(i, v.tolist()) for i, v in enumerate(x)]
    rows = spark.createDataFrame(near, "vec_id long, embedding array<double>")
    index = inner_product.Index(8, float(np.linalg.norm(x, axis=1).max()) * (1 + 1e-12), 20.0, len(inner_product.PATTERNS))
    many = rows.crossJoin(spark.range(25)).select("vec_id", "embedding")
    shifted = rows.crossJoin(spark.range(25)).select("vec_id", F.transform("embedding", lambda v: v * (1 - F.col("id") / 1e6)).alias("embedding"))
    score = x @ x.T
    for table in (many, shifted):
        got = inner_product.search(table, index=index).toPandas()
        for q in range(0, 120, 20):
            best = [i for i in np.argsort(-score[q], kind="stable") if i != q][:20]
            assert got[got.query_id == q].sort_values("rank").vec_id.tolist() == best
    assert (inner_product.search(many).groupBy("query_id").count().toPandas()["count"] == 20).all()


def test_languages_with_many_letters_and_a_minority_script():
    rng = np.random.default_rng(5)
    many = ["".join(chr(0x4E00 + c) for c in rng.integers(0, 300, 4)) for _ in range(40)]
    say = lambda words, n: " ".join(rng.choice(words, n))
    greek = ["και", "το", "λόγος", "ψυχή", "θάλασσα"]
    model = language.learn({"aa": say(["the", "and", "of"], 300), "el": say(greek, 20), "zh": say(many, 900)})
    total, _ = language.parse_texts(model, pa.array([say(greek, 30), say(many, 30), say(["and", "the"], 30)]))
    assert np.argmin(total, axis=1).tolist() == [1, 2, 0] and (np.sort(total, axis=1)[:, 0] < np.sort(total, axis=1)[:, 1]).all()
