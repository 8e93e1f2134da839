"""Iterations over more nodes than the engine's usual bounds give what the relational plan gives."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.encode import encode
from catflow.operators.initial import init_random
from catflow.operators.propagate import Spec, delta, run
from catflow.operators.sets import run_sets, start_sets
from catflow.plans import set_kernel
from catflow.plans.kernel import MANY, run_kernel


@pytest.mark.parametrize("nulls", ["member", "skip"])
def test_kernel_takes_many_nodes(spark, nulls):
    df = spark.range(270_000).select(F.when(F.col("id") % 9 > 0, F.col("id")).alias("a"), (F.col("id") * 7 % 1000).alias("b"), F.when(F.col("id") % 5 > 0, F.col("id") % 11).alias("c"))
    enc = encode(df, ["a", "b", "c"], nulls=nulls)
    assert enc.field_sizes[0] > MANY
    w = init_random(enc, 1, m=2)
    for row in delta(run_kernel(enc, w, Spec(m=2), 1), run(enc, w, Spec(m=2), 1, plan="relational").weights).collect():
        assert row["delta"] < 1e-9


def test_kernel_takes_more_nodes_than_it_is_picked_for(spark):
    enc = encode(spark.range(270_000).select(F.col("id").alias("a"), (F.col("id") * 7 % 1000).alias("b"), (F.col("id") % 11).alias("c")), ["a", "b", "c"])
    assert run_kernel(enc, init_random(enc, 1, m=2), Spec(m=2), 1).count() == 271_011


@pytest.mark.parametrize("rule", [Combiner.absmax(), Combiner.sum(), Combiner.power(3), Combiner.product()])
def test_set_kernel_equals_joins(spark, rule):
    rows = [(i, f"n{(i * i + j * j * 7) % 41}") for i in range(60) for j in range(i % 9)] + [(900 + i, f"n{i % 3}") for i in range(4)]
    inc = spark.createDataFrame(sorted(set(rows)), "set_id long, node_id string").withColumn("cnt", F.lit(1).cast("long"))
    ties = start_sets(inc).select("node_id", *[F.when(F.crc32("node_id") % n == 0, -0.5).otherwise(0.5).alias(f"w{n - 1}") for n in (2, 3)])
    # with ties, roots of differences that should vanish magnify rounding, in either plan
    for start in (start_sets(inc, seed=3, m=3), *([ties] if rule.name == "absmax" else [])):
        kernel, joins = (run_sets(inc, start, rule, 2, plan=plan) for plan in ("kernel", "relational"))
        got, want = (sorted(tuple(r) for r in x.collect()) for x in (kernel, joins))
        assert len(got) == len(want) > 30 and [g[0] for g in got] == [x[0] for x in want]
        assert np.allclose([g[1:] for g in got], [x[1:] for x in want], atol=1e-9)


def test_set_kernel_takes_slabs_of_sets(spark, monkeypatch):
    assert np.allclose(set_kernel.others(np.array([1.0, -1.0, 0.5, -3.0, 2.0]), np.array([0, 3]), Combiner.absmax()), [-1.0, 1.0, 1.0, 2.0, -3.0])
    monkeypatch.setattr(set_kernel, "SLAB", 7)
    inc = spark.createDataFrame([(i, f"n{(i + j) % 13}") for i in range(30) for j in range(1 + i % 12)], "set_id long, node_id string").withColumn("cnt", F.lit(1).cast("long"))
    start = start_sets(inc, seed=1, m=2)
    got, want = (sorted(tuple(r) for r in run_sets(inc, start, Combiner.absmax(), 2, plan=plan).collect()) for plan in ("auto", "relational"))
    assert np.allclose([g[1:] for g in got], [x[1:] for x in want], atol=1e-9)
