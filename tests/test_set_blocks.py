"""Sets whose weights fit no process go block by block, and give what the joins give."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.sets import propagate_sets, run_sets, start_sets
from catflow.plans import set_blocks, set_kernel


def incidence_of(spark, rows):
    return spark.createDataFrame(sorted(set(rows)), "set_id long, node_id string, cnt long")


def same(got, want):
    got, want = (sorted(tuple(r) for r in x.collect()) for x in (got, want))
    assert len(got) == len(want) > 0 and [g[0] for g in got] == [x[0] for x in want]
    assert np.allclose([g[1:] for g in got], [x[1:] for x in want], atol=1e-9)


@pytest.mark.parametrize("rule", [Combiner.absmax(), Combiner.sum(), Combiner.power(3), Combiner.product()])
def test_blocks_equal_joins(spark, rule, monkeypatch):
    for k, x in (("MEMBERS", 40), ("RANGE_BYTES", 200), ("CHUNK", 60), ("PIECE", 25), ("SLAB", 12)):
        monkeypatch.setattr(set_blocks, k, x)
    rows = [(i, f"n{(i * i + j * j * 7) % 41}", 1 + i % 2) for i in range(60) for j in range(i % 9)] + [(900 + i, f"n{i % 3}", 1) for i in range(4)] + [(990, "alone", 1)]
    inc = incidence_of(spark, rows)
    start = start_sets(inc, seed=3, m=3)
    for mixed in (inc.repartition(5, "node_id"), inc.withColumn("set_id", F.concat(F.lit("s"), "set_id"))):  # sets in pieces; ids of text
        same(run_sets(mixed, start, rule, 2, plan="blocks"), run_sets(inc, start, rule, 2, plan="relational"))


def test_weights_beyond_the_kernel_move_no_members(spark, monkeypatch):
    """Above the kernel's bound no member is joined or shuffled one by one (what filled the disk)."""
    monkeypatch.setattr(set_kernel, "SET_BYTES", 100)
    monkeypatch.setattr("catflow.operators.sets.propagate_sets", lambda *a: pytest.fail("joins"))
    inc = incidence_of(spark, [(i, f"n{(i + j) % 13}", 1) for i in range(30) for j in range(1 + i % 12)])
    start = start_sets(inc, seed=1, m=2)
    got = run_sets(inc, start, Combiner.absmax(), 2)
    monkeypatch.undo()
    same(got, run_sets(inc, start, Combiner.absmax(), 2, plan="relational"))


def test_members_without_weight_and_nodes_without_set(spark):
    inc = incidence_of(spark, [(i, f"n{(i + j) % 13}", 1) for i in range(30) for j in range(1 + i % 5)])
    start = start_sets(inc.unionByName(incidence_of(spark, [(99, "far", 1)]))).where("node_id <> 'n3'")
    one = run_sets(inc, start, Combiner.sum(), 1, plan="blocks")
    same(one, run_sets(inc, start, Combiner.sum(), 1, plan="relational"))
    assert {r["node_id"]: r["w1"] for r in one.collect()}["far"] == 0.0 and propagate_sets(inc, start, Combiner.sum()).count() == one.count()


def test_hash_that_collides_is_salted(spark, monkeypatch):
    """A salt under which two nodes collide is not taken."""
    real = F.xxhash64
    monkeypatch.setattr(set_blocks.F, "xxhash64", lambda c, salt: F.when(salt == 0, F.lit(7)).otherwise(real(c, salt)))
    inc = incidence_of(spark, [(i, f"n{(i + j) % 13}", 1) for i in range(30) for j in range(1 + i % 5)])
    hashed = set_blocks.unique_hash(inc.select("node_id").distinct(), "node_id")
    assert inc.select(hashed(F.col("node_id"))).distinct().count() == 13
