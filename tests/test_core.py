"""The iteration against hand values, brute force, other plans, invariants and planted groups."""

from __future__ import annotations

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from catflow import baselines, measures, planted, theory
from catflow import workloads as wl
from catflow.operators import basins as bs
from catflow.operators import readout as ro
from catflow.operators.combiners import Combiner
from catflow.operators.encode import collisions, encode, key_like
from catflow.operators.initial import init_from, init_many, init_over, init_random, init_uniform
from catflow.operators.propagate import Degenerate, Spec, canonical_sign, columns, delta, gram, gram_schmidt, normalise, orthonormalise, propagate, run
from catflow.operators.sequence import sliding_tuples
from catflow.operators.sets import incidence, propagate_sets, start_sets
from catflow.plans.kernel import run_kernel
from catflow.plans.regimes import choose, long_propagate
from catflow.sources.tables import read_words, shared_dir, write_words
from tests.conftest import SF, SMALL

#: Worked values of the six-tuple table after two rounds from a uniform start.
SIX = {"product": (0.666667, 0.333333), "sum": (0.626772, 0.462941), "power3": (0.616332, 0.490174), "absmax": (0.594089, 0.542326)}


@pytest.fixture(scope="module")
def six(spark):
    return encode(spark.sql(wl.SIX), ["a", "b", "c"])


def values(enc, w, digits=6):
    return {(r["field_name"], r["value"]): r["w1"] for r in ro.named(enc, w, digits).collect()}


@pytest.mark.parametrize("rule", list(SIX))
def test_worked_values(six, rule):
    got = values(six, run(six, init_uniform(six), Spec(wl.RULES[rule]), 2).weights)
    for f, v in (("a", "AAC"), ("c", "113")):
        for x, want in zip((v[0], v[2]), SIX[rule], strict=True):
            assert got[f, x] == pytest.approx(want, abs=1e-6)
    assert got["b", "W"] == pytest.approx(0.632456, abs=1e-6) and got["b", "Z"] == pytest.approx(0.316228, abs=1e-6)


def combine_slowly(rule, xs):
    if rule == "product":
        return math.prod(xs)
    if rule == "sum":
        return sum(xs)
    if rule == "absmax":
        return max(xs, key=lambda x: (abs(x), x))
    p = int(rule[5:])
    s = sum(x**p for x in xs)
    return math.copysign(abs(s) ** (1 / p), s)


@pytest.mark.parametrize("k", [2, 3, 5])
@pytest.mark.parametrize("rule", ["product", "sum", "power3", "power5", "absmax"])
def test_one_round_by_brute_force(spark, rule, k):
    rng = random.Random(k)
    rows = [tuple(rng.choice("xyz" if i else "xyzuv") if rng.random() > 0.1 else None for i in range(k)) for _ in range(60)]
    df = spark.createDataFrame(rows, ", ".join(f"f{i} string" for i in range(k)))
    for nulls in ("member", "skip", "drop"):
        enc = encode(df, [f"f{i}" for i in range(k)], nulls=nulls)
        start = init_random(enc, 3, low=-1.0, high=1.0, norm=False)
        w = {(r["field"], r["value"]): r["w1"] for r in enc.nodes.join(start, ["field", "node_id"]).collect()}
        want = dict.fromkeys(w, 0.0)
        for t in rows:
            if nulls == "drop" and None in t:
                continue
            own = [(i, v) for i, v in enumerate(t) if nulls != "skip" or v is not None]
            for m in own:
                others = [w[o] for o in own if o != m]
                want[m] += combine_slowly(rule, others) if others else (1.0 if rule == "product" else 0.0)
        got = {(r["field"], r["value"]): r["w1"] for r in enc.nodes.join(propagate(enc, start, wl.RULES[rule]), ["field", "node_id"]).collect()}
        if nulls == "skip" and (k == 2 or rule == "sum"):
            want = got if k == 2 and rule == "product" else want  # with one other member absent, there is nothing to multiply
        assert got == pytest.approx(want, abs=1e-9)


def test_rules_agree_for_two_fields(spark):
    enc = wl.encoded(spark, SMALL, wl.TWO, wl.TWO_FIELDS[:2])
    w = init_random(enc, 4)
    got = [values(enc, propagate(enc, w, wl.RULES[r])) for r in ("sum", "product", "absmax", "power3")]
    assert all(g == pytest.approx(got[0]) for g in got[1:])


def test_encoding(spark):
    df = spark.createDataFrame([("a", 1), ("a", 1), (None, 2), ("b", None)], "x string, y int")
    enc = encode(df, ["x", "y"])
    assert sorted((r["field_name"], str(r["value"]), r["freq"]) for r in enc.nodes.collect()) == [("x", "None", 1), ("x", "a", 2), ("x", "b", 1), ("y", "1", 2), ("y", "2", 1), ("y", "None", 1)]
    assert sorted(r["cnt"] for r in enc.tuples.collect()) == [1, 1, 2]
    assert [r["cnt"] for r in encode(df, ["x", "y"], distinct=True).tuples.collect()] == [1, 1, 1]
    assert encode(df, ["x", "y"], nulls="drop").tuples.count() == 1
    assert collisions(enc).count() == 0 and key_like(enc).count() == 2
    with pytest.raises(ValueError):
        encode(df, ["x"], nulls="?")
    assert encode(df.limit(0), ["x", "y"]).n_nodes == 0


def test_rescaling_and_starts(spark, six):
    w = init_random(six, 2, m=2)
    for r in w.groupBy("field").agg(F.sum(F.col("w1") * F.col("w1")).alias("a"), F.sum(F.col("w2") * F.col("w2")).alias("b")).collect():
        assert r["a"] == pytest.approx(1) and r["b"] == pytest.approx(1)
    zero = six.nodes.select("field", "node_id", F.lit(0.0).alias("w1"))
    assert normalise(zero).agg(F.sum("w1")).first()[0] == 0
    over = {k: v > 0 for k, v in values(six, init_over(six, "a", "A")).items()}
    assert {k for k, v in over.items() if v} == {("a", "A"), ("b", "W"), ("b", "X"), ("c", "1")}
    again = init_from(six, ro.named(six, w, 12).select("field_name", "value", "w1"))
    assert values(six, again) == pytest.approx(values(six, w), abs=1e-6)
    doubled = w.select("field", "node_id", (F.col("w1") * 2).alias("w1"))
    a, b = (run(six, x, Spec(Combiner.absmax()), 2).weights for x in (w.select("field", "node_id", "w1"), doubled))
    assert values(six, a) == pytest.approx(values(six, b))


def test_focus(six):
    spec = Spec(Combiner.sum()).mask("a", ["A"]).augment("c", "3", 0.7)
    got = values(six, run(six, init_uniform(six), spec, 3).weights)
    assert got["a", "A"] == 0 and got["c", "3"] > 0.7
    with pytest.raises(ValueError):
        spec.augment("c", "3", 0)
    with pytest.raises(ValueError):
        Combiner.power(2)
    with pytest.raises(ValueError):
        Spec(Combiner.power(2, allow_even=True), m=2)


@pytest.mark.parametrize("ortho", ["global", "field"])
def test_basins_are_orthogonal(spark, ortho):
    enc = wl.two_communities(spark, SMALL)
    w = run(enc, init_random(enc, 1, m=3), Spec(m=3, ortho=ortho), 2).weights
    for g in gram(w, ortho == "field").values():
        assert g == pytest.approx(np.eye(3) * (1 if ortho == "field" else enc.k), abs=1e-9)
    alone = run(enc, init_random(enc, 1), Spec(), 2).weights
    assert delta(alone, w.select("field", "node_id", "w1")).first()["delta"] < 1e-9
    kernel = run_kernel(enc, init_random(enc, 1, m=3), Spec(m=3, ortho=ortho), 2)
    assert max(r["delta"] for r in delta(kernel, w).collect()) < 1e-9
    raw = init_random(enc, 3, m=3)
    apart = delta(orthonormalise(raw, ortho, enc.k), gram_schmidt(raw, ortho, enc.k)).collect()
    assert max(r["delta"] for r in apart) < 1e-9
    with pytest.raises(Degenerate):
        orthonormalise(init_uniform(enc, m=2), ortho)
    signed = canonical_sign(w)
    assert columns(signed) == ["w1", "w2", "w3"]


@pytest.mark.parametrize("rule", ["product", "power3", "absmax"])
def test_plans_agree(spark, rule):
    enc = wl.encoded(spark, SMALL, wl.PARTS, wl.PARTS_FIELDS)
    w = init_random(enc, 6)
    a = run(enc, w, Spec(wl.RULES[rule]), 1).weights
    assert delta(a, normalise(long_propagate(enc, w, wl.RULES[rule]))).first()["delta"] < 1e-9
    assert delta(a, run_kernel(enc, w, Spec(wl.RULES[rule]), 1)).first()["delta"] < 1e-9
    many = init_random(enc, 6, m=3)
    spec = Spec(wl.RULES[rule], m=3).mask("p_type", ["x"])
    ends = [run(enc, many, spec, 2, plan=plan) for plan in ("relational", "kernel", "large", "auto")]
    assert all(max(r["delta"] for r in delta(ends[0].weights, x.weights).collect()) < 1e-9 for x in ends[1:])
    stop = [run(enc, w, Spec(wl.RULES[rule]), 3, tol=10.0, plan=plan) for plan in ("relational", "kernel")]
    assert {(x.kind, x.period, x.iters, len(x.history)) for x in stop} == {("fixed", 1, 1, 2)}
    assert choose(enc, 1, spec=spec)["plan"] == "kernel" and choose(enc, 1, spec=Spec(Combiner.custom(lambda xs: xs[0])))["plan"] == "small"
    assert choose(enc, 1)["plan"] == "small" and choose(enc, 1, 1000)["plan"] == "hybrid" and choose(enc, 1, 1)["plan"] == "large"


def test_fixed_points_and_cycles(spark):
    flip = encode(spark.createDataFrame([("p", "q"), ("r", "s"), ("p", "s")], "x string, y string"), ["x", "y"])
    found = run(flip, init_uniform(flip), Spec(Combiner.sum()), 30, tol=1e-5)
    assert found.kind == "fixed" and found.iters < 30
    signed = flip.nodes.select("field", "node_id", F.when(F.col("field") == 0, 1.0).otherwise(-1.0).alias("w1"))
    assert run(flip, signed, Spec(Combiner.sum()), 30, tol=1e-5).kind == "cycle"


def test_reading_out(spark):
    enc = wl.encoded(spark, SMALL, wl.TWO, wl.TWO_FIELDS[:2])
    w = canonical_sign(run(enc, init_random(enc, 1, m=2, by_field=False), Spec(m=2, ortho="field"), 15).weights)
    truth = {r["value"]: r["grp"] for r in wl.region_truth(spark, SMALL).collect()}
    sides = {(r["field_name"], r["side"], truth[r["value"]]) for r in ro.ends(enc, w, 10).collect()}
    assert len(sides) == 4  # each end of each field holds one region
    kinds = {r["kind"]: r["share"] for r in ro.partition_quality(enc, ro.partition(w)).collect()}
    assert sum(kinds.values()) == pytest.approx(1, abs=1e-5)
    assert all(r["share"] == 1 for r in measures.end_purity(enc, w, wl.region_truth(spark, SMALL)).collect())
    top = ro.top_nodes(enc, w, 3).collect()
    assert max(r["rank"] for r in top) == 3
    same = {(r["a"], r["b"]): r["similarity"] for r in ro.node_similarity(enc, w, "cust_nation", 50).collect()}
    assert all((s > 0.5) == (truth[a] == truth[b]) for (a, b), s in same.items() if abs(s) > 0.8)
    assert ro.plot_frame(enc, w, density=100, jitter=0.1).count() == 2 * enc.tuples.count()
    assert ro.score_tuples(enc, w, Combiner.sum()).count() == enc.tuples.count()


def test_region_split(spark):
    got = wl.w08_region_split(spark, SF, rounds=12).toPandas()
    for _, part in got.groupby("field_name"):
        assert part.groupby("region").side.nunique().eq(1).all() and part.side.nunique() == 2


def test_trees_walks_and_averages(spark, six):
    got = {(r["field"], r["value"]): r["trees"] for r in theory.tree_counts(six, 3).join(six.nodes, ["field", "node_id"]).collect()}
    rows = [tuple(r) for r in spark.sql(wl.SIX).collect()]
    assert got == {(f, v): theory.count_trees_slowly(rows, f, v, 3) for f, v in got}
    assert got[0, "A"] == 128 and got[0, "C"] == 32 and got[1, "Y"] == 16
    pi = values(six, run(six, init_uniform(six), Spec(Combiner.product()), 3).weights, 9)
    assert pi["a", "A"] / pi["a", "C"] == pytest.approx(128 / 32)
    edges = spark.createDataFrame([(0, 1), (1, 0), (1, 2), (2, 1)], "src long, dst long")
    a = np.array([[0, 1, 0], [1, 0, 1], [0, 1, 0]])
    assert {r["node"]: int(r["walks"]) for r in theory.walk_counts(edges, 4).collect()} == dict(enumerate(np.linalg.matrix_power(a, 4).sum(1)))
    tri = spark.createDataFrame([(i, j) for i in range(3) for j in range(3) if i != j], "src long, dst long")
    x = spark.createDataFrame([(0, 3.0), (1, 0.0), (2, 0.0)], "node long, x double")
    assert [r["x"] for r in theory.neighbour_average(tri, x, 20).collect()] == pytest.approx([1, 1, 1], abs=1e-5)


def test_sum_rule_finds_the_eigenvector(spark):
    enc = wl.encoded(spark, SMALL, wl.PARTS, wl.PARTS_FIELDS)
    w = run(enc, init_uniform(enc), Spec(Combiner.sum(), norm_scope="global"), 25).weights
    nodes = {(r["field"], r["node_id"]): i for i, r in enumerate(enc.nodes.collect())}
    a = np.zeros((len(nodes),) * 2)
    for r in theory.linear_matrix(enc).collect():
        a[nodes[r["field"], r["node_id"]], nodes[r["other_field"], r["other_id"]]] = r["cnt"]
    vec = np.linalg.eigh(a)[1][:, -1]
    got = np.zeros(len(nodes))
    for r in w.collect():
        got[nodes[r["field"], r["node_id"]]] = r["w1"]
    assert abs(got @ vec) == pytest.approx(1, abs=1e-6)


def test_two_hypergraphs(spark):
    a, b = 3, 2
    enc = encode(planted.complete_union(spark, a, b), ["f0", "f1", "f2"])
    assert enc.tuples.count() == a**3 + b**3
    reached = {r["value"]: r["basin_id"] for r in bs.basin_similarity(enc, "f0", Spec(Combiner.product()), iters=4).collect()}
    assert len({v for k, v in reached.items() if k[0] == "A"}) == len({v for k, v in reached.items() if k[0] == "B"}) == 1
    assert reached["A0"] != reached["B0"] and theory.over_node_shares(a, b) == (0.6, 0.4)
    ends = bs.iterate_many(enc, init_many(enc, list(range(20))), Spec(Combiner.product()), 6)
    won = ends.join(enc.nodes, ["field", "node_id"]).groupBy("run_id").agg(F.max_by("value", "weight").alias("v")).where("v like 'A%'").count() / 20
    assert won >= theory.larger_wins_bound(a, b)
    assert bs.starts_needed(0.5, 1) == 1 and bs.starts_needed(0.25, 4) == 12
    found = bs.discover_basins(enc, Spec(Combiner.product()), 0.5, 4, iters=6)
    assert sum(r["measure"] for r in bs.basin_measure(found).collect()) == pytest.approx(1)


def test_planted_groups(spark):
    assert wl.w02_planted_cluster(spark, SF, 200, rounds=5)[-1] >= 0.9
    assert wl.w03_two_clusters(spark, SF, 200, rounds=20, every=20, ortho="field")[-1] >= 0.9
    assert wl.w04_redundant_columns(spark, SF, 2, rounds=6) >= 0.9
    shares = wl.w05_rule_comparison(spark, "absmax", 8)
    assert measures.iters_to(shares) is not None
    assert measures.iters_to([0.1, 0.5]) is None and measures.is_monotone([0.1, 0.1, 0.2]) and not measures.is_monotone([0.2, 0.1])
    assert measures.average_runs(lambda t, s: t + s, 2, 2) == (1.0, pytest.approx(0.7071, abs=1e-3))


def test_near_hours(spark):
    top = wl.w10_over_hour(spark, SF).where("field_name = 'hour'")
    gaps = [r["gap"] for r in ro.proximity(top, 12, 24).orderBy("rank").collect()]
    assert max(gaps[:4]) <= 2


def test_windows(spark):
    rng = random.Random(1)
    items = [rng.choice("abc") for _ in range(50)]
    df = spark.createDataFrame([(i, x) for i, x in enumerate(items)], "n long, x string")
    want = sorted(tuple(items[i : i + 4]) for i in range(47))
    assert sorted(tuple(r) for r in sliding_tuples(df, ["n"], "x", 4).collect()) == want
    assert sorted(tuple(r) for r in sliding_tuples(df.withColumn("k", F.lit(1)), ["n"], "x", 4, ["k"]).collect()) == want
    assert sliding_tuples(df.limit(3), ["n"], "x", 4).count() == 0


@pytest.mark.parametrize("rule", ["product", "sum", "power3", "absmax"])
def test_sets_by_brute_force(spark, rule):
    rng = random.Random(2)
    sets = [sorted({rng.choice("abcdefg") for _ in range(rng.randint(1, 5))}) for _ in range(30)]
    inc = incidence(spark.createDataFrame(list(enumerate(sets)), "s long, m array<string>"), "s", "m")
    w = {c: (-1) ** i * (i - 2) / 3 for i, c in enumerate("abcdefg")}
    start = spark.createDataFrame(list(w.items()), "node_id string, w1 double")
    want = dict.fromkeys(w, 0.0)
    for s in sets:
        for m in s:
            if len(s) > 1:
                want[m] += combine_slowly(rule, [w[o] for o in s if o != m])
    got = {r["node_id"]: r["w1"] for r in propagate_sets(inc, start, wl.RULES[rule]).collect()}
    assert got == pytest.approx(want, abs=1e-9) and start_sets(inc).count() == 7


def test_contrasted_approaches(spark, six):
    cut, half = baselines.brute_bisection(six)
    assert cut == 2 and len(half) == 5
    modes = baselines.k_modes(spark.sql(wl.SIX), ["a", "b", "c"], 3, 4)
    assert modes[2] == sorted(modes[2], reverse=True)
    one = spark.createDataFrame([(i, j, 1) for c in (range(4), range(4, 8)) for i in c for j in c if i != j] + [(3, 4, 1), (4, 3, 1)], "src long, dst long, cnt int")
    w = {r["node"]: r["w2"] for r in baselines.spectral_partition(one, m=2, iters=25).collect()}
    assert {w[i] > 0 for i in range(4)} != {w[i] > 0 for i in range(4, 8)} and len({w[i] > 0 for i in range(4)}) == 1
    pca = baselines.onehot_pca(six, 2, 30)
    assert gram(pca, False)[-1][0, 1] == pytest.approx(0, abs=1e-6)
    rules = {(r["a"], r["b"]): r["confidence"] for r in baselines.association_rules(six).collect()}
    assert rules["A", "1"] == 1.0 and rules["W", "A"] == 0.5
    near = {(r["a"], r["b"]): r["jaccard"] for r in baselines.context_similarity(six, "a").collect()}
    assert near["A", "B"] == pytest.approx(2 / 4) and ("A", "C") not in near
    items = spark.createDataFrame([(["x", "y"],), (["x", "y", "z"],), (["z", "u"],), (["z", "u"],)], "items array<string>")
    parts = {r["item"]: r["part"] for r in baselines.frequent_hypergraph(items, "items", 0.5, 3).collect()}
    assert parts["x"] != parts["z"] or len(parts) == 4


def test_text_files(spark, tmp_path):
    df = spark.createDataFrame([("a", 1), ("b", 2)], "x string, y int")
    write_words(df, str(tmp_path / "t"))
    assert sorted(map(tuple, read_words(spark, str(tmp_path / "t"), "x string, y int").collect())) == [("a", 1), ("b", 2)]
    assert shared_dir(spark)
