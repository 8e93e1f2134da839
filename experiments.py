"""The accuracy experiments as averages over tables and starts, printed as Markdown.

EXP_SF_DIR: data folder; EXP_TABLES, EXP_STARTS: tables and starts of each average (10 and 10: 100 runs a point)."""

from __future__ import annotations

import os
from functools import lru_cache, reduce

from pyspark.sql import DataFrame

from bench import session
from catflow import measures, planted
from catflow.operators.combiners import Combiner
from catflow.operators.encode import encode
from catflow.operators.initial import init_many, init_random
from catflow.operators.propagate import Spec, run
from catflow.workloads import RULES

SF = os.environ.get("EXP_SF_DIR", "/root/testdata/sf0.01")
TABLES, STARTS = (int(os.environ.get(x, "10")) for x in ("EXP_TABLES", "EXP_STARTS"))
SEEDS = [1 + 17 * s for s in range(STARTS)]
ALL_RULES = {**RULES, "power2": Combiner.power(2, allow_even=True)}


def curves(table: DataFrame, fields: int, rule: str, rounds: int, truth: DataFrame, q: int) -> list[list[float]]:
    """Share of the known values among the heaviest, for each start (they run side by side) after each round."""
    enc = encode(table, [f"f{i}" for i in range(fields)])
    found = run(enc, init_many(enc, SEEDS), Spec(ALL_RULES[rule]), rounds, trace=True)
    states = [w.select("field", "node_id", f"w{s + 1}").withColumnRenamed(f"w{s + 1}", "w1") for s in range(STARTS) for w in found.history]
    flat = measures.purity_series(enc, states, truth, q)
    return [flat[s * (rounds + 1) : (s + 1) * (rounds + 1)] for s in range(STARTS)]


def averaged(one, points: list[int]) -> list[str]:
    """one(table): curves of all starts. Mean and deviation at some rounds."""
    held = lru_cache(None)(one)
    return ["{:.2f} ({:.2f})".format(*measures.average_runs(lambda t, s, n=n: held(t)[s][n], TABLES, STARTS)) for n in points]


def show(title, head, rows):
    print(f"\n**{title}**\n\n| {' | '.join(map(str, head))} |\n|{'---|' * len(head)}", flush=True)
    for r in rows:
        print("| " + " | ".join(map(str, r)) + " |", flush=True)


def main() -> None:
    spark = session()
    small, large = planted.truth(spark, {"A": range(10)}), planted.truth(spark, {"B": range(40, 80)})
    cells = ((rule, c) for rule in ("absmax", "sum", "product") for c in (0, 2, 4, 6))
    got = {(rule, c): averaged(lambda t, rule=rule, c=c: curves(planted.planted_random(spark, SF, 100, c, t), 3 + c, rule, 10, small, 10), [2, 5, 10]) for rule, c in cells}
    show("Purity beside random columns after rounds 2, 5 and 10 (100 planted rows)", ("rule", "columns", "round 2", "5", "10"), [(*k, *v) for k, v in got.items()])
    rows = []
    for rule in ALL_RULES:
        one = lambda t, rule=rule: [[x * 2 for x in y] for y in curves(planted.two_sets(spark, table=t), 3, rule, 12, large, 20)]
        rows.append((rule, *averaged(one, [1, 2, 4, 8, 12])))
    show("Share of the larger of two sets among the 20 heaviest", ("rule", "round 1", "2", "4", "8", "12"), rows)
    both, rows = planted.truth(spark, {"A": range(10), "B": range(10, 20)}), []
    enc = encode(planted.planted_two(spark, SF, 200), ["f0", "f1", "f2"])
    for rule in ("absmax", "sum", "product"):
        runs = [run(enc, init_random(enc, s, m=2), Spec(RULES[rule], m=2, ortho="global"), 20, trace=True).history for s in SEEDS[:3]]
        got = [measures.separation_series(enc, h[::5], both) for h in runs]
        rows.append((rule, *[f"{reduce(lambda a, b: a + b, x) / len(x):.2f}" for x in zip(*got, strict=True)][1:]))
    show("Separation of two clusters in the second basin (3 starts)", ("rule", "round 5", "10", "15", "20"), rows)


if __name__ == "__main__":
    main()
