"""Accuracy against planted or known groups, convergence, and averages over tables and starts."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from statistics import mean, pstdev

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from catflow.operators.encode import Encoded
from catflow.operators.readout import ends, top_nodes


def _truth(enc: Encoded, truth: DataFrame) -> DataFrame:
    names = F.element_at(F.array(*map(F.lit, enc.fields)), F.col("field") + 1)
    return truth.select(names.alias("field_name"), "value", "grp")


def found_share(enc: Encoded, w: DataFrame, truth: DataFrame, q: int, basin: int = 1) -> DataFrame:
    """One row, `share`: planted nodes among the q heaviest of their field, divided by all planted nodes."""
    known = _truth(enc, truth)
    hit = top_nodes(enc, w, q, basin).join(F.broadcast(known), ["field_name", "value"], "left_semi").agg(F.count("*").alias("hits"))
    return hit.crossJoin(F.broadcast(known.agg(F.count("*").alias("all")))).select((F.col("hits") / F.col("all")).alias("share"))


def purity(enc: Encoded, w: DataFrame, truth: DataFrame, q: int = 10, basin: int = 1) -> float:
    return float(found_share(enc, w, truth, q, basin).first()["share"])


def separation_frame(enc: Encoded, w: DataFrame, truth: DataFrame, basin: int = 2, q: int = 10) -> DataFrame:
    """One row, `separation`: the differences of the two groups' counts at either end, over all planted nodes."""
    known = _truth(enc, truth)
    at = ends(enc, w, q, basin).join(F.broadcast(known), ["field_name", "value"])
    count = lambda side, g: F.coalesce(F.sum(F.when((F.col("side") == side) & (F.col("grp") == g), 1)), F.lit(0))
    sums = at.agg((F.abs(count("+", "A") - count("+", "B")) + F.abs(count("-", "A") - count("-", "B"))).alias("apart"))
    return sums.crossJoin(F.broadcast(known.agg(F.count("*").alias("all")))).select((F.col("apart") / F.col("all")).alias("separation"))


def separation(enc: Encoded, w: DataFrame, truth: DataFrame, basin: int = 2, q: int = 10) -> float:
    return float(separation_frame(enc, w, truth, basin, q).first()["separation"])


def _tagged(enc: Encoded, history: list[DataFrame], c: str) -> DataFrame:
    """iter, field, field_name, value, w of all states, so one job measures them."""
    states = reduce(DataFrame.unionByName, [w.select("field", "node_id", F.col(c).alias("w"), F.lit(i).alias("iter")) for i, w in enumerate(history)])
    return enc.nodes.join(states, ["field", "node_id"]).select("iter", "field", "field_name", "value", (F.round("w", 6) + F.lit(0.0)).alias("w"))


def purity_series(enc: Encoded, history: list[DataFrame], truth: DataFrame, q: int = 10, basin: int = 1) -> list[float]:
    """`purity` of every state."""
    place = Window.partitionBy("iter", "field").orderBy(F.desc("w"), "value")
    known = _truth(enc, truth)
    top = _tagged(enc, history, f"w{basin}").withColumn("rank", F.row_number().over(place)).where(F.col("rank") <= q)
    hits = {r["iter"]: r["n"] for r in top.join(F.broadcast(known), ["field_name", "value"], "left_semi").groupBy("iter").agg(F.count("*").alias("n")).collect()}
    all_ = known.count()
    return [hits.get(i, 0) / all_ for i in range(len(history))]


def starts_purity(enc: Encoded, w: DataFrame, truth: DataFrame, starts: int, q: int = 10) -> list[float]:
    """`purity` of starts that ran side by side, one for each column."""
    return purity_series(enc, [w.select("field", "node_id", F.col(f"w{s + 1}").alias("w1")) for s in range(starts)], truth, q)


def separation_series(enc: Encoded, history: list[DataFrame], truth: DataFrame, basin: int = 2, q: int = 10) -> list[float]:
    """`separation` of every state."""
    known = _truth(enc, truth)
    sided = _tagged(enc, history, f"w{basin}").where("w <> 0").withColumn("side", F.when(F.col("w") > 0, "+").otherwise("-"))
    place = Window.partitionBy("iter", "field", "side").orderBy(F.desc(F.abs("w")), "value")
    ends_ = sided.withColumn("rank", F.row_number().over(place)).where(F.col("rank") <= q).join(F.broadcast(known), ["field_name", "value"])
    sign = F.when(F.col("grp") == "A", 1).when(F.col("grp") == "B", -1).otherwise(0)
    each = ends_.groupBy("iter", "side").agg(F.abs(F.sum(sign)).alias("n")).groupBy("iter").agg(F.sum("n").alias("n"))
    apart, all_ = {r["iter"]: r["n"] for r in each.collect()}, known.count()
    return [apart.get(i, 0) / all_ for i in range(len(history))]


def iters_to(shares: list[float], target: float = 0.9) -> int | None:
    """Rounds until the share reaches the target (None: never)."""
    return next((i for i, s in enumerate(shares) if s >= target), None)


def is_monotone(shares: list[float]) -> bool:
    return all(b >= a - 1e-12 for a, b in zip(shares, shares[1:], strict=False))


def average_runs(one: Callable[[int, int], float], tables: int = 10, starts: int = 10) -> tuple[float, float]:
    """Mean and deviation of one(table, start) over all tables and starts."""
    got = [one(t, s) for t in range(tables) for s in range(starts)]
    return mean(got), pstdev(got)


def end_purity(enc: Encoded, w: DataFrame, truth: DataFrame, q: int = 10, basin: int = 2) -> DataFrame:
    """side, nodes, main (the commonest group at that end), share of the end's known nodes that belong to it."""
    at = ends(enc, w, q, basin).join(F.broadcast(_truth(enc, truth)), ["field_name", "value"])
    counts = at.groupBy("side", "grp").agg(F.count("*").alias("n"))
    return counts.groupBy("side").agg(F.sum("n").alias("nodes"), F.max_by("grp", F.struct("n", "grp")).alias("main"), F.round(F.max("n") / F.sum("n"), 6).alias("share"))
