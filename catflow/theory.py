"""What is provable about the iteration, as functions to compute both sides of each statement."""

from __future__ import annotations

import math
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.operators.basins import starts_needed  # noqa: F401
from catflow.operators.combiners import Combiner
from catflow.operators.encode import Encoded
from catflow.operators.propagate import pair_counts, propagate
from catflow.sources.tables import settle


def tree_counts(enc: Encoded, depth: int) -> DataFrame:
    """field, node_id, trees: labelled trees of this depth over distinct tuples, rooted at each node (exact below 2^53)."""
    flat = Encoded(enc.tuples.withColumn("cnt", F.lit(1).cast("long")), enc.nodes, enc.fields)
    w = enc.nodes.select("field", "node_id", F.lit(1.0).alias("w1"))
    for _ in range(depth):
        w = settle(propagate(flat, w, Combiner.product()), "trees")
    return w.select("field", "node_id", F.col("w1").cast("long").alias("trees"))


def count_trees_slowly(tuples: list[tuple], field: int, value, depth: int) -> int:
    """The same by listing every tree; for tiny tables."""
    if depth == 0:
        return 1
    total = 0
    for t in set(tuples):
        if t[field] == value:
            total += math.prod(count_trees_slowly(tuples, i, v, depth - 1) for i, v in enumerate(t) if i != field)
    return total


def walk_counts(edges: DataFrame, length: int) -> DataFrame:
    """node, walks: walks of this length from each node of an undirected graph (src, dst, both directions given)."""
    w = edges.select(F.col("src").alias("node")).distinct().withColumn("walks", F.lit(1).cast("decimal(38,0)"))
    for _ in range(length):
        w = settle(edges.join(w.withColumnRenamed("node", "dst"), "dst").groupBy(F.col("src").alias("node")).agg(F.sum("walks").cast("decimal(38,0)").alias("walks")), "walks")
    return w


def linear_matrix(enc: Encoded) -> DataFrame:
    """The symmetric matrix that the sum rule iterates: co-occurrence counts of nodes."""
    return pair_counts(enc)


def neighbour_average(edges: DataFrame, x: DataFrame, rounds: int) -> DataFrame:
    """node, x: every number replaced by the average over the neighbours, again and again."""
    for _ in range(rounds):
        x = settle(edges.join(x.withColumnRenamed("node", "dst"), "dst").groupBy(F.col("src").alias("node")).agg(F.avg("x").alias("x")), "average")
    return x


def larger_wins_bound(a: int, b: int) -> float:
    """Least chance that the product rule goes to the larger of two complete hypergraphs, from a random start."""
    return 1 - math.exp(b - a)


def over_node_shares(a: int, b: int) -> tuple[float, float]:
    """Chances of either end from a start over a random node."""
    return a / (a + b), b / (a + b)


def all_tuples(sizes: list[int]) -> list[tuple]:
    return list(product(*[range(n) for n in sizes]))
