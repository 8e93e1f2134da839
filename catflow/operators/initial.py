"""First configurations: uniform, random, over a node, given, and many at once."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.functions.portable import hash_unit, string_number
from catflow.operators.encode import Encoded, node_id
from catflow.operators.propagate import normalise


def init_uniform(enc: Encoded, m: int = 1) -> DataFrame:
    return normalise(enc.nodes.select("field", "node_id", *[F.lit(1.0).alias(f"w{b + 1}") for b in range(m)]))


def random_value(seed: int, by_field: bool = True) -> F.Column:
    """A number in [0, 1) from field and value (or from the value alone), the same in every engine and partitioning."""
    number = string_number(F.coalesce(F.col("value"), F.lit("")))
    return hash_unit(number + F.col("field") * 7919 if by_field else number, seed)


def init_random(enc: Encoded, seed: int, m: int = 1, low: float = 0.0, high: float = 1.0, norm: bool = True, by_field: bool = True) -> DataFrame:
    """by_field=False: a value that stands in two fields starts alike in both, so their signs agree."""
    w = enc.nodes.select("field", "node_id", *[(random_value(seed + b, by_field) * (high - low) + low).alias(f"w{b + 1}") for b in range(m)])
    return normalise(w) if norm else w


def init_over(enc: Encoded, fld: str, value: str) -> DataFrame:
    """1 for every node that shares a tuple with the given one (and for it), 0 elsewhere."""
    i = enc.fields.index(fld)
    near = enc.tuples.where(F.col(f"n{i}") == node_id(i, F.lit(value).cast("string")))
    members = near.select(F.explode(F.array(*[F.struct(F.lit(j).alias("field"), F.col(f"n{j}").alias("node_id")) for j in range(enc.k)])).alias("x")).select("x.*").distinct()
    return normalise(enc.nodes.select("field", "node_id").join(members.withColumn("w1", F.lit(1.0)), ["field", "node_id"], "left").select("field", "node_id", F.coalesce("w1", F.lit(0.0)).alias("w1")))


def init_from(enc: Encoded, weights: DataFrame) -> DataFrame:
    """Weights by field_name, value, w1..wm; nodes that they lack have 0 (warm start)."""
    names = [c for c in weights.columns if c not in ("field_name", "value")]
    joined = enc.nodes.join(weights, ["field_name", "value"], "left")
    return normalise(joined.select("field", "node_id", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in names]))


def init_many(enc: Encoded, seeds: list[int]) -> DataFrame:
    """One column for each seed: all starts share every scan of the tuples."""
    return reduce(lambda w, x: w.withColumn(f"w{x[0] + 1}", random_value(x[1])), enumerate(seeds), enc.nodes.select("field", "node_id", "value")).drop("value")
