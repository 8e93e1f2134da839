"""Reading weights: top nodes, both ends of a basin, partitions, tuples by score, layouts and node similarity."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.encode import Encoded
from catflow.operators.propagate import columns, gather


def named(enc: Encoded, w: DataFrame, digits: int = 6) -> DataFrame:
    """field_name, value and rounded weights (never -0)."""
    return enc.nodes.join(w, ["field", "node_id"]).select("field", "field_name", "node_id", "value", "freq", *[(F.round(c, digits) + F.lit(0.0)).alias(c) for c in columns(w)])


def top_nodes(enc: Encoded, w: DataFrame, q: int = 10, basin: int = 1, digits: int = 6) -> DataFrame:
    """The q highest weights of each field: field_name, rank, value, weight, weight_share (of squares), l1_share."""
    c = f"w{basin}"
    rows = named(enc, w, digits)
    total = Window.partitionBy("field")
    place = Window.partitionBy("field").orderBy(F.desc(c), "value")
    share = lambda x: F.round(x / F.nullif(F.sum(x).over(total), F.lit(0.0)), digits)
    return rows.select("field_name", F.row_number().over(place).alias("rank"), "value", F.col(c).alias("weight"), share(F.col(c) * F.col(c)).alias("weight_share"), share(F.abs(c)).alias("l1_share")).where(F.col("rank") <= q)


def ends(enc: Encoded, w: DataFrame, q: int = 10, basin: int = 2, digits: int = 6) -> DataFrame:
    """The q most positive and the q most negative nodes of each field: field_name, side, rank, value, weight."""
    c = f"w{basin}"
    rows = named(enc, w, digits)

    def side(name: str, order: Column, sign: Column) -> DataFrame:
        place = Window.partitionBy("field").orderBy(order, "value")
        return rows.where(sign).select("field_name", F.lit(name).alias("side"), F.row_number().over(place).alias("rank"), "value", F.col(c).alias("weight")).where(F.col("rank") <= q)

    return side("+", F.desc(c), F.col(c) > 0).unionByName(side("-", F.asc(c), F.col(c) < 0))


def partition(w: DataFrame, basin: int = 2, eps: float = 0.0) -> DataFrame:
    """field, node_id, side: 1, -1, or 0 for weights within eps of zero."""
    c = F.col(f"w{basin}")
    return w.select("field", "node_id", F.when(F.abs(c) <= eps, 0).otherwise(F.signum(c).cast("int")).alias("side"))


def sided(enc: Encoded, part: DataFrame) -> DataFrame:
    """Tuples with the sides of their members (columns s0..)."""
    return reduce(lambda t, i: t.join(F.broadcast(part.where(F.col("field") == i).select(F.col("node_id").alias(f"n{i}"), F.col("side").alias(f"s{i}"))) if enc.n_nodes < 1_000_000 else part.where(F.col("field") == i).select(F.col("node_id").alias(f"n{i}"), F.col("side").alias(f"s{i}")), f"n{i}", "left"), range(enc.k), enc.tuples)


def partition_quality(enc: Encoded, part: DataFrame) -> DataFrame:
    """kind (inside +, inside -, crossing, neutral), tuples, share: how few tuples join the two ends."""
    s = [F.coalesce(f"s{i}", F.lit(0)) for i in range(enc.k)]
    low, high = F.least(*s), F.greatest(*s)
    kind = F.when((low < 0) & (high > 0), "crossing").when(high > 0, F.when(low > 0, "inside +").otherwise("partly +")).when(low < 0, F.when(high < 0, "inside -").otherwise("partly -")).otherwise("neutral")
    out = sided(enc, part).groupBy(kind.alias("kind")).agg(F.sum("cnt").alias("tuples"))
    return out.withColumn("share", F.round(F.col("tuples") / F.sum("tuples").over(Window.partitionBy()), 6))


def dense_tuples(enc: Encoded, part: DataFrame) -> DataFrame:
    """Tuples all of whose members are at the same end."""
    s = [F.col(f"s{i}") for i in range(enc.k)]
    return sided(enc, part).where((F.least(*s) == F.greatest(*s)) & (s[0] != 0)).select(*[f"n{i}" for i in range(enc.k)], "cnt", s[0].alias("side"))


def decode_tuples(enc: Encoded, rows: DataFrame) -> DataFrame:
    """Values in place of node ids."""
    out = rows
    for i, f in enumerate(enc.fields):
        side = enc.nodes.where(F.col("field") == i).select(F.col("node_id").alias(f"n{i}"), F.col("value").alias(f))
        out = out.join(F.broadcast(side) if enc.n_nodes < 1_000_000 else side, f"n{i}", "left").drop(f"n{i}")
    return out.select(*enc.fields, *[c for c in out.columns if c not in enc.fields])


def score_tuples(enc: Encoded, w: DataFrame, combiner: Combiner, basin: int = 1, digits: int = 6) -> DataFrame:
    """Each tuple with the combination of all its members' weights."""
    c = f"w{basin}"
    scored = gather(enc, w.select("field", "node_id", c)).withColumn("score", F.round(combiner.whole([F.col(f"{c}_{i}") for i in range(enc.k)]), digits) + F.lit(0.0))
    return decode_tuples(enc, scored.select(*[f"n{i}" for i in range(enc.k)], "cnt", "score"))


def plot_frame(enc: Encoded, w: DataFrame, basin: int = 1, density: int = 100, jitter: float = 0.0) -> DataFrame:
    """Parallel coordinates: tuple (a number), position (field), value, y (weight), for `density` in 100 of the tuples.

    A tuple's number comes from its values alone, so the choice is the same in every run."""
    from catflow.functions.portable import hash_unit, string_number

    c = f"w{basin}"
    rows = decode_tuples(enc, gather(enc, w.select("field", "node_id", c)))
    number = string_number(F.concat_ws("|", *[F.coalesce(F.col(f"`{f}`"), F.lit("")) for f in enc.fields]))
    picked = rows.withColumn("tuple", number).where(F.pmod("tuple", F.lit(100)) < density)
    shift = (hash_unit(F.col("tuple"), 5) - 0.5) * jitter if jitter else F.lit(0.0)
    points = F.explode(F.array(*[F.struct(F.lit(i).alias("position"), F.col(f"`{f}`").alias("value"), (F.round(F.col(f"{c}_{i}") + shift, 6) + F.lit(0.0)).alias("y")) for i, f in enumerate(enc.fields)]))
    return picked.select("tuple", "cnt", points.alias("x")).select("tuple", "cnt", "x.*")


def node_similarity(enc: Encoded, w: DataFrame, fld: str, q: int, digits: int = 6) -> DataFrame:
    """a, b, similarity: cosine of the basin coordinates of two values of one field (its q most frequent ones), also of
    values that never share a tuple."""
    names = columns(w)
    rows = enc.nodes.where(F.col("field_name") == fld).orderBy(F.desc("freq"), "value").limit(q).join(w, ["field", "node_id"]).select("value", F.array(*names).alias("x"))
    dot = lambda p, r: F.aggregate(F.zip_with(p, r, lambda u, v: u * v), F.lit(0.0), lambda s, t: s + t)
    a, b = rows.select(F.col("value").alias("a"), F.col("x").alias("xa")), rows.select(F.col("value").alias("b"), F.col("x").alias("xb"))
    pairs = a.join(F.broadcast(b), F.col("a") < F.col("b"))  # at most q * q pairs
    return pairs.select("a", "b", (F.round(dot(F.col("xa"), F.col("xb")) / F.nullif(F.sqrt(dot(F.col("xa"), F.col("xa")) * dot(F.col("xb"), F.col("xb"))), F.lit(0.0)), digits) + F.lit(0.0)).alias("similarity"))


def proximity(top: DataFrame, number: float, around: float | None = None) -> DataFrame:
    """Distance of a read-out's values from a number (on a circle of length `around`), with their ranks."""
    gap = F.abs(F.try_to_number("value", F.lit("999999")).cast("double") - number)
    return top.select("rank", "value", "weight", (gap if around is None else F.least(gap, around - gap)).alias("gap"))
