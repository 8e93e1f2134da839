"""Propagation over an arbitrary collection of sets (variable size): incidence(set_id, node_id, cnt).

Each set's members are combined once into a few aggregates, and every member takes its own part back out: totals for
sums and powers, product with a count of zeros, the two largest magnitudes. Nodes may belong to one space or to fields.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.functions.portable import hash_unit, int_power, signed_root, string_number
from catflow.operators.combiners import Combiner
from catflow.operators.propagate import columns, orthonormalise
from catflow.sources.tables import Slots, settle


def incidence(df: DataFrame, set_col: str, members: str) -> DataFrame:
    """set_id, node_id (the member itself as a string), cnt of an array column; repeated members of a set count once."""
    return df.select(F.col(set_col).alias("set_id"), F.explode(F.array_distinct(members)).alias("node_id")).select("set_id", F.col("node_id").cast("string").alias("node_id")).where(F.col("node_id").isNotNull()).withColumn("cnt", F.lit(1).cast("long"))


def propagate_sets(inc: DataFrame, w: DataFrame, combiner: Combiner) -> DataFrame:
    """node_id, w1..wm: the sum over the sets that hold a node of the combination of their other members, for each
    configuration; all share the joins. Sets of one member give nothing."""
    names, name, p = columns(w), combiner.name, combiner.p
    rows = inc.join(w, "node_id").select("set_id", "node_id", "cnt", *names)
    per, given = [F.count("*").alias("size")], {}
    if name in ("sum", "power"):
        per += [F.sum(int_power(F.col(c), p)).alias(f"{c}_total") for c in names]
        rest = {c: F.col(f"{c}_total") - int_power(F.col(c), p) for c in names}
        given = {c: rest[c] if p == 1 else signed_root(rest[c], p) for c in names}
    elif name == "product":
        for c in names:
            zero, minus = (F.col(c) == 0).cast("int"), (F.col(c) < 0).cast("int")
            log = F.when(F.col(c) != 0, F.ln(F.abs(c))).otherwise(0.0)
            per += [F.sum(zero).alias(f"{c}_zeros"), F.sum(log).alias(f"{c}_logs"), F.sum(minus).alias(f"{c}_minus")]
            sign = F.when(F.pmod(F.col(f"{c}_minus") - minus, F.lit(2)) == 1, -1.0).otherwise(1.0)
            given[c] = F.when(F.col(f"{c}_zeros") - zero > 0, 0.0).otherwise(sign * F.exp(F.col(f"{c}_logs") - log))
    elif name == "absmax":
        key = lambda c: F.struct(F.abs(c).alias("m"), F.col(c).alias("w"), F.col("node_id").alias("node"))
        per += [F.max(key(c)).alias(f"{c}_one") for c in names]
    else:
        raise ValueError("sets of any size need a rule of this list: product, sum, power, absmax")
    whole = rows.groupBy("set_id").agg(*per)
    if name == "absmax":
        others = rows.join(whole, "set_id").groupBy("set_id").agg(*[F.max(F.when(F.col("node_id") != F.col(f"{c}_one.node"), key(c))).alias(f"{c}_two") for c in names])
        whole = whole.join(others, "set_id")
        given = {c: F.when(F.col("node_id") == F.col(f"{c}_one.node"), F.col(f"{c}_two.w")).otherwise(F.col(f"{c}_one.w")) for c in names}
    sums = rows.join(whole, "set_id").where("size > 1").groupBy("node_id").agg(*[F.sum(F.col("cnt") * given[c]).alias(c) for c in names])
    return w.select("node_id").join(sums, "node_id", "left").select("node_id", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in names])


def normalise_sets(w: DataFrame) -> DataFrame:
    names = columns(w)
    total = w.agg(*[F.sqrt(F.sum(F.col(c) * F.col(c))).alias(f"{c}_size") for c in names])
    return w.crossJoin(F.broadcast(total)).select("node_id", *[F.when(F.col(f"{c}_size") > 0, F.col(c) / F.col(f"{c}_size")).otherwise(0.0).alias(c) for c in names])


def start_sets(inc: DataFrame, seed: int | None = None, m: int = 1) -> DataFrame:
    """Uniform, or m random configurations."""
    nodes = inc.select("node_id").distinct()
    if seed is not None:  # stored, else the arithmetic hash repeats the number's expression many times over
        nodes = settle(nodes.select("node_id", string_number(F.col("node_id")).alias("number")), "set-numbers")
    return normalise_sets(nodes.select("node_id", *[(F.lit(1.0) if seed is None else hash_unit(F.col("number"), seed + b)).alias(f"w{b + 1}") for b in range(m)]))


def orthonormalise_sets(w: DataFrame, store: Callable[[DataFrame, str], DataFrame] = settle) -> DataFrame:
    """Orthogonal configurations of length 1; the first stays."""
    return orthonormalise(w.select(F.lit(0).alias("field"), "*"), "global", 1, store=store).drop("field")


def step_sets(inc: DataFrame, w: DataFrame, combiner: Combiner, store: Callable[[DataFrame, str], DataFrame] = settle) -> DataFrame:
    w = normalise_sets(propagate_sets(inc, w, combiner))
    return orthonormalise_sets(store(w, "set-weights"), store) if len(columns(w)) > 1 else w


def run_sets(inc: DataFrame, w: DataFrame, combiner: Combiner, iters: int, plan: str = "auto") -> DataFrame:
    """`iters` rounds from `w`; with several configurations they are kept orthogonal. Weights that fit the driver and
    every worker go by the Arrow kernel, others block by block (plan: auto, kernel, blocks, or relational by joins)."""
    from catflow.plans import set_blocks, set_kernel

    store = Slots(inc.sparkSession, "set-weights", 6)
    w = store(w)
    if plan == "kernel" or plan == "auto" and set_kernel.fits(w.count(), len(columns(w)), combiner):
        return set_kernel.run_kernel(inc, w, combiner, iters)
    if plan == "blocks" or plan == "auto" and set_kernel.known(combiner):
        return set_blocks.run_blocks(inc, w, combiner, iters)
    if len(columns(w)) > 1:
        w = store(orthonormalise_sets(w, store))
    for _ in range(iters):
        w = store(step_sets(inc, w, combiner, store))
    return w


def token_sets(docs: DataFrame) -> DataFrame:
    """set_id, node_id, cnt of all words of documents; documents without a word drop out."""
    return incidence(docs.select("doc_id", F.regexp_extract_all(F.lower("text"), F.lit(r"(\w+)")).alias("words")), "doc_id", "words")
