"""Which physical plan an iteration takes: small (kernel or broadcast), hybrid, or large (long incidence, both shuffled)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.encode import Encoded
from catflow.operators.propagate import BROADCAST_BYTES, Spec, columns


def choose(enc: Encoded, m: int, budget: int = BROADCAST_BYTES, spec: Spec | None = None) -> dict[str, str]:
    """Plan for the table, and for each field whether its weights are broadcast or shuffled. Plans: kernel (nodes and
    weights fit every worker and the driver, and the rule is one of the engine's), small (all weights are broadcast),
    hybrid, large (all are shuffled)."""
    from catflow.plans.kernel import fits

    size = {f: enc.field_sizes.get(f, 0) * (24 + 8 * m) for f in range(enc.k)}
    fit, left = {}, budget
    for f in sorted(size, key=size.get):
        fit[f] = size[f] <= left
        left -= size[f] if fit[f] else 0
    plan = "small" if all(fit.values()) else "large" if not any(fit.values()) else "hybrid"
    if plan == "small" and spec is not None and fits(enc, spec):
        plan = "kernel"
    return {"plan": plan, **{enc.fields[f]: "broadcast" if ok else "shuffle" for f, ok in sorted(fit.items())}}


def worth_merging(df: DataFrame, fields: list[str], share: float = 0.01) -> float:
    """Rows per distinct tuple in a sample: merging equal tuples pays off above about 1.2."""
    some = df.select(*fields).sample(share, 1)
    n, d = some.count(), some.distinct().count()
    return n / d if d else 1.0


def long_propagate(enc: Encoded, w: DataFrame, combiner: Combiner) -> DataFrame:
    """One round without any broadcast: members as rows, combined per tuple by aggregates, for tables whose nodes fit no
    executor. Frequent nodes are split off by Spark's skew handling in the first join."""
    names, key = columns(w), [f"n{i}" for i in range(enc.k)]
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("field"), F.col(f"n{i}").alias("node_id")) for i in range(enc.k)]))
    rows = enc.tuples.select(*key, "cnt", each.alias("x")).select(*key, "cnt", "x.*").where(F.col("node_id").isNotNull()).join(w.hint("merge"), ["field", "node_id"])
    # the members of a tuple are few (one for each field), so they meet in one row
    met = rows.groupBy(*key, "cnt").agg(*[F.max(F.when(F.col("field") == i, F.struct(*names))).alias(f"m{i}") for i in range(enc.k)])
    given = {c: combiner.others([F.col(f"m{i}")[c] for i in range(enc.k)]) for c in names}
    out = F.explode(F.array(*[F.struct(F.lit(i).alias("field"), F.col(f"n{i}").alias("node_id"), *[given[c][i].alias(c) for c in names]) for i in range(enc.k)]))
    sums = met.select("cnt", out.alias("x")).select("cnt", "x.*").where(F.col("node_id").isNotNull()).groupBy("field", "node_id").agg(*[F.sum(F.col("cnt") * F.col(c)).alias(c) for c in names])
    return w.select("field", "node_id").join(sums, ["field", "node_id"], "left").select("field", "node_id", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in names])
