"""The iteration: gather the other members' weights, combine, add up at the nodes, rescale, focus, keep orthogonal.

Weights are a table field, node_id, w1..wm with one column for each configuration that travels along; all share one scan
of the tuples. `run` picks the plan (plans/regimes.py): small tables of weights go by the Arrow kernel, tables whose nodes
fit nowhere by the all-shuffle plan, all others by the relational plan here. If the weights fit the broadcast budget they go to the tuples (one small exchange of partial sums per
round); otherwise both sides are joined by shuffle. Weights are stored after every round, so a lost executor costs
one round at most.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.encode import Encoded
from catflow.sources.tables import Slots, settle

#: Bytes of weights that are broadcast at most.
BROADCAST_BYTES = 64 << 20


@dataclass(frozen=True)
class Spec:
    """What is iterated. norm: l2, l1, max or none; norm_scope: field or global; ortho: global or field."""

    combiner: Combiner = field(default_factory=Combiner.absmax)
    m: int = 1
    norm: str = "l2"
    norm_scope: str = "field"
    ortho: str = "global"
    masks: tuple[tuple[str, tuple[str, ...]], ...] = ()
    augments: tuple[tuple[str, str, float], ...] = ()
    augment_all: bool = False

    def __post_init__(self):
        if self.m > 1 and not self.combiner.signed:
            raise ValueError("a rule that drops signs has no further basins")

    def mask(self, fld: str, values: list[str]) -> Spec:
        return replace(self, masks=(*self.masks, (fld, tuple(values))))

    def augment(self, fld: str, value: str, x: float) -> Spec:
        if x <= 0:
            raise ValueError("an augment must be positive")
        return replace(self, augments=(*self.augments, (fld, value, x)))


def columns(w: DataFrame) -> list[str]:
    return [c for c in w.columns if c.startswith("w") and c[1:].isdigit()]


def _small(w_rows: int, m: int) -> bool:
    return w_rows * (24 + 8 * m) <= BROADCAST_BYTES


def _side(enc: Encoded, w: DataFrame, i: int, names: list[str]) -> DataFrame:
    side = w.where(F.col("field") == i).select(F.col("node_id").alias(f"n{i}"), *[F.col(c).alias(f"{c}_{i}") for c in names])
    # field by field, so small fields go to the tuples even where a huge one must be shuffled
    return F.broadcast(side) if _small(enc.field_sizes.get(i, 0) * enc.k, len(names)) else side


def gather(enc: Encoded, w: DataFrame) -> DataFrame:
    """Tuples with each member's weights (columns w{b}_{i}); absent members have null."""
    return reduce(lambda t, i: t.join(_side(enc, w, i, columns(w)), f"n{i}", "left"), range(enc.k), enc.tuples)


def propagate(enc: Encoded, w: DataFrame, combiner: Combiner) -> DataFrame:
    """For each node the sum, over the tuples that hold it, of the combined weights of their other members."""
    names = columns(w)
    if enc.k == 2 or combiner.linear:
        return linear_propagate(enc, w)
    if combiner.name == "product":  # two zero members leave nothing to give: such tuples stop here
        zeros = lambda c: reduce(lambda a, b: a + b, [F.coalesce(F.col(f"{c}_{i}") == 0, F.lit(False)).cast("int") for i in range(enc.k)])
        rows = gather(enc, w).where(reduce(lambda a, b: a | b, [zeros(c) < 2 for c in names]))
    else:
        rows = gather(enc, w)
    given = {c: combiner.others([F.col(f"{c}_{i}") for i in range(enc.k)]) for c in names}
    out = F.explode(F.array(*[F.struct(F.lit(i).alias("field"), F.col(f"n{i}").alias("node_id"), *[given[c][i].alias(c) for c in names]) for i in range(enc.k)]))
    return _landed(enc, w, rows.select("cnt", out.alias("x")).select("cnt", "x.*"), names)


def pair_counts(enc: Encoded) -> DataFrame:
    """How often two nodes of different fields share a tuple: field, node_id, other_field, other_id, cnt."""
    pairs = F.explode(F.array(*[F.struct(F.lit(i).alias("field"), F.col(f"n{i}").alias("node_id"), F.lit(j).alias("other_field"), F.col(f"n{j}").alias("other_id")) for i in range(enc.k) for j in range(enc.k) if i != j]))
    return enc.tuples.select("cnt", pairs.alias("x")).where("x.node_id is not null and x.other_id is not null").groupBy("x.field", "x.node_id", "x.other_field", "x.other_id").agg(F.sum("cnt").alias("cnt"))


def linear_propagate(enc: Encoded, w: DataFrame) -> DataFrame:
    """Sums (and any rule where a tuple has one other member) need only pair counts, which are added up once."""
    names = columns(w)
    if "pairs" not in enc._ids:
        enc._ids["pairs"] = settle(pair_counts(enc), "pairs")
    side = w.select(F.col("field").alias("other_field"), F.col("node_id").alias("other_id"), *names)
    side = F.broadcast(side) if _small(enc.n_nodes, len(names)) else side
    return _landed(enc, w, enc._ids["pairs"].join(side, ["other_field", "other_id"]).select("cnt", "field", "node_id", *names), names)


def _landed(enc: Encoded, w: DataFrame, rows: DataFrame, names: list[str]) -> DataFrame:
    sums = rows.where(F.col("node_id").isNotNull()).groupBy("field", "node_id").agg(*[F.sum(F.col("cnt") * F.col(c)).alias(c) for c in names])
    # nodes to which no tuple gave anything have weight 0
    return w.select("field", "node_id").join(sums, ["field", "node_id"], "left").select("field", "node_id", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in names])


def normalise(w: DataFrame, norm: str = "l2", scope: str = "field") -> DataFrame:
    """Rescale each field's weights (or all at once). A field whose weights all vanish keeps its zeros."""
    if norm == "none":
        return w
    names, size = columns(w), {"l2": lambda c: F.sqrt(F.sum(c * c)), "l1": lambda c: F.sum(F.abs(c)), "max": lambda c: F.max(F.abs(c))}[norm]
    by = ["field"] if scope == "field" else []
    total = w.groupBy(*by).agg(*[size(F.col(c)).alias(f"{c}_size") for c in names])
    joined = w.join(F.broadcast(total), "field") if by else w.crossJoin(F.broadcast(total))  # one row per field, or one
    return joined.select("field", "node_id", *[F.when(F.col(f"{c}_size") > 0, F.col(c) / F.col(f"{c}_size")).otherwise(F.lit(0.0)).alias(c) for c in names])


def focus(w: DataFrame, enc: Encoded, spec: Spec) -> DataFrame:
    """Masked nodes get 0, augmented ones the extra weight (in the first configuration, or in all)."""
    if not (spec.masks or spec.augments):
        return w
    from catflow.operators.encode import node_id

    masked = [(F.col("field") == enc.fields.index(f)) & (F.col("node_id") == node_id(enc.fields.index(f), F.lit(v))) for f, vs in spec.masks for v in vs]
    hidden = reduce(lambda a, b: a | b, masked) if masked else F.lit(False)
    out = []
    for b, c in enumerate(columns(w)):
        x = F.when(hidden, F.lit(0.0)).otherwise(F.col(c))
        if b == 0 or spec.augment_all:
            for f, v, more in spec.augments:
                i = enc.fields.index(f)
                x = x + F.when((F.col("field") == i) & (F.col("node_id") == node_id(i, F.lit(v))), F.lit(float(more))).otherwise(F.lit(0.0))
        out.append(x.alias(c))
    return w.select("field", "node_id", *out)


def gram(w: DataFrame, by_field: bool) -> dict[int, np.ndarray]:
    """All dot products of the configurations, in one aggregate; m * m numbers (for each field) reach the driver."""
    names = columns(w)
    pairs = [(i, j) for i in range(len(names)) for j in range(i + 1)]
    sums = [F.sum(F.col(names[i]) * F.col(names[j])).alias(f"g{i}_{j}") for i, j in pairs]
    out = {}
    for r in (w.groupBy("field").agg(*sums) if by_field else w.agg(*sums)).collect():
        g = np.zeros((len(names), len(names)))
        for i, j in pairs:
            g[i, j] = g[j, i] = r[f"g{i}_{j}"] or 0.0
        out[r["field"] if by_field else -1] = g
    return out


class Degenerate(ValueError):
    """Fewer independent configurations than asked for."""


def triangular(g: np.ndarray, tol: float = 1e-13) -> np.ndarray:
    """L with L g L' = 1, lower triangular (what sequential orthogonalisation does to the vectors of Gram matrix g)."""
    m = len(g)
    out = np.zeros((m, m))
    for i in range(m):
        row = np.zeros(m)
        row[i] = 1.0
        for j in range(i):
            row -= (out[j] @ g @ row) * out[j]
        size = row @ g @ row
        if size <= tol * max(g[i, i], 1e-300):
            raise Degenerate(f"configuration {i + 1} depends on those before it")
        out[i] = row / np.sqrt(size)
    return out


def orthonormalise(w: DataFrame, scope: str = "global", k: int = 1, passes: int = 2, store: Callable[[DataFrame, str], DataFrame] = settle) -> DataFrame:
    """Orthogonal configurations. Global: of length sqrt(k) as whole vectors, so the first, already rescaled field by
    field, stays as it is. Field: orthonormal inside each field."""
    names = columns(w)
    if len(names) == 1:
        return w
    for nth in range(passes):
        factors = {f: triangular(g) for f, g in gram(w, scope == "field").items()}
        out = []
        for i, c in enumerate(names):
            if scope == "field":
                x = F.lit(None).cast("double")
                for f, t in factors.items():
                    mixed = reduce(lambda a, b: a + b, [F.col(names[j]) * float(t[i, j]) for j in range(i + 1)])
                    x = F.when(F.col("field") == f, F.col(c) if i == 0 else mixed).otherwise(x)
            else:
                t = factors[-1] * np.sqrt(k)
                x = F.col(c) if i == 0 else reduce(lambda a, b: a + b, [F.col(names[j]) * float(t[i, j]) for j in range(i + 1)])
            out.append(x.alias(c))
        w = w.select("field", "node_id", *out)
        if nth + 1 < passes:
            w = store(w, "ortho")
    return w


def gram_schmidt(w: DataFrame, scope: str = "global", k: int = 1) -> DataFrame:
    """The sequential procedure, one aggregate for each configuration: the reference for `orthonormalise`."""
    names = columns(w)
    by = ["field"] if scope == "field" else []
    length = 1.0 if scope == "field" else float(np.sqrt(k))
    for i, c in enumerate(names):
        for done in names[:i]:
            dots = w.groupBy(*by).agg(F.sum(F.col(c) * F.col(done)).alias("_dot"), F.sum(F.col(done) * F.col(done)).alias("_sq"))
            w = w.join(F.broadcast(dots), by) if by else w.crossJoin(F.broadcast(dots))
            w = w.withColumn(c, F.col(c) - F.col(done) * F.col("_dot") / F.nullif("_sq", F.lit(0.0))).select("field", "node_id", *names)
        if i:
            size = w.groupBy(*by).agg(F.sqrt(F.sum(F.col(c) * F.col(c))).alias("_size"))
            w = w.join(F.broadcast(size), by) if by else w.crossJoin(F.broadcast(size))
            w = w.withColumn(c, F.col(c) * length / F.nullif("_size", F.lit(0.0))).select("field", "node_id", *names)
    return w


def mask_frequent(enc: Encoded, spec: Spec, fld: str, q: int) -> Spec:
    """Mask the q most frequent values of a field."""
    top = enc.nodes.where(F.col("field_name") == fld).orderBy(F.desc("freq"), "value").limit(q).collect()
    return spec.mask(fld, [r["value"] for r in top])


def step(enc: Encoded, w: DataFrame, spec: Spec, by: Callable = propagate, store: Callable[[DataFrame, str], DataFrame] = settle) -> DataFrame:
    """One application of the map: combine and add, rescale, focus, orthonormalise."""
    w = focus(normalise(by(enc, w, spec.combiner), spec.norm, spec.norm_scope), enc, spec)
    if spec.m > 1:
        w = orthonormalise(store(w, "weights"), spec.ortho, enc.k, store=store)
    return w


def delta(old: DataFrame, new: DataFrame, metric: str = "max") -> DataFrame:
    """Change between two rounds, one row per configuration: basin, delta."""
    names = columns(new)
    both = new.join(old.select("field", "node_id", *[F.col(c).alias(f"o{c}") for c in names]), ["field", "node_id"])
    diff = lambda c: F.col(c) - F.col(f"o{c}")
    size = {
        "max": lambda c: F.max(F.abs(diff(c))),
        "l2": lambda c: F.sqrt(F.sum(diff(c) * diff(c))),
        "cos": lambda c: F.sum(F.col(c) * F.col(f"o{c}")) / F.sqrt(F.sum(F.col(c) * F.col(c)) * F.sum(F.col(f"o{c}") * F.col(f"o{c}"))),
    }[metric]
    one = both.agg(*[size(c).alias(c) for c in names])
    return one.select(F.explode(F.array(*[F.struct(F.lit(int(c[1:])).alias("basin"), F.col(c).alias("delta")) for c in names])).alias("x")).select("x.*")


@dataclass
class RunResult:
    weights: DataFrame
    iters: int
    history: list[DataFrame]
    kind: str = "open"
    period: int = 0

    def basins(self) -> DataFrame:
        spark = self.weights.sparkSession
        return spark.createDataFrame([(0, b + 1, self.kind, self.period, self.iters) for b in range(len(columns(self.weights)))], "run_id int, basin int, kind string, period int, iters int")


def fingerprint_delta(a: DataFrame, b: DataFrame) -> float:
    return max(r["delta"] or 0.0 for r in delta(a, b).collect())


def run(enc: Encoded, w: DataFrame, spec: Spec, iters: int, *, tol: float | None = None, max_period: int = 4, trace: bool = False, plan: str = "auto") -> RunResult:
    """Iterate up to `iters` rounds from `w`. With tol, stop at a fixed point or at a cycle of at most max_period.

    plan: auto, kernel, relational or large. Without trace and tol only the last rounds stay in the shared folder."""
    from catflow.plans.regimes import choose, long_propagate

    if plan == "auto":
        plan = {"kernel": "kernel", "large": "large"}.get(choose(enc, spec.m, spec=spec)["plan"], "relational")
    if plan == "kernel":
        return _run_kernel(enc, w, spec, iters, tol, max_period, trace)
    by = long_propagate if plan == "large" else propagate
    keep = trace or tol is not None
    store = settle if keep else Slots(w.sparkSession, "weights", 6)
    w = store(normalise(w, spec.norm, spec.norm_scope), "weights")
    if spec.m > 1:
        w = store(orthonormalise(w, spec.ortho, enc.k, store=store), "weights")
    history = [w]
    for n in range(1, iters + 1):
        w = store(step(enc, w, spec, by, store), "weights")
        if tol is not None:
            for period, old in enumerate(reversed(history[-max_period:]), 1):
                if fingerprint_delta(old, w) <= tol:
                    return RunResult(w, n, [*history, w], "fixed" if period == 1 else "cycle", period)
        history = [*history, w] if keep else [w]
    return RunResult(w, iters, history)


def _run_kernel(enc: Encoded, start: DataFrame, spec: Spec, iters: int, tol: float | None, max_period: int, trace: bool) -> RunResult:
    from catflow.plans.kernel import Kernel

    kernel = Kernel(enc, spec)
    w = kernel.load(start)
    history, kind, period = [w], "open", 0
    for n in range(1, iters + 1):
        w = kernel.step(w)
        same = [p for p, old in enumerate(reversed(history[-max_period:]), 1) if tol is not None and np.abs(old - w).max(initial=0.0) <= tol]
        history = [*history, w] if trace or tol is not None else [w]
        if same:
            kind, period, iters = "fixed" if same[0] == 1 else "cycle", same[0], n
            break
    frames = [kernel.frame(x) for x in history]
    return RunResult(frames[-1], iters, frames, kind, period)


def long_form(w: DataFrame, run_id: int = 0) -> DataFrame:
    """run_id, basin, field, node_id, weight."""
    return w.select(F.lit(run_id).alias("run_id"), F.explode(F.array(*[F.struct(F.lit(int(c[1:])).alias("basin"), F.col(c).alias("weight")) for c in columns(w)])).alias("x"), "field", "node_id").select("run_id", "x.basin", "field", "node_id", "x.weight")


def canonical_sign(w: DataFrame) -> DataFrame:
    """Turn every configuration but the first so that its entry of largest magnitude (ties: least node) is positive."""
    names = columns(w)
    top = w.agg(*[F.max_by(F.signum(F.col(c)), F.struct(F.round(F.abs(c), 9), -F.col("field"), -F.col("node_id").cast("decimal(20,0)"))).alias(f"s{c}") for c in names])
    return w.crossJoin(F.broadcast(top)).select("field", "node_id", *[(F.col(c) * F.when((F.col(f"s{c}") < 0) & F.lit(c != "w1"), -1.0).otherwise(1.0)).alias(c) for c in names])


