"""The iteration as an Arrow kernel, for weights that fit every executor.

Tuples are stored with dense node numbers; a task gathers weights, combines them and adds up its part in arrays, and
returns one partial sum per node that it touched. Where a field has many nodes, tuples are stored by ranges of its
numbers, so tasks touch few nodes in common. Results equal those of the relational plan."""

from __future__ import annotations

from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.encode import Encoded
from catflow.operators.propagate import BROADCAST_BYTES, Spec, triangular
from catflow.sources.tables import numbered, settle, ship


#: Bytes of nodes and weights up to which the engine picks the kernel by itself.
KERNEL_BYTES = 16 << 20
#: Bytes of weights that the kernel takes at most where it is asked for: they are on the driver and in every worker.
WIDE_BYTES = 64 << 20
#: A field with more nodes than this has its tuples stored by ranges of its numbers.
MANY = 1 << 16


def fits(enc: Encoded, spec: Spec) -> bool:
    """Does the engine pick the kernel for this table and rule?"""
    return spec.combiner.fn is None and enc.n_nodes * (64 + 8 * spec.m) <= KERNEL_BYTES


def fits_wide(enc: Encoded, spec: Spec) -> bool:
    """May the kernel take this table and rule where it is asked for?"""
    return spec.combiner.fn is None and enc.n_nodes * 8 * spec.m <= WIDE_BYTES


def dense(enc: Encoded) -> tuple[DataFrame, DataFrame]:
    """Tuples d0..d{k-1}, cnt and nodes with `d`: numbers 0.. over all fields. For node counts within the kernel's bound."""
    if enc.n_nodes * 8 > WIDE_BYTES:
        raise ValueError("too many nodes for the kernel; use the relational plan")
    if "dense" not in enc._ids:
        nodes = numbered(enc.nodes.orderBy("field", "node_id"), "dense-nodes")
        t = enc.tuples
        for i in range(enc.k):
            side = nodes.where(F.col("field") == i).select(F.col("node_id").alias(f"n{i}"), F.col("d").alias(f"d{i}"))
            t = t.join(F.broadcast(side) if enc.field_sizes.get(i, 0) * 48 <= BROADCAST_BYTES else side, f"n{i}", "left")
        t = t.select(*[F.coalesce(f"d{i}", F.lit(-1)).alias(f"d{i}") for i in range(enc.k)], "cnt")
        widest = max(range(enc.k), key=lambda i: enc.field_sizes.get(i, 0))
        if enc.field_sizes.get(widest, 0) > MANY:
            t = t.repartitionByRange(f"d{widest}")
        enc._ids["dense"] = settle(t, "dense-tuples"), nodes
    return enc._ids["dense"]


def _pick(a, b):
    high, low = np.maximum(a, b), np.minimum(a, b)
    return np.where(high >= -low, high, low)


def combine_others(c: Combiner, x: np.ndarray) -> np.ndarray:
    """(members, rows, m) weights -> for each member the combination of the others."""
    if c.name == "power" and c.p > 1:
        x = x**c.p
    join = {"product": np.multiply, "absmax": _pick}.get(c.name, np.add)
    k = len(x)
    left, right = [x[0]], [x[-1]]
    for i in range(1, k - 1):
        left.append(join(left[-1], x[i]))
        right.append(join(x[k - 1 - i], right[-1]))
    out = np.stack([right[k - 2] if i == 0 else left[k - 2] if i == k - 1 else join(left[i - 1], right[k - 2 - i]) for i in range(k)])
    return np.sign(out) * np.abs(out) ** (1 / c.p) if c.name == "power" and c.p > 1 else out


def sums(tuples: DataFrame, k: int, w: np.ndarray, combiner: Combiner) -> np.ndarray:
    """One pass: (nodes, m) sums. What a task returns is bounded by the nodes, and adding up is done by Spark."""
    spark = tuples.sparkSession
    ship(spark)
    n, m = w.shape
    shared = spark.sparkContext.broadcast(np.vstack([w, np.full((1, m), combiner.neutral)]))  # the last row: absent members

    def run(batches):
        own, total = shared.value, np.zeros((m, n))
        for batch in batches:
            if not batch.num_rows:
                continue
            d = np.stack([batch.column(i).to_numpy() for i in range(k)])
            given = combine_others(combiner, own[d]) * batch.column(k).to_numpy()[None, :, None]
            for i in range(k):
                at, more = d[i], given[i]
                if at.min() < 0:
                    at, more = at[at >= 0], more[at >= 0]
                if len(at):
                    low, high = int(at.min()), int(at.max()) + 1
                    for j in range(m):
                        total[j, low:high] += np.bincount(at - low, more[:, j], high - low)
        hit = np.flatnonzero(total.any(axis=0))
        for at in range(0, len(hit), 1 << 16):
            part = hit[at : at + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), *[pa.array(total[j, part]) for j in range(m)]], ["d", *[f"w{j + 1}" for j in range(m)]])

    names = [f"w{j + 1}" for j in range(m)]
    added = tuples.mapInArrow(run, "d int, " + ", ".join(f"{x} double" for x in names)).groupBy("d").agg(*[F.sum(x).alias(x) for x in names])
    got = added.toArrow()
    out = np.zeros((n, m))
    out[got.column("d").to_numpy()] = np.stack([got.column(x).to_numpy() for x in names], axis=1)
    shared.destroy()
    return out


class Kernel:
    """Weights as arrays in the order of the dense numbers, and one round of the map on them."""

    def __init__(self, enc: Encoded, spec: Spec, store: tuple[DataFrame, DataFrame] | None = None):
        self.enc, self.spec = enc, spec
        self.tuples, self.nodes = store or dense(enc)
        self.fields = np.repeat(np.arange(enc.k), [enc.field_sizes.get(i, 0) for i in range(enc.k)])  # numbers go field by field
        self.hidden, self.more = np.zeros(len(self.fields), bool), np.zeros(len(self.fields))
        if spec.masks or spec.augments:
            masked = {(enc.fields.index(f), v) for f, vs in spec.masks for v in vs}
            extra = {(enc.fields.index(f), v): a for f, v, a in spec.augments}
            at = [(int(f), v) for f, v in zip(self.fields, self.values, strict=True)]
            self.hidden, self.more = np.array([x in masked for x in at], bool), np.array([extra.get(x, 0.0) for x in at], float)

    @cached_property
    def values(self) -> list:
        return self.nodes.orderBy("d").select("value").toArrow().column("value").to_pylist()

    def load(self, w: DataFrame) -> np.ndarray:
        """The start: rescaled and orthogonal."""
        self.names = [c for c in w.columns if c.startswith("w") and c[1:].isdigit()]
        got = self.nodes.join(w, ["field", "node_id"]).select("d", *self.names).toArrow()
        out = np.zeros((len(self.fields), len(self.names)))
        out[got.column("d").to_numpy()] = np.stack([got.column(c).to_numpy() for c in self.names], axis=1)
        return self.orthogonal(self.scale(out))

    def scale(self, x: np.ndarray) -> np.ndarray:
        spec = self.spec
        size = {"l2": lambda v: np.sqrt((v * v).sum(0)), "l1": lambda v: np.abs(v).sum(0), "max": lambda v: np.abs(v).max(0), "none": lambda v: np.ones(v.shape[1])}[spec.norm]
        for g in [np.arange(len(x))] if spec.norm_scope == "global" else [np.flatnonzero(self.fields == f) for f in range(self.enc.k)]:
            if len(g):
                length = size(x[g])
                x[g] = np.where(length > 0, x[g] / np.where(length > 0, length, 1), 0)
        return x

    def orthogonal(self, x: np.ndarray) -> np.ndarray:
        if self.spec.m == 1:  # further columns are starts of their own
            return x
        whole = self.spec.ortho == "global"
        for g, length in [(np.arange(len(x)), np.sqrt(self.enc.k))] if whole else [(np.flatnonzero(self.fields == f), 1.0) for f in range(self.enc.k)]:
            for _ in range(2):
                keep = x[g, 0].copy()
                x[g] = x[g] @ triangular(x[g].T @ x[g]).T * length
                x[g, 0] = keep
        return x

    def step(self, w: np.ndarray) -> np.ndarray:
        w = self.scale(sums(self.tuples, self.enc.k, w, self.spec.combiner))
        w[self.hidden] = 0
        w[:, : w.shape[1] if self.spec.augment_all else 1] += self.more[:, None]
        return self.orthogonal(w)

    def frame(self, w: np.ndarray) -> DataFrame:
        """field, node_id, w1..wm."""
        table = pa.table({"d": pa.array(np.arange(len(w), dtype=np.int32)), **{c: np.ascontiguousarray(w[:, j]) for j, c in enumerate(self.names)}})
        side = self.nodes.sparkSession.createDataFrame(table)
        return self.nodes.join(F.broadcast(side) if table.nbytes <= KERNEL_BYTES else side, "d").select("field", "node_id", *self.names)


def run_kernel(enc: Encoded, start: DataFrame, spec: Spec, iters: int, store: tuple[DataFrame, DataFrame] | None = None, watch=None) -> DataFrame:
    """field, node_id, w1..wm after `iters` rounds from `start`. watch(round, fields, values, weights) sees every round."""
    kernel = Kernel(enc, spec, store)
    w = kernel.load(start)
    for n in range(iters):
        w = kernel.step(w)
        if watch:
            watch(n + 1, kernel.fields, kernel.values, w)
    return kernel.frame(w)
