"""Sets of any size as an Arrow kernel, for weights that fit the driver and every worker.

Each set is stored once as a row of dense node numbers; a task combines its sets' members in arrays, slab by slab, and
returns one partial sum per node that it touched. Results equal those of the relational plan in operators/sets.py."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.propagate import columns, triangular
from catflow.sources.tables import numbered, settle, ship

#: Bytes of weights that the kernel takes at most (36 MB made a driver of 1,500 MB hold 1,400).
SET_BYTES = 16 << 20
#: Members worked on at once.
SLAB = 1 << 18


def known(combiner: Combiner) -> bool:
    """Is it a rule that `others` has?"""
    return combiner.name in ("sum", "power", "product", "absmax")


def fits(nodes: int, m: int, combiner: Combiner) -> bool:
    """May the kernel take this many nodes?"""
    return known(combiner) and nodes * 8 * m <= SET_BYTES


def others(x: np.ndarray, at: np.ndarray, combiner: Combiner) -> np.ndarray:
    """For each member of consecutive sets (which begin at `at`, of two members or more) the combination of the rest."""
    sizes = np.diff(np.append(at, len(x)))
    spread = lambda y: np.repeat(y, sizes)
    if combiner.name == "absmax":
        def top(value):
            high, low = np.maximum.reduceat(value, at), np.minimum.reduceat(value, at)
            return np.where(high >= -low, high, low)

        first = spread(top(x))
        # the first member that holds the set's value; all others get that value, this one the second
        held = np.flatnonzero(x == first)
        nth = np.searchsorted(at, held, "right")
        one = held[np.append(True, nth[1:] != nth[:-1])]
        value = x.copy()
        value[one] = 0.0
        first[one] = top(value)
        return first
    if combiner.name == "product":
        zero, minus = x == 0, x < 0
        log = np.log(np.where(zero, 1.0, np.abs(x)))
        rest = lambda y: spread(np.add.reduceat(y, at)) - y
        sign = np.where(rest(minus.astype(np.int64)) % 2 == 1, -1.0, 1.0)
        return np.where(rest(zero.astype(np.int64)) > 0, 0.0, sign * np.exp(rest(log)))
    own = x**combiner.p
    rest = spread(np.add.reduceat(own, at)) - own
    return rest if combiner.p == 1 else np.sign(rest) * np.abs(rest) ** (1.0 / combiner.p)


def stored(inc: DataFrame, nodes: DataFrame) -> DataFrame:
    """members, counts of each set with two members or more."""
    ids = inc.join(nodes, "node_id").select("set_id", F.struct("d", "cnt").alias("x"))
    sets = ids.repartition(max(64, 4 * inc.sparkSession.sparkContext.defaultParallelism), "set_id").groupBy("set_id").agg(F.collect_list("x").alias("x")).where(F.size("x") > 1)
    return settle(sets.select(F.col("x.d").alias("members"), F.col("x.cnt").alias("counts")), "set-rows")


def sums(sets: DataFrame, w: np.ndarray, combiner: Combiner) -> np.ndarray:
    """One pass: (m, nodes) sums."""
    ship(sets.sparkSession)
    shared = sets.sparkSession.sparkContext.broadcast(w)
    m, n = w.shape

    def run(batches):
        own, total = shared.value, np.zeros((m, n))
        for batch in batches:
            ends = np.append(0, np.cumsum(batch.column(0).value_lengths().to_numpy()))
            members, counts = batch.column(0).flatten().to_numpy(), batch.column(1).flatten().to_numpy()
            at = 0
            while at < batch.num_rows:
                to = max(at + 1, int(np.searchsorted(ends, ends[at] + SLAB, "right")) - 1)
                d, cnt, starts = members[ends[at] : ends[to]], counts[ends[at] : ends[to]], ends[at:to] - ends[at]
                for j in range(m):
                    total[j] += np.bincount(d, others(own[j, d], starts, combiner) * cnt, n)
                at = to
        hit = np.flatnonzero(total.any(axis=0))
        for first in range(0, len(hit), 1 << 16):
            part = hit[first : first + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), *[pa.array(total[j, part]) for j in range(m)]], ["d", *names])

    names = [f"w{j + 1}" for j in range(m)]
    got = sets.mapInArrow(run, "d int, " + ", ".join(f"{x} double" for x in names)).groupBy("d").agg(*[F.sum(x).alias(x) for x in names]).toArrow()
    out = np.zeros((m, n))
    for j, x in enumerate(names):
        out[j, got.column("d").to_numpy()] = got.column(x).to_numpy()
    shared.destroy()
    return out


def scale(w: np.ndarray) -> np.ndarray:
    size = np.sqrt((w * w).sum(1, keepdims=True))
    return np.where(size > 0, w / np.where(size > 0, size, 1), 0.0)


def orthogonal(w: np.ndarray) -> np.ndarray:
    """Configurations of length 1; the first stays."""
    for _ in range(2 if len(w) > 1 else 0):
        w = np.vstack([w[:1], (triangular(w @ w.T) @ w)[1:]])
    return w


def run_kernel(inc: DataFrame, start: DataFrame, combiner: Combiner, iters: int) -> DataFrame:
    """node_id, w1..wm after `iters` rounds from `start`."""
    names = columns(start)
    nodes = numbered(start.select("node_id", *names), "set-nodes")
    sets = stored(inc, nodes.select("node_id", "d"))
    got = nodes.select("d", *names).toArrow()
    w = np.zeros((len(names), got.num_rows))
    for j, x in enumerate(names):
        w[j, got.column("d").to_numpy()] = got.column(x).to_numpy()
    w = orthogonal(w)
    for _ in range(iters):
        w = orthogonal(scale(sums(sets, w, combiner)))
    table = pa.table({"d": pa.array(np.arange(w.shape[1], dtype=np.int32)), **{x: w[j] for j, x in enumerate(names)}})
    return nodes.select("node_id", "d").join(inc.sparkSession.createDataFrame(table), "d").select("node_id", *names)
