"""Which basins random starts lead to, how often, and which nodes lead to the same one."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.operators.encode import Encoded
from catflow.operators.initial import init_many
from catflow.operators.propagate import Spec, columns, run
from catflow.sources.tables import settle, ship


def starts_needed(eps: float, b: int) -> int:
    """Random starts that find every basin of measure eps or more, of at most b, with probability 1 - 1/b or more."""
    return max(1, math.ceil(2 / eps * math.log(b)))


@dataclass
class Discovery:
    ends: DataFrame  # run_id, field, node_id, weight
    runs: DataFrame  # run_id, basin_id
    iters: int


def iterate_many(enc: Encoded, w: DataFrame, spec: Spec, iters: int, block: int = 16) -> DataFrame:
    """Independent runs, one for each column, in blocks that share every scan: run_id, field, node_id, weight."""
    names, parts, plain = columns(w), [], replace(spec, m=1, masks=(), augments=())
    for at in range(0, len(names), block):
        own = names[at : at + block]
        x = run(enc, w.select("field", "node_id", *own), plain, iters).weights
        parts.append(x.select("field", "node_id", F.explode(F.array(*[F.struct(F.lit(int(c[1:])).alias("run_id"), F.col(c).alias("weight")) for c in own])).alias("y")).select("y.run_id", "field", "node_id", "y.weight"))
    return reduce(DataFrame.unionByName, parts)


def fingerprints(ends: DataFrame, q: int = 3, digits: int = 2) -> DataFrame:
    """run_id, print: the q heaviest nodes of each field with coarse weights, the same for nearly equal end states."""
    coarse = F.round("weight", digits)
    top = ends.groupBy("run_id", "field").agg(F.slice(F.sort_array(F.collect_list(F.when(coarse > 0, F.struct(coarse.alias("w"), F.col("node_id").alias("node")))), asc=False), 1, q).alias("top"))
    return top.groupBy("run_id").agg(F.md5(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("field", "top"))), lambda x: F.concat_ws(",", x["field"].cast("string"), F.array_join(F.transform(x["top"], lambda t: F.concat_ws(":", t["node"].cast("string"), t["w"].cast("string"))), ";"))), "|").cast("binary")).alias("print"))


def merge_near(ends: DataFrame, prints: DataFrame, cosine: float = 0.99) -> DataFrame:
    """run_id, basin_id: fingerprints whose first runs are nearly parallel are one basin. Distinct fingerprints are few;
    their number, not the data's size, bounds what the driver joins."""
    firsts = prints.groupBy("print").agg(F.min("run_id").alias("run_id"))
    ids = sorted(r["run_id"] for r in firsts.collect())
    wide = ends.where(F.col("run_id").isin(ids)).groupBy("field", "node_id").agg(*[F.max(F.when(F.col("run_id") == p, F.col("weight"))).alias(f"r{p}") for p in ids])
    ship(ends.sparkSession)

    def products(batches):
        total = np.zeros((len(ids), len(ids)))
        for batch in batches:
            x = np.stack([np.nan_to_num(c.to_numpy(zero_copy_only=False).astype(float)) for c in batch.columns])
            total += x @ x.T
        p, q = np.triu_indices(len(ids))
        yield pa.RecordBatch.from_arrays([pa.array(p.astype(np.int32)), pa.array(q.astype(np.int32)), pa.array(total[p, q])], ["p", "q", "dot"])

    got = wide.select(*[f"r{p}" for p in ids]).mapInArrow(products, "p int, q int, dot double").groupBy("p", "q").agg(F.sum("dot").alias("dot")).collect()
    pairs = sorted(({"p": ids[r["p"]], "q": ids[r["q"]], "dot": r["dot"]} for r in got), key=lambda r: (r["p"], r["q"]))
    size = {r["p"]: math.sqrt(r["dot"]) for r in pairs if r["p"] == r["q"]}
    root = {p: p for p in size}

    def find(p):
        while root[p] != p:
            p = root[p]
        return p

    for r in pairs:
        if r["p"] != r["q"] and size[r["p"]] and size[r["q"]] and r["dot"] / size[r["p"]] / size[r["q"]] > cosine:
            a, b = find(r["p"]), find(r["q"])
            root[max(a, b)] = min(a, b)
    spark = ends.sparkSession
    named = spark.createDataFrame([(p, find(p)) for p in root], "run_id int, basin_id int")
    return prints.join(firsts.join(F.broadcast(named), "run_id").select("print", "basin_id"), "print").select("run_id", "basin_id")


def discover_basins(enc: Encoded, spec: Spec, eps: float, b_max: int, iters: int = 12, seed: int = 1) -> Discovery:
    """Start at random as often as it takes to see every basin of measure eps, and group the end states."""
    seeds = [seed + 31 * i for i in range(starts_needed(eps, b_max))]
    ends = settle(iterate_many(enc, init_many(enc, seeds), replace(spec, m=1), iters), "ends")
    return Discovery(ends, settle(merge_near(ends, fingerprints(ends)), "basins"), iters)


def basin_measure(found: Discovery) -> DataFrame:
    """basin_id, runs, measure: the share of the starts that lead to each basin."""
    counts = found.runs.groupBy("basin_id").agg(F.count("*").alias("runs"))
    total = found.runs.agg(F.count("*").alias("all"))
    return counts.crossJoin(F.broadcast(total)).select("basin_id", "runs", F.round(F.col("runs") / F.col("all"), 6).alias("measure"))


def basin_similarity(enc: Encoded, fld: str, spec: Spec, iters: int = 12, block: int = 64) -> DataFrame:
    """value, basin_id: the basin that a start over each value of a field leads to, `block` values at a time. Values with
    one basin_id are similar."""
    i, parts = enc.fields.index(fld), []
    spark = enc.nodes.sparkSession
    values = [r["value"] for r in enc.nodes.where(F.col("field") == i).orderBy(F.desc("freq"), "value").collect()]
    for at in range(0, len(values), block):
        own = values[at : at + block]
        named = spark.createDataFrame([(at + n + 1, v) for n, v in enumerate(own)], "run_id int, own string")
        side = enc.nodes.where(F.col("field") == i).join(F.broadcast(named), F.col("value").eqNullSafe(F.col("own"))).select(F.col("node_id").alias(f"n{i}"), "run_id")
        over = enc.tuples.join(F.broadcast(side), f"n{i}")
        members = over.select("run_id", F.explode(F.array(*[F.struct(F.lit(j).alias("field"), F.col(f"n{j}").alias("node_id")) for j in range(enc.k)])).alias("x")).select("run_id", "x.*").distinct()
        wide = members.groupBy("field", "node_id").agg(*[F.max((F.col("run_id") == at + n + 1).cast("double")).alias(f"w{at + n + 1}") for n in range(len(own))])
        start = enc.nodes.select("field", "node_id").join(wide, ["field", "node_id"], "left").fillna(0.0)
        parts.append(settle(iterate_many(enc, start, replace(spec, m=1), iters), "ends"))
    ends = reduce(DataFrame.unionByName, parts)
    runs = merge_near(ends, fingerprints(ends))
    return spark.createDataFrame([(n + 1, v) for n, v in enumerate(values)], "run_id int, value string").join(runs, "run_id").select("value", "basin_id")
