"""Reference implementations of the approaches that weight propagation is contrasted with."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from catflow.functions.portable import hash_unit, string_number
from catflow.operators.encode import Encoded
from catflow.operators.propagate import orthonormalise, pair_counts
from catflow.sources.tables import settle


def spectral_partition(edges: DataFrame, m: int = 3, iters: int = 30, shift: float | None = None, seed: int = 1) -> DataFrame:
    """node, w1..wm: leading eigenvectors of a weighted undirected graph (src, dst, cnt in both directions) by orthogonal
    power iteration on A + shift; the default shift is the largest degree, so no two eigenvalues cancel."""
    degree = edges.groupBy("src").agg(F.sum("cnt").alias("d")).agg(F.max("d")).first()[0] or 0
    c = float(degree if shift is None else shift)
    names = [f"w{b + 1}" for b in range(m)]
    key = F.xxhash64(F.col("node").cast("string"))
    nodes = settle(edges.select(F.col("src").alias("node")).distinct().select("node", F.lit(0).alias("field"), key.alias("node_id")), "spectral-nodes")
    ids = edges.join(nodes.select(F.col("node").alias("src"), F.col("node_id").alias("s")), "src").join(nodes.select(F.col("node").alias("dst"), F.col("node_id").alias("t")), "dst").select("s", "t", "cnt")
    ids = settle(ids, "spectral-edges")
    w = settle(nodes.select("field", "node_id", *[(hash_unit(string_number(F.col("node").cast("string")), seed + b) if b else F.lit(1.0)).alias(x) for b, x in enumerate(names)]), "spectral")
    w = settle(_unit(orthonormalise(w, "field")), "spectral")
    for _ in range(iters):
        sums = ids.join(w.withColumnRenamed("node_id", "t"), "t").groupBy("s").agg(*[F.sum(F.col("cnt") * F.col(x)).alias(f"a{x}") for x in names])
        w = w.join(sums.withColumnRenamed("s", "node_id"), "node_id", "left").select("field", "node_id", *[(F.coalesce(f"a{x}", F.lit(0.0)) + F.col(x) * c).alias(x) for x in names])
        w = settle(_unit(orthonormalise(settle(w, "spectral"), "field")), "spectral")
    return nodes.join(w, ["field", "node_id"]).select("node", *names)


def _unit(w: DataFrame) -> DataFrame:
    from catflow.operators.propagate import normalise

    return normalise(w, "l2", "global")


def association_rules(enc: Encoded, min_support: int = 1, min_conf: float = 0.0) -> DataFrame:
    """a_field, a, b_field, b, support, confidence of "tuples with a contain b", for single values, exactly."""
    name = lambda p: enc.nodes.select(F.col("field").alias(f"{p}f"), F.col("node_id").alias(f"{p}n"), F.col("field_name").alias(f"{p}_field"), F.col("value").alias(p), F.col("freq").alias(f"{p}_freq"))
    pairs = pair_counts(enc).where(F.col("cnt") >= min_support).select(F.col("field").alias("af"), F.col("node_id").alias("an"), F.col("other_field").alias("bf"), F.col("other_id").alias("bn"), "cnt")
    rules = pairs.join(name("a"), ["af", "an"]).join(name("b"), ["bf", "bn"])
    return rules.select("a_field", "a", "b_field", "b", F.col("cnt").alias("support"), F.round(F.col("cnt") / F.col("a_freq"), 6).alias("confidence")).where(F.col("confidence") >= min_conf)


def frequent_sets(df: DataFrame, items: str, min_support: float, min_conf: float = 0.5):
    """Frequent item sets and rules of any size, by Spark's own pattern growth: (sets, rules)."""
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol=items, minSupport=min_support, minConfidence=min_conf).fit(df)
    return model.freqItemsets, model.associationRules


def k_modes(df: DataFrame, fields: list[str], k: int = 4, iters: int = 8) -> tuple[DataFrame, list[tuple], list[int]]:
    """Rows with their cluster, the modes, and the cost of each round. Rows are first merged; the first modes are the
    commonest distinct rows; distance is the number of fields that differ; ties go to the lower cluster and value."""
    rows = settle(df.select(*[F.col(f).cast("string").alias(f) for f in fields]).groupBy(*fields).agg(F.count("*").alias("cnt")), "kmodes")
    modes = [tuple(r[f] for f in fields) for r in rows.orderBy(F.desc("cnt"), *fields).limit(k).collect()]
    costs = []
    for _ in range(iters):
        dist = [reduce(lambda a, b: a + b, [(~F.col(f).eqNullSafe(F.lit(v))).cast("int") for f, v in zip(fields, mode, strict=True)]) for mode in modes]
        best = F.array_min(F.array(*[F.struct(d.alias("d"), F.lit(i).alias("c")) for i, d in enumerate(dist)]))
        own = rows.withColumn("best", best).select(*fields, "cnt", F.col("best.c").alias("cluster"), F.col("best.d").alias("distance"))
        costs.append(int(own.agg(F.sum(F.col("cnt") * F.col("distance"))).first()[0] or 0))
        each = own.select("cluster", "cnt", F.explode(F.array(*[F.struct(F.lit(i).alias("f"), F.col(f).alias("v")) for i, f in enumerate(fields)])).alias("x")).groupBy("cluster", "x.f", "x.v").agg(F.sum("cnt").alias("n"))
        top = each.withColumn("r", F.row_number().over(Window.partitionBy("cluster", "f").orderBy(F.desc("n"), "v"))).where("r = 1").collect()
        new = [list(m) for m in modes]
        for r in top:
            new[r["cluster"]][r["f"]] = r["v"]
        if [tuple(m) for m in new] == modes:
            break
        modes = [tuple(m) for m in new]
    return own, modes, costs


def context_similarity(enc: Encoded, fld: str, digits: int = 6) -> DataFrame:
    """a, b, jaccard, cosine of the sets of values that two values of one field occur with, in one step (no propagation)."""
    i = enc.fields.index(fld)
    ctx = pair_counts(enc).where(F.col("field") == i).select("node_id", "other_field", "other_id", "cnt")
    size = ctx.groupBy("node_id").agg(F.count("*").alias("size"), F.sum(F.col("cnt") * F.col("cnt")).alias("sq"))
    a, b = (ctx.select(F.col("node_id").alias(x), "other_field", "other_id", F.col("cnt").alias(f"c{x}")) for x in "ab")
    both = a.join(b, ["other_field", "other_id"]).where("a <> b").groupBy("a", "b").agg(F.count("*").alias("shared"), F.sum(F.col("ca") * F.col("cb")).alias("dot"))
    sized = both.join(size.select(F.col("node_id").alias("a"), F.col("size").alias("sa"), F.col("sq").alias("qa")), "a").join(size.select(F.col("node_id").alias("b"), F.col("size").alias("sb"), F.col("sq").alias("qb")), "b")
    names = enc.nodes.where(F.col("field") == i).select("node_id", "value")
    out = sized.join(names.select(F.col("node_id").alias("a"), F.col("value").alias("va")), "a").join(names.select(F.col("node_id").alias("b"), F.col("value").alias("vb")), "b")
    return out.where("va < vb").select(F.col("va").alias("a"), F.col("vb").alias("b"), F.round(F.col("shared") / (F.col("sa") + F.col("sb") - F.col("shared")), digits).alias("jaccard"), F.round(F.col("dot") / F.sqrt(F.col("qa").cast("double") * F.col("qb")), digits).alias("cosine"))


def frequent_hypergraph(df: DataFrame, items: str, min_support: float, rounds: int = 6) -> DataFrame:
    """item, part: a cut of the hypergraph of frequent item sets, by passing the commonest label along its edges (a
    heuristic; the best cut is hard to find)."""
    sets, _ = frequent_sets(df, items, min_support)
    edges = sets.where(F.size("items") > 1).select(F.monotonically_increasing_id().alias("e"), "items", "freq")
    inc = settle(edges.select("e", "freq", F.explode("items").alias("item")), "hyper")
    pairs = inc.alias("x").join(inc.alias("y"), "e").where("x.item <> y.item").groupBy(F.col("x.item").alias("item"), F.col("y.item").alias("other")).agg(F.sum("x.freq").alias("weight"))
    pairs = settle(pairs, "hyper-pairs")
    label = inc.select("item").distinct().withColumn("part", F.col("item"))
    for _ in range(rounds):
        votes = pairs.join(label.select(F.col("item").alias("other"), "part"), "other").groupBy("item", "part").agg(F.sum("weight").alias("weight"))
        label = settle(votes.groupBy("item").agg(F.max_by("part", F.struct("weight", "part")).alias("part")), "hyper-label")
    return label


def cross_support(df: DataFrame, fields: list[str], min_support: int = 1) -> DataFrame:
    """Support of every product of single values or whole fields: a cube. Larger value subsets are exponentially many."""
    cast = df.select(*[F.col(f).cast("string").alias(f) for f in fields])
    return cast.cube(*fields).agg(F.count("*").alias("support"), F.grouping_id().alias("level")).where(F.col("support") >= min_support)


def episodes(df: DataFrame, order: list[str], item: str, width: int, seq: list[str], min_support: int = 1) -> DataFrame:
    """first, second, support: pairs in which `second` follows `first` within the next width - 1 items, counted once for
    each position of `first`."""
    w = Window.partitionBy(*seq).orderBy(*order)
    rows = df.select(F.col(item).alias("first"), F.array_distinct(F.array_compact(F.array(*[F.lead(item, j).over(w) for j in range(1, width)]))).alias("later"))
    return rows.select("first", F.explode("later").alias("second")).groupBy("first", "second").agg(F.count("*").alias("support")).where(F.col("support") >= min_support)


def episode_triples(df: DataFrame, order: list[str], item: str, width: int, seq: list[str], min_support: int = 1) -> DataFrame:
    """first, second, third, support: items that follow one another, in this order, in windows of `width` items; a window
    is counted by its first item, once for each triple."""
    w = Window.partitionBy(*seq).orderBy(*order)
    later = [f"_{j}" for j in range(1, width)]
    pairs = F.array_distinct(F.array(*[F.struct(F.col(a).alias("second"), F.col(b).alias("third")) for a, b in combinations(later, 2)]))
    rows = df.select(F.col(item).alias("first"), *[F.lead(item, j).over(w).alias(f"_{j}") for j in range(1, width)]).select("first", pairs.alias("pairs"))
    rows = rows.select("first", F.explode("pairs").alias("x")).select("first", "x.*").where("second is not null and third is not null")
    return rows.groupBy("first", "second", "third").agg(F.count("*").alias("support")).where(F.col("support") >= min_support)


def onehot_pca(enc: Encoded, m: int = 2, iters: int = 25, seed: int = 3) -> DataFrame:
    """field, node_id, w1..wm: principal axes of the one-hot encoded, centred table, by orthogonal power iteration on pair
    counts (the covariance is pair counts plus frequencies minus the product of the means)."""
    names = [f"w{b + 1}" for b in range(m)]
    n = enc.nodes.where("field = 0").agg(F.sum("freq")).first()[0]
    pairs = settle(pair_counts(enc), "pca-pairs")
    freq = enc.nodes.select("field", "node_id", "freq", "value")
    w = settle(_unit(orthonormalise(settle(freq.select("field", "node_id", *[(hash_unit(string_number(F.col("value")) + F.col("field"), seed + b) - 0.5).alias(x) for b, x in enumerate(names)]), "pca"), "global")), "pca")
    for _ in range(iters):
        sums = pairs.join(w.select(F.col("field").alias("other_field"), F.col("node_id").alias("other_id"), *names), ["other_field", "other_id"]).groupBy("field", "node_id").agg(*[F.sum(F.col("cnt") * F.col(x)).alias(f"p{x}") for x in names])
        mean = freq.join(w, ["field", "node_id"]).agg(*[F.sum(F.col("freq") * F.col(x)).alias(f"m{x}") for x in names])
        w = w.join(freq.drop("value"), ["field", "node_id"]).join(sums, ["field", "node_id"], "left").crossJoin(F.broadcast(mean)).select("field", "node_id", *[(F.coalesce(f"p{x}", F.lit(0.0)) + F.col("freq") * F.col(x) - F.col("freq") * F.col(f"m{x}") / n).alias(x) for x in names])
        w = settle(_unit(orthonormalise(settle(w, "pca"), "global")), "pca")
    return w


def brute_bisection(enc: Encoded) -> tuple[int, list[tuple[str, str]]]:
    """Fewest tuples across a split of at most 16 nodes into two halves, and the half with the first node (tests only)."""
    nodes = [(r["field"], r["node_id"], r["field_name"], r["value"]) for r in enc.nodes.orderBy("field", "value").collect()]
    if len(nodes) > 16:
        raise ValueError("too many nodes to try every split")
    at = {(f, i): j for j, (f, i, _, _) in enumerate(nodes)}
    rows = [([at[i, r[f"n{i}"]] for i in range(enc.k)], r["cnt"]) for r in enc.tuples.collect()]
    masks = np.array([sum(1 << m for m in members) for members, _ in rows])
    counts = np.array([c for _, c in rows])
    best = None
    for half in combinations(range(1, len(nodes)), len(nodes) // 2 - 1):
        side = 1 | sum(1 << i for i in half)
        inside = (masks & side) == masks
        outside = (masks & side) == 0
        cut = int(counts[~(inside | outside)].sum())
        if best is None or cut < best[0]:
            best = (cut, [nodes[0][2:], *[nodes[i][2:] for i in half]])
    return best
