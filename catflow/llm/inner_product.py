"""Nearest neighbours by inner product through multiprobe p-stable hashing.

Largest inner product becomes least Euclidean distance: rows are divided by the greatest norm and get one more
component that brings each to length 1; queries are divided by their own norms and get 0. A table hashes a vector with
some Gaussian projections cut into cells of one width. A query visits, in each of the tables, its own bucket and
the perturbed ones in the order of their estimated chance (the squared distances to the cell borders crossed).

Tables, projections, cell width and number of probes are fitted: for at most `fit_queries` queries the true neighbours
are found by brute force over all rows, and the cheapest setting that reaches `recall` on them is taken; its cost is what
is compared, repeats over the tables counted, estimated on at most `fit_rows` rows. Without such a setting the cells are so
wide that the probes reach all rows. Every row is indexed in every table; buckets of more than `block` rows are split
into blocks, to each of which the bucket's queries go, so a hot bucket is shared by many tasks and no pairs are written
out: a task keeps the best k of each query, and of these only what reaches the k-th best score in the sample of rows,
which every true neighbour does. Queries whose buckets held fewer than k candidates (and fewer than there are)
are asked again, some thousands at a time, against all rows in blocks, so every query gets its k.

Scores are inner products of the original vectors in double precision; ties go to the smaller id. Vectors that are
null, zero, hold null or non-finite components, or are not of the commonest length take no part, nor do null ids;
repeated rows of one id count once, and an id with several vectors by the best of them.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from catflow.llm.common import lean, settle, ship, table

BLOCK, AGAIN = 4096, 4096
#: What is tried: tables, projections, cell widths in units of a projection's standard deviation.
TABLES, FUNCTIONS, WIDTHS = (1, 2, 4), (4, 6, 8), (0.6, 1.0, 1.5, 2.0, 3.0, 5.0)


@lru_cache
def patterns(functions: int) -> np.ndarray:
    """All perturbations by at most one cell on each projection, those of few projections first."""
    return np.array(sorted(itertools.product((0, -1, 1), repeat=functions), key=lambda p: (sum(map(abs, p)), p)), np.int64)


@dataclass
class Index:
    size: int
    norm: float
    width: float = 2.0
    probes: int = 1
    tables: int = 4
    functions: int = 6
    seed: int = 7
    sample_ids: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    sample: np.ndarray | None = None  # some rows, at most fit_rows

    def cells(self, vectors: np.ndarray, query: bool) -> np.ndarray:
        """Position of each vector on each projection, in cell widths: (tables, rows, functions)."""
        rng = np.random.default_rng([self.seed, self.functions])
        a, b = zip(*((rng.normal(size=(self.size + 1, self.functions)), rng.random(self.functions)) for _ in range(self.tables)), strict=True)
        a, b = np.stack(a), np.stack(b)
        length = np.linalg.norm(vectors, axis=1)
        if query:
            wide = np.hstack([vectors / length[:, None], np.zeros((len(vectors), 1))])
        else:
            wide = np.hstack([vectors / self.norm, np.sqrt(np.maximum(0, 1 - (length / self.norm) ** 2))[:, None]])
        return np.einsum("nd,tdf->tnf", wide, a) / self.width + b[:, None]

    def keys(self, cell: np.ndarray) -> np.ndarray:
        """Bucket number from whole cells (table first)."""
        out = np.zeros(cell.shape[:-1], np.int64)
        for i in range(self.functions):
            out = out * 128 + (np.clip(cell[..., i], -60, 60).astype(np.int64) + 64)
        return out

    def order(self, cell: np.ndarray) -> np.ndarray:
        """Patterns in the order of their estimated success, for each position: (..., patterns)."""
        low, steps = cell - np.floor(cell), patterns(self.functions)
        cost = np.zeros((*cell.shape[:-1], len(steps)))
        for i in range(self.functions):
            cost += np.stack([np.zeros(low.shape[:-1]), (1 - low[..., i]) ** 2, low[..., i] ** 2], axis=-1)[..., steps[:, i]]
        return np.argsort(cost, axis=-1, kind="stable")

    def visits(self, vectors: np.ndarray) -> np.ndarray:
        """Buckets that queries visit: (tables, queries, probes)."""
        place = self.cells(vectors, True)
        order = self.order(place)[..., : self.probes]
        return self.named(self.keys(np.floor(place)[:, :, None, :] + patterns(self.functions)[order]))

    def bound(self, vectors: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
        """A score that the k-th neighbour of each query has at least: that of the k-th best id of the sample."""
        if self.sample is None or len(np.unique(self.sample_ids)) <= k:
            return np.full(len(ids), -np.inf)
        query, _, score = _best(vectors, ids, self.sample, self.sample_ids, k)[:3]
        least = np.full(len(ids), np.inf)
        np.minimum.at(least, query, score)
        least[np.bincount(query, minlength=len(ids)) < k] = -np.inf
        return least - 1e-9 * (1 + np.abs(least))

    def buckets(self, vectors: np.ndarray) -> np.ndarray:
        """The bucket of each row in each table: (tables, rows)."""
        return self.named(self.keys(np.floor(self.cells(vectors, False))))

    def named(self, keys: np.ndarray) -> np.ndarray:
        """Bucket numbers that tell tables apart."""
        return keys * 8 + np.arange(self.tables).reshape(-1, *[1] * (keys.ndim - 1))


#: Those of the default number of projections.
PATTERNS = patterns(Index.functions)


def usable(df: DataFrame, key: str, column: str) -> DataFrame:
    """The rows that take part, one for each id and vector, written once for the fit and the search."""
    v = F.col(column).cast("array<double>")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    some = df.where(F.col(key).isNotNull() & F.col(column).isNotNull()).where(fine).select(F.col(key).cast("long").alias("vec_id"), F.col(column).alias("v"))
    return settle(some.distinct(), "ann-rows").select("vec_id", F.col("v").cast("array<double>").alias("v"))


def _matrix(column: pa.Array, size: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, size)


def _best(q: np.ndarray, q_ids: np.ndarray, x: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, ...]:
    """(query position, id, score, row) of the k best ids of each query, its own left out; an id counts by its best row."""
    rough = q @ x.T
    rough[q_ids[:, None] == ids] = -np.inf
    each = rough
    if len(np.unique(ids)) < len(ids):
        order = np.argsort(ids, kind="stable")
        each = np.maximum.reduceat(rough[:, order], np.flatnonzero(np.diff(ids[order], prepend=ids[order[0]] - 1)), axis=1)
    kth = -np.partition(-each, min(k, each.shape[1]) - 1, axis=1)[:, min(k, each.shape[1]) - 1]
    near = (rough >= (kth - 1e-9 * (1 + np.abs(kth)))[:, None]) & (rough > -np.inf)
    qi, xi = np.nonzero(near)
    exact = np.empty(len(qi))
    for at in range(0, len(qi), 65_536):
        exact[at : at + 65_536] = np.einsum("ij,ij->i", q[qi[at : at + 65_536]], x[xi[at : at + 65_536]])
    return _cut(qi, ids[xi], exact, k, xi)


def _cut(qi, ids, score, k, *more):
    """The k best ids of each query, each with its best row's score (and what else `more` says of rows)."""
    order = np.lexsort((-score, ids, qi))
    fresh = np.ones(len(qi), bool)
    fresh[1:] = (qi[order][1:] != qi[order][:-1]) | (ids[order][1:] != ids[order][:-1])
    order = order[fresh]
    order = order[np.lexsort((ids[order], -score[order], qi[order]))]
    keep = order[np.arange(len(order)) - np.searchsorted(qi[order], qi[order]) < k]
    return tuple(part[keep] for part in (qi, ids, score, *more))


def _truth(rows: DataFrame, q: np.ndarray, q_ids: np.ndarray, size: int, k: int) -> DataFrame:
    """q (position of the query), rank, vec_id, score, v: true neighbours of some queries; at most k for each of them
    leave a batch."""

    def run(batches):
        for batch in batches:
            for a, b in itertools.product(range(0, batch.num_rows, BLOCK), range(0, len(q), 512)):
                part = batch.slice(a, BLOCK)
                x = _matrix(part.column(1), size)
                qi, near, score, row = _best(q[b : b + 512], q_ids[b : b + 512], x, part.column(0).to_numpy(), k)
                yield pa.RecordBatch.from_arrays([pa.array(qi + b), pa.array(near), pa.array(score), pa.array(list(x[row]), pa.list_(pa.float64()))], ["q", "vec_id", "score", "v"])

    found = rows.mapInArrow(lean(run), "q long, vec_id long, score double, v array<double>")
    found = found.groupBy("q", "vec_id").agg(F.max("score").alias("score"), F.max_by("v", "score").alias("v"))
    return found.withColumn("rank", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "vec_id"))).where(F.col("rank") <= k)


def fit(rows: DataFrame, every: int, k: int, recall: float = 0.95, fit_queries: int = 64, fit_rows: int = 2000) -> Index | None:
    """Dimension, greatest norm, cell width and probes; None where no row can take part."""
    shape = rows.groupBy(F.size("v").alias("size")).agg(F.count("*").alias("n"), F.max(F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))).alias("norm")).orderBy(F.desc("n"), F.desc("size")).first()
    if shape is None:
        return None
    index = Index(shape["size"], float(shape["norm"]) * (1 + 1e-12))
    rows = rows.where(F.size("v") == index.size)
    ship(rows.sparkSession)
    draw = F.crc32(F.concat(F.lit("ann:"), F.col("vec_id").cast("string")).cast("binary"))
    some = rows.where(draw < F.lit(int(min(1.0, 2 * fit_rows / max(shape["n"], 1)) * (1 << 32)))).orderBy(draw, "vec_id").limit(fit_rows).collect()
    asked = rows.where(F.pmod("vec_id", F.lit(every)) == 0)
    n_asked = asked.count()
    asked = asked.where(draw < F.lit(int(min(1.0, 2 * fit_queries / max(n_asked, 1)) * (1 << 32)))).orderBy(draw, "vec_id").limit(fit_queries).collect()
    if not asked or not some:
        return index
    q, q_ids = np.array([r["v"] for r in asked]), np.array([r["vec_id"] for r in asked])
    truth = _truth(rows, q, q_ids, index.size, k).select("q", "v").collect()
    near, of = np.array([r["v"] for r in truth]).reshape(-1, index.size), np.array([r["q"] for r in truth], int)
    if not len(near):
        return index
    base = np.array([r["v"] for r in some])
    held = int(shape["n"]) // 8  # so that many more than k rows reach the bound and probes needn't find all of them
    index.sample_ids, index.sample = np.array([r["vec_id"] for r in some[:held]], np.int64), base[:held]
    best = None
    index.tables = max(TABLES)
    for index.functions, index.width in itertools.product(FUNCTIONS, WIDTHS):
        steps, powers = patterns(index.functions), 3 ** np.arange(index.functions)
        place = index.cells(q, True)
        order = index.order(place)
        near_cell, base_cell, whole = np.floor(index.cells(near, False)), np.floor(index.cells(base, False)), np.floor(place)
        code = np.argsort((steps + 1) @ powers)
        ranks, cost = np.full(len(near), len(steps), int), np.zeros(len(steps) + 1)
        for t in range(index.tables):
            back = np.empty_like(order[t])
            np.put_along_axis(back, order[t], np.arange(len(steps))[None], axis=1)
            step = near_cell[t] - whole[t][of]
            ok = (np.abs(step) <= 1).all(axis=1)
            ranks[ok] = np.minimum(ranks[ok], back[of[ok], code[((step[ok] + 1) @ powers).astype(int)]])
            for i in range(len(q)):
                step = base_cell[t] - whole[t][i]
                ok = (np.abs(step) <= 1).all(axis=1)
                cost[:-1] += np.bincount(back[i, code[((step[ok] + 1) @ powers).astype(int)]], minlength=len(steps))
            if t + 1 in TABLES:
                probes = int(np.sort(ranks)[min(len(ranks) - 1, int(np.ceil(recall * len(ranks))) - 1)]) + 1
                spent = float(np.cumsum(cost)[probes - 1]) + 0.02 * probes * (t + 1) * len(q)
                if probes <= len(steps) and (best is None or spent < best[0]):
                    best = (spent, t + 1, index.functions, index.width, probes)
    widest = (0.0, 1, min(FUNCTIONS), WIDTHS[-1] * 8, len(patterns(min(FUNCTIONS))))
    _, index.tables, index.functions, index.width, index.probes = best or widest
    return index


def search(vectors: DataFrame, every: int = 20, k: int = 20, key: str = "vec_id", column: str = "embedding", index: Index | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found for the rows whose id is divisible by `every`."""
    spark = vectors.sparkSession
    ship(spark)
    rows = usable(vectors, key, column)
    index = index or fit(rows, every, k)
    if index is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    size, shared = index.size, spark.sparkContext.broadcast(index)
    rows = rows.where(F.size("v") == size)

    def hashed(batches):
        own = shared.value
        for batch in batches:
            ids, x = batch.column(0).to_numpy(), _matrix(batch.column(1), size)
            if not len(ids):
                continue
            yield pa.RecordBatch.from_arrays([pa.array(own.buckets(x).ravel()), pa.array(np.tile(ids, own.tables)), pa.concat_arrays([batch.column(1)] * own.tables)], ["bucket", "vec_id", "v"])

    def probed(batches):
        own = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                ids, keys = part.column(0).to_numpy(), own.visits(_matrix(part.column(1), size))
                take = np.tile(np.repeat(np.arange(len(ids)), keys.shape[-1]), own.tables)
                yield pa.RecordBatch.from_arrays([pa.array(keys.ravel()), pa.array(ids[take])], ["bucket", "vec_id"])

    def bounded(batches):
        own = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                least = own.bound(_matrix(part.column(1), size), part.column(0).to_numpy(), k)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(least)], ["vec_id", "v", "least"])

    base = settle(rows.mapInArrow(lean(hashed), "bucket long, vec_id long, v array<double>").select("bucket", "vec_id", F.col("v").cast("array<float>").alias("f"), F.when(F.col("v") != F.col("v").cast("array<float>").cast("array<double>"), F.col("v")).alias("d")), "ann-base")
    blocks = base.groupBy("bucket").agg(F.count("*").alias("n")).select("bucket", F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks"))
    vector = F.coalesce("d", F.col("f").cast("array<double>"))
    held = base.join(blocks, "bucket").select("bucket", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int").alias("block"), F.lit(0).alias("kind"), "vec_id", vector.alias("v"), F.lit(0.0).alias("least"))
    asked = rows.where(F.pmod("vec_id", F.lit(every)) == 0)
    visits = asked.mapInArrow(lean(probed), "bucket long, vec_id long").join(blocks, "bucket").select("vec_id", "bucket", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
    with_bounds = asked.mapInArrow(lean(bounded), "vec_id long, v array<double>, least double")
    visits = visits.join(with_bounds, "vec_id").select("bucket", "block", F.lit(1).alias("kind"), "vec_id", "v", "least")
    dealt = held.unionByName(visits).repartition("bucket", "block").sortWithinPartitions("bucket", "block", "kind")

    def ranked(batches):
        best = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        at, ids, x = None, [], []

        def out(parts):
            return pa.RecordBatch.from_arrays([pa.array(p) for p in parts], ["query_id", "vec_id", "score"])

        for batch in batches:
            bucket, block, kind, key_, least = (batch.column(i).to_numpy() for i in (0, 1, 2, 3, 5))
            vec = _matrix(batch.column(4), size)
            cut = np.flatnonzero((bucket[1:] != bucket[:-1]) | (block[1:] != block[:-1]) | (kind[1:] != kind[:-1])) + 1
            found = []
            for a, b in itertools.pairwise([0, *cut.tolist(), len(bucket)]):
                if a == b:
                    continue
                if (bucket[a], block[a]) != at:
                    at, ids, x = (bucket[a], block[a]), [], []
                if kind[a] == 0:
                    ids.append(key_[a:b])
                    x.append(vec[a:b])
                elif ids:
                    own_ids, own_x = np.concatenate(ids), np.concatenate(x)
                    ids, x = [own_ids], [own_x]
                    for i in range(a, b, 512):
                        qi, near, score, _ = _best(vec[i : min(b, i + 512)], key_[i : min(b, i + 512)], own_x, own_ids, k)
                        fine = score >= least[i : min(b, i + 512)][qi]
                        found.append((key_[i : min(b, i + 512)][qi[fine]], near[fine], score[fine]))
            if found:
                best = list(_cut(*(np.concatenate([best[j], *(f[j] for f in found)]) for j in range(3)), k))
            if len(best[0]) > 2_000_000:
                yield out(best)
                best = [p[:0] for p in best]
        if len(best[0]):
            yield out(best)

    found = dealt.mapInArrow(lean(ranked), "query_id long, vec_id long, score double")
    merged = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    ranked_ = settle(merged.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score"), "ann-found")
    return _topped_up(ranked_, rows, asked, size, k)


def _topped_up(found: DataFrame, rows: DataFrame, asked: DataFrame, size: int, k: int) -> DataFrame:
    """`found`, where queries with fewer than k neighbours (and fewer than there are) get theirs from all rows."""
    full = min(k, rows.select("vec_id").distinct().limit(k + 1).count() - 1)
    enough = found.groupBy("query_id").count().where(F.col("count") >= full).select(F.col("query_id").alias("vec_id"))
    short = settle(asked.join(enough, "vec_id", "left_anti"), "ann-short")
    n = short.count() if full > 0 else 0
    if not n:
        return found
    found = found.join(enough.withColumnRenamed("vec_id", "query_id"), "query_id", "left_semi")
    parts = -(-n // AGAIN)
    for part in range(parts):  # some thousands of queries at a time, however many there are
        some = short.where(F.pmod(F.xxhash64("vec_id"), F.lit(parts)) == part).collect()
        if some:
            q, q_ids = np.array([r["v"] for r in some]), np.array([r["vec_id"] for r in some])
            names = found.sparkSession.createDataFrame([(i, r["vec_id"]) for i, r in enumerate(some)], "q long, query_id long")
            best = _truth(rows, q, q_ids, size, k).join(F.broadcast(names), "q")
            merged = best.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))  # an id with several vectors asks as one
            place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
            again = merged.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
            found = found.unionByName(settle(again, "ann-again"))
    return found


def op10_inner_product(spark, sf_dir):
    return search(table(spark, sf_dir, "embeddings"))
