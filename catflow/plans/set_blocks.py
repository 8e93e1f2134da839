"""Sets of any size, block by block, for weights that fit neither the driver nor a worker.

Sets lie in blocks (by a hash of their id), nodes in ranges of a 64-bit hash that is proven to be free of collisions. In
a round each range sends every block the weights of the block's nodes, and gets one partial sum a node back, both as
packed arrays: what moves is one number for each node of a block, not for each member of a set. Only Gram matrices reach
the driver. Results equal those of the relational plan in operators/sets.py."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from catflow.operators.combiners import Combiner
from catflow.operators.propagate import columns, triangular
from catflow.plans.set_kernel import others
from catflow.sources.tables import Slots, settle, ship

#: Members of the sets of a block, and bytes of weights of a range of nodes, about.
MEMBERS = 8 << 20
RANGE_BYTES = 4 << 20
#: Members packed at once on their way to blocks, those of one stored piece, and those worked on at once.
CHUNK, PIECE, SLAB = 1 << 21, 1 << 20, 1 << 17
CONF = {
    "spark.sql.execution.arrow.maxBytesPerBatch": str(4 << 20),  # rows are packed arrays
    "spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true",  # a round's exchanges go when its weights are stored
}


@contextmanager
def settings(spark: SparkSession):
    before = {k: spark.conf.get(k) for k in CONF}
    try:
        for k, v in CONF.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def rows(schema: dict, *found: tuple) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(x), t) for x, t in zip(zip(*found, strict=True), schema.values(), strict=True)], list(schema))


def ddl(schema: dict) -> str:
    return ", ".join(f"{k} {'int' if t == pa.int32() else 'binary'}" for k, t in schema.items())


#: A block's sets, in pieces (codes: members as places among the block's nodes), and the nodes that it needs of each range.
BLOCK = {"b": pa.int32(), "p": pa.int32(), "ids": pa.binary(), "codes": pa.binary(), "sizes": pa.binary(), "counts": pa.binary()}
#: A range: its nodes in order, the blocks that need some of them (which, how many, places), weights, and their Gram matrix.
RANGE = {"p": pa.int32(), "ids": pa.binary(), "blocks": pa.binary(), "needs": pa.binary(), "places": pa.binary(), "raw": pa.binary(), "gram": pa.binary()}
RUNS = {"b": pa.int32(), "s": pa.binary(), "sizes": pa.binary(), "h": pa.binary(), "counts": pa.binary()}


def unique_hash(ids: DataFrame, name: str) -> Callable[[Column], Column]:
    """A 64-bit hash of text in which the distinct values of a column do not collide."""
    salt = 0
    while True:
        hashed = lambda c, salt=salt: F.xxhash64(c.cast("string"), F.lit(salt))
        if ids.agg(F.count("*") == F.countDistinct(hashed(F.col(name)))).first()[0]:
            return hashed
        salt += 1


def range_of(h: np.ndarray, ranges: int) -> np.ndarray:
    return (((h.view(np.uint64) >> np.uint64(32)) * np.uint64(ranges)) >> np.uint64(32)).astype(np.int32)


def packed(inc: DataFrame, blocks: int, ranges: int) -> DataFrame:
    """The sets of two members or more as rows of BLOCK, from rows b, s, h, cnt of members."""

    def pack(batches):
        def chunk(held):
            b, s, h, cnt = (np.concatenate([x.column(i).to_numpy() for x in held]) for i in range(4))
            order = np.argsort(b.astype(np.uint16) if blocks <= 1 << 16 else b, kind="stable")
            b, s, h, cnt = b[order], s[order], h[order], cnt[order]
            cuts = np.flatnonzero(np.append(True, b[1:] != b[:-1]))
            for x, y in zip(cuts.tolist(), [*cuts[1:].tolist(), len(b)], strict=True):
                at = np.flatnonzero(np.append(True, s[x + 1 : y] != s[x : y - 1]))
                yield rows(RUNS, (int(b[x]), s[x:y][at].tobytes(), np.diff(np.append(at, y - x)).tobytes(), h[x:y].tobytes(), None if (cnt[x:y] == 1).all() else cnt[x:y].tobytes()))

        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= CHUNK:
                yield from chunk(held)
                held, n = [], 0
        if n:
            yield from chunk(held)

    def block(b, runs):
        s, sizes = (np.concatenate([np.frombuffer(r[k], np.int64) for r in runs]) for k in ("s", "sizes"))
        h = np.concatenate([np.frombuffer(r["h"], np.int64) for r in runs])
        cnt = None if all(r["counts"] is None for r in runs) else np.concatenate([np.ones(len(r["h"]) // 8, np.int64) if r["counts"] is None else np.frombuffer(r["counts"], np.int64) for r in runs])
        runs.clear()
        order = np.argsort(s, kind="stable")
        ordered = s[order]
        first = np.flatnonzero(np.append(True, ordered[1:] != ordered[:-1]))
        whole = np.add.reduceat(sizes[order], first)  # of sets that came in several runs
        if len(first) < len(s) or whole.min() < 2:
            take = np.repeat(whole > 1, np.diff(np.append(first, len(s))))
            runs_ = order[take]
            own = sizes[runs_]
            start = (np.cumsum(sizes) - sizes)[runs_]
            at = np.repeat(start - (np.cumsum(own) - own), own) + np.arange(own.sum())
            h, cnt, whole = h[at], None if cnt is None else cnt[at], whole[whole > 1]
        else:
            whole = sizes
        if not len(h):
            return
        coded = pa.array(h).dictionary_encode()
        ids, codes = coded.dictionary.to_numpy(), coded.indices.to_numpy()
        del h, coded
        order = np.argsort(ids.view(np.uint64))
        rank = np.empty(len(ids), np.int32)
        rank[order] = np.arange(len(ids), dtype=np.int32)
        ids, codes = ids[order], rank[codes]
        p = range_of(ids, ranges)
        cuts = np.flatnonzero(np.append(True, p[1:] != p[:-1]))
        for x, y in zip(cuts.tolist(), [*cuts[1:].tolist(), len(p)], strict=True):
            yield rows(BLOCK, (b, int(p[x]), ids[x:y].tobytes(), None, None, None))
        ends, at = np.append(0, np.cumsum(whole)), 0
        while at < len(whole):
            to = max(at + 1, int(np.searchsorted(ends, ends[at] + PIECE, "right")) - 1)
            part = slice(ends[at], ends[to])
            yield rows(BLOCK, (b, -1, None, codes[part].tobytes(), whole[at:to].tobytes(), None if cnt is None else cnt[part].tobytes()))
            at = to

    def gather(batches):
        held = defaultdict(list)
        for batch in batches:
            for r in batch.to_pylist():
                held[r["b"]].append(r)
        for b in sorted(held):
            yield from block(b, held[b])

    runs = inc.mapInArrow(pack, ddl(RUNS)).repartitionById(blocks, F.col("b"))
    return settle(runs.mapInArrow(gather, ddl(BLOCK)), "set-blocks")


def gram(w: np.ndarray) -> bytes:
    return (w @ w.T).tobytes()


def first_ranges(nodes: DataFrame, needs: DataFrame, ranges: int, m: int) -> DataFrame:
    """RANGE rows of the start, from rows h, w1..wm of nodes and the BLOCK rows that say what blocks need."""
    part = {"p": pa.int32(), "b": pa.int32(), "ids": pa.binary(), "raw": pa.binary()}

    def pack(batches):
        for batch in batches:
            h, w = batch.column(0).to_numpy(), np.stack([batch.column(1 + j).to_numpy() for j in range(m)])
            p = range_of(h, ranges)
            for x in np.unique(p).tolist():
                yield rows(part, (x, -1, h[p == x].tobytes(), w[:, p == x].tobytes()))

    def gather(batches):
        own, needed = defaultdict(list), defaultdict(list)
        for batch in batches:
            for r in batch.to_pylist():
                ids = np.frombuffer(r["ids"], np.uint64)
                if r["b"] < 0:
                    own[r["p"]].append((ids, np.frombuffer(r["raw"]).reshape(m, -1)))
                else:
                    needed[r["p"]].append((r["b"], ids))
        for p, found in own.items():
            ids = np.concatenate([x for x, _ in found])
            order = np.argsort(ids)
            ids, raw = ids[order], np.concatenate([x for _, x in found], axis=1)[:, order]
            need = sorted(needed[p], key=lambda x: x[0])
            places = [np.searchsorted(ids, x).astype(np.int32) for _, x in need]
            yield rows(RANGE, (p, ids.tobytes(), np.array([b for b, _ in need], np.int32).tobytes(), np.array([len(x) for x in places], np.int64).tobytes(), b"".join(x.tobytes() for x in places), raw.tobytes(), gram(raw)))

    both = nodes.mapInArrow(pack, ddl(part)).unionByName(needs.select("p", "b", "ids", F.lit(None).cast("binary").alias("raw")))
    return both.repartitionById(ranges, F.col("p")).mapInArrow(gather, ddl(RANGE))


def placed(r: dict) -> Iterator[tuple[int, np.ndarray]]:
    """Each block that needs nodes of a range, and their places in it."""
    places, at = np.frombuffer(r["places"], np.int32), 0
    for b, n in zip(np.frombuffer(r["blocks"], np.int32).tolist(), np.frombuffer(r["needs"], np.int64).tolist(), strict=True):
        yield b, places[at : at + n]
        at += n


def turned(r: dict, maps: list[np.ndarray]) -> np.ndarray:
    """A range's weights, rescaled and made orthogonal."""
    w = np.frombuffer(r["raw"]).reshape(len(maps[0]), -1)
    for t in maps:
        w = t @ w
    return w


def summed(pieces: list[tuple], own: np.ndarray, combiner: Combiner) -> np.ndarray:
    """(m, nodes of a block) sums over the block's sets."""
    m, n = own.shape
    total = np.zeros((m, n))
    for codes, sizes, counts in pieces:
        codes, sizes = np.frombuffer(codes, np.int32), np.frombuffer(sizes, np.int64)
        counts = None if counts is None else np.frombuffer(counts, np.int64)
        ends, at = np.append(0, np.cumsum(sizes)), 0
        while at < len(sizes):
            to = max(at + 1, int(np.searchsorted(ends, ends[at] + SLAB, "right")) - 1)
            d, starts = codes[ends[at] : ends[to]].astype(np.int64), ends[at:to] - ends[at]
            for j in range(m):
                given = others(own[j, d], starts, combiner)
                np.add.at(total[j], d, given if counts is None else given * counts[ends[at] : ends[to]])
            at = to
    return total


def round_of(state: DataFrame, sets: DataFrame, maps: list[np.ndarray], combiner: Combiner, blocks: int, ranges: int) -> DataFrame:
    """RANGE rows after one more round, neither rescaled nor orthogonal yet."""
    m = len(maps[0])
    sent, back = BLOCK | {"raw": pa.binary()}, RANGE | {"b": pa.int32()}
    none = [None] * 4

    def send(batches):
        for batch in batches:
            for r in batch.to_pylist():
                w = turned(r, maps)
                for b, places in placed(r):
                    yield rows(sent, (b, r["p"], *none, w[:, places].tobytes()))

    def work(batches):
        pieces, weights = defaultdict(list), defaultdict(list)
        for batch in batches:
            for r in batch.to_pylist():
                if r["p"] < 0:
                    pieces[r["b"]].append((r["codes"], r["sizes"], r["counts"]))
                else:
                    weights[r["b"]].append((r["p"], r["raw"]))
        for b in sorted(pieces):
            got = [(p, np.frombuffer(x).reshape(m, -1)) for p, x in sorted(weights.pop(b))]
            total, at = summed(pieces.pop(b), np.concatenate([x for _, x in got], axis=1), combiner), 0
            for p, x in got:
                yield rows(back, (p, *none, total[:, at : at + x.shape[1]].tobytes(), None, b))
                at += x.shape[1]

    def land(batches):
        kept, sums = {}, defaultdict(dict)
        for batch in batches:
            for r in batch.to_pylist():
                if r["b"] < 0:
                    kept[r["p"]] = r
                else:
                    sums[r["p"]][r["b"]] = r["raw"]
        for p, r in kept.items():
            raw = np.zeros((m, len(r["ids"]) // 8))
            for b, places in placed(r):  # in the order of blocks, so that sums repeat to the last digit
                raw[:, places] += np.frombuffer(sums[p].pop(b)).reshape(m, -1)
            yield rows(RANGE, tuple((r | {"raw": raw.tobytes(), "gram": gram(raw)})[k] for k in RANGE))

    weights = state.mapInArrow(send, ddl(sent))
    at_blocks = sets.where("p < 0").withColumn("raw", F.lit(None).cast("binary")).unionByName(weights).repartitionById(blocks, F.col("b"))
    kept = state.select(*[F.lit(None).cast("binary").alias(k) if k in ("raw", "gram") else k for k in RANGE], F.lit(-1).alias("b"))
    return at_blocks.mapInArrow(work, ddl(back)).unionByName(kept).repartitionById(ranges, F.col("p")).mapInArrow(land, ddl(RANGE))


def orthogonal_maps(state: DataFrame, m: int, rescale: bool) -> list[np.ndarray]:
    """What makes stored weights configurations of length 1 and orthogonal; the first keeps its direction."""
    added = lambda df: sum((np.frombuffer(r["gram"]).reshape(m, m) for r in df.select("gram").collect()), np.zeros((m, m)))
    g, maps = added(state), [np.eye(m)]
    if rescale:
        size = np.sqrt(np.diag(g))
        maps = [np.diag(np.where(size > 0, 1 / np.where(size > 0, size, 1), 0.0))]
    for nth in range(2 if m > 1 else 0):
        if nth:
            def run(batches, maps=list(maps)):
                for batch in batches:
                    for r in batch.to_pylist():
                        yield rows({"gram": pa.binary()}, (gram(turned(r, maps)),))

            g = added(state.select("raw").mapInArrow(run, "gram binary"))
        else:
            g = maps[0] @ g @ maps[0]
        t = triangular(g)
        t[0] = np.eye(m)[0]
        maps.append(t)
    return maps


def run_blocks(inc: DataFrame, start: DataFrame, combiner: Combiner, iters: int) -> DataFrame:
    """node_id, w1..wm after `iters` rounds from `start`."""
    spark, names = inc.sparkSession, columns(start)
    ship(spark)
    m, tasks = len(names), spark.sparkContext.defaultParallelism
    with settings(spark):
        nodes = start.select("node_id", *names)
        inc = inc.where(F.col("node_id").isNotNull() & F.col("set_id").isNotNull())
        n, most = nodes.count(), inc.count()
        ids = settle(inc.select("node_id").unionByName(nodes.select("node_id")).distinct(), "set-ids")
        if ids.count() > n:  # members without a weight take no part
            inc = inc.join(nodes.select("node_id"), "node_id", "left_semi")
        hashed = unique_hash(ids, "node_id")
        s = F.col("set_id").cast("long")
        if dict(inc.dtypes)["set_id"] not in ("tinyint", "smallint", "int", "bigint"):
            s = unique_hash(inc.select("set_id").distinct(), "set_id")(F.col("set_id"))
        blocks, ranges = (tasks * max(1, -(-x // (y * tasks))) for x, y in ((most, MEMBERS), (n * 8 * m, RANGE_BYTES)))
        sets = packed(inc.select(F.pmod(F.hash(s), F.lit(blocks)).alias("b"), s.alias("s"), hashed(F.col("node_id")).alias("h"), F.col("cnt").cast("long").alias("cnt")), blocks, ranges)
        store = Slots(spark, "set-ranges", 2)
        state = store(first_ranges(nodes.select(hashed(F.col("node_id")).alias("h"), *names), sets.where("p >= 0"), ranges, m))
        maps = orthogonal_maps(state, m, False)
        for _ in range(iters):
            state = store(round_of(state, sets, maps, combiner, blocks, ranges))
            maps = orthogonal_maps(state, m, True)

        def out(batches):
            for batch in batches:
                for r in batch.to_pylist():
                    yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(r["ids"], np.int64)), *map(pa.array, turned(r, maps))], ["h", *names])

        found = state.select("ids", "raw").mapInArrow(out, "h bigint, " + ", ".join(f"{x} double" for x in names))
        return settle(nodes.select("node_id", hashed(F.col("node_id")).alias("h")).join(found, "h").select("node_id", *names), "set-weights")
