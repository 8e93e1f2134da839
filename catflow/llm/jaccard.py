"""Near-duplicate documents by an exact Jaccard join on word shingles, and their connected components.

Documents with equal shingle sets are one class and one document of each class goes on. Shingles are ordered rare-first
(counts over the whole corpus in cells of a table that grows with it; equal counts by hash); two sets that reach the threshold share a
shingle of their prefixes, so documents are joined on prefix shingles. Pairs pass a length filter, a positional filter
(what can still be shared after the common shingle) and a suffix filter (a lower bound of the symmetric difference from
the shingles' counts in ranges of the hash), and each pair that is left is verified once on the whole texts.

Only components are wanted, so not all pairs of a group are formed. First every member of a prefix shingle's group is
compared with one hub, the member with the fewest rarer shingles; pairs inside a component can't change it. Then members
of a group that are still in different components meet: in small groups by the shingle, in large ones by the shingle, a
second shingle further on in prefixes that are longer by one (sets that reach the threshold and are not equal share two
of those) and a band of sizes, so that a boilerplate shingle doesn't bring all its documents together.

Groups of shingles in cells below a constant count are formed inside tasks, which read them in order; commoner shingles,
which rare-first order leaves in few prefixes, are joined by Spark, which splits skewed keys.

Words are `[^\\x20\\x09-\\x0D]+` with A-Z in lower case. A text with fewer words than a shingle has its whole sequence as
one; null texts and texts without words have an empty set and are linked with nothing. Rows that share an id count as
one document; a null id counts as the greatest. Hashes of 64 bits stand for shingles.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import as_long, lean, map_batches, mix64, settle, ship, slabs, table, utf8_column

LAST_ID = (1 << 63) - 1
CHUNK, RANGES = 1 << 14, 32
#: Cells of counts: about one for CELL_BYTES of text, and their least and greatest number (as powers of two).
CELL_BYTES, LEAST_BITS, MOST_BITS = 192, 16, 22
#: From this count on a cell's shingles are common; groups with more pairs than MOST_PAIRS are large.
COMMON, MOST_PAIRS = 10_000, 10_000
_BYTE = np.random.default_rng(23).integers(0, 1 << 64, 256, np.uint64)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.isin(np.arange(256), [32, 9, 10, 11, 12, 13])
_R = np.uint64(0xD1342543DE82EF95)
_R_INVERSE = np.uint64(pow(int(_R), -1, 1 << 64))
_STEP = np.uint64(0x9FB21C651E98DF25)
_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        _POWERS[:] = [np.concatenate([[np.uint64(1)], np.full(n - 1, r)]).astype(np.uint64).cumprod(dtype=np.uint64) for r in (_R, _R_INVERSE)]
    return _POWERS[0], _POWERS[1]


def shingles(data: np.ndarray, bounds: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of the word shingles of data[bounds[i]:bounds[i+1]], in text order, with repeats."""
    rows = len(bounds) - 1
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    solid = ~_SPACE[data]
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    cut = bounds[1:-1]
    cut = cut[(cut > 0) & (cut < len(data))]
    first[cut] |= solid[cut]
    start = np.flatnonzero(first)
    ends = solid.copy()
    ends[:-1] &= ~solid[1:]
    ends[cut - 1] |= solid[cut - 1]
    end = np.flatnonzero(ends) + 1
    power, inverse = _powers(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE[_LOWER[data]] * power[: len(data)], out=sums[1:])
    word = mix64((sums[end] - sums[start]) * inverse[start] + (end - start).astype(np.uint64))
    row = np.searchsorted(bounds, start, side="right") - 1
    count = np.bincount(row, minlength=rows)
    head = np.cumsum(count) - count
    n = len(word) - words + 1
    out_row, out = [], []
    if n > 0:
        whole = row[words - 1 :] == row[:n]
        h = np.full(n, np.uint64(words))
        for i in range(words):
            h = mix64(h * _STEP + word[i : i + n])
        out_row.append(row[:n][whole])
        out.append(h[whole])
    short = np.flatnonzero((count > 0) & (count < words))
    if len(short):
        h = count[short].astype(np.uint64)
        for i in range(words - 1):
            more = count[short] > i
            h[more] = mix64(h[more] * _STEP + word[head[short][more] + i])
        out_row.append(short)
        out.append(h)
    return (np.concatenate(out_row), np.concatenate(out)) if out else (np.zeros(0, np.int64), np.zeros(0, np.uint64))


def _grouped(row: np.ndarray, key: np.ndarray) -> np.ndarray:
    """Order by (row, key); rows of a slab are few enough for a radix pass over 16 bits."""
    order = np.argsort(key)
    narrow = row[order]
    return order[np.argsort(narrow.astype(np.uint16) if len(narrow) and row.max() < 65536 else narrow, kind="stable")]


def distinct_shingles(data, bounds, words):
    row, h = shingles(data, bounds, words)
    order = _grouped(row, h)
    row, h = row[order], h[order]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    return row[fresh], h[fresh]


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST_ID)).alias("doc"), "text")


def counters(docs: DataFrame, words: int) -> np.ndarray:
    """How often the shingles of each hash class occur, over all documents; the number of classes is a power of two."""
    ship(docs.sparkSession)
    size = docs.agg(F.sum(F.octet_length("text").cast("long")).alias("n")).first()["n"] or 0
    bits = min(MOST_BITS, max(LEAST_BITS, (size // CELL_BYTES).bit_length()))
    shape = "chunk int, counts binary"

    def count(batches):
        own = np.zeros(1 << bits, np.uint32)
        for batch in batches:
            raw, offsets = utf8_column(batch.column(1))
            held = []
            for a, b in slabs(np.diff(offsets)):
                held.append((shingles(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], words)[1] >> np.uint64(64 - bits)).astype(np.int32))
                if sum(map(len, held)) >= len(own) >> 2 or b == batch.num_rows:
                    own += np.bincount(np.concatenate(held), minlength=len(own)).astype(np.uint32)
                    held = []
        cells = [own[i : i + CHUNK] for i in range(0, len(own), CHUNK)]
        narrow = [np.uint8 if c.max() < 1 << 8 else np.uint16 if c.max() < 1 << 16 else np.uint32 for c in cells]
        yield pa.RecordBatch.from_arrays([pa.array(range(len(cells)), pa.int32()), pa.array([c.astype(k).tobytes() for c, k in zip(cells, narrow, strict=True)], pa.binary())], ["chunk", "counts"])

    def add(batches):
        total: dict[int, np.ndarray] = {}
        kinds = {CHUNK: np.uint8, 2 * CHUNK: np.uint16, 4 * CHUNK: np.uint32, 8 * CHUNK: np.int64}
        for batch in batches:
            for chunk, cell in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                total[chunk] = total.get(chunk, 0) + np.frombuffer(cell.as_buffer(), kinds[len(cell.as_buffer())]).astype(np.int64)
        if total:
            yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([np.minimum(v, (1 << 31) - 1).astype(np.uint32).tobytes() for v in total.values()], pa.binary())], shape.replace(" int", "").replace(" binary", "").split(", "))

    out = np.zeros(1 << bits, np.int64)
    for r in docs.mapInArrow(lean(count), shape).repartition("chunk").mapInArrow(lean(add), shape).collect():
        out[r["chunk"] * CHUNK : (r["chunk"] + 1) * CHUNK] += np.frombuffer(r["counts"], np.uint32)
    return out


def rare_first(row: np.ndarray, h: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, hash, count) of the distinct shingles, by row, count and the whole hash: one order over all documents."""
    order = _grouped(row, h)
    row, h = row[order], h[order]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    row, h = row[fresh], h[fresh]
    count = counts[(h >> np.uint64(65 - len(counts).bit_length())).astype(np.int64)]
    order = np.argsort(count, kind="stable")
    narrow = row[order]
    order = order[np.argsort(narrow.astype(np.uint16) if len(narrow) and row.max() < 65536 else narrow, kind="stable")]
    return row[order], h[order], count[order]


def profiles(docs: DataFrame, words: int, percent: int, counts: np.ndarray) -> DataFrame:
    """doc, n (set size), sig1, sig2 (hash of the set), prefix (rare-first, one longer than pairs need), cold (how many
    of them are not common), spread (shingles in each range of the hash)."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(counts.astype(np.int32))  # at most 2**MOST_BITS numbers

    def work(batch):
        ids = batch.column(0)
        raw, offsets = utf8_column(batch.column(1))
        known = shared.value
        for a, b in slabs(np.diff(offsets)):
            row, h, count = rare_first(*shingles(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], words), known)
            n = np.bincount(row, minlength=b - a)
            head = np.cumsum(n) - n
            length = np.where(n > 0, np.minimum(n - -(-percent * n // 100) + 2, n), 0)
            at = np.repeat(head, length) + (np.arange(length.sum()) - np.repeat(np.cumsum(length) - length, length))
            full = np.flatnonzero(n)
            sig = np.zeros((2, b - a), np.uint64)
            if len(full):
                sig[0, full] = np.add.reduceat(mix64(h), head[full])
                sig[1, full] = np.add.reduceat(mix64(h ^ _STEP), head[full])
            spread = np.bincount(row * RANGES + (h >> np.uint64(5) & np.uint64(RANGES - 1)).astype(np.int64), minlength=(b - a) * RANGES).astype(np.int32)
            cold = np.bincount(np.repeat(np.arange(b - a), length), count[at] < COMMON, b - a).astype(np.int32)
            yield pa.RecordBatch.from_arrays([
                ids.slice(a, b - a), pa.array(n.astype(np.int64)), pa.array(as_long(sig[0])), pa.array(as_long(sig[1])),
                pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(length)]).astype(np.int32)), pa.array(as_long(h[at]))), pa.array(cold),
                pa.ListArray.from_arrays(pa.array((np.arange(b - a + 1) * RANGES).astype(np.int32)), pa.array(spread)),
            ], ["doc", "n", "sig1", "sig2", "prefix", "cold", "spread"])

    return map_batches(docs.select("doc", "text"), work, "doc long, n long, sig1 long, sig2 long, prefix array<long>, cold int, spread array<int>")


MEMBERS = ["token", "pos", "doc", "n"]
HUBBED = [*MEMBERS, "hub", "hub_n", "hub_pos"]


def _with_hubs(batches):
    """Members (sorted by token, pos, doc) of groups of at least two, with their hub: the first of the group, which has
    the fewest rarer shingles, then the smaller id. Only the hub and the last row stay between batches."""
    last = hub = None  # the row that waits for its successor, and its group's first
    for batch in batches:
        cols = [batch.column(i).to_numpy() for i in range(4)]
        if not len(cols[0]):
            continue
        if last is not None:
            cols = [np.concatenate([[x], c]) for x, c in zip(last, cols, strict=True)]
        token = cols[0]
        start = np.ones(len(token), bool)
        start[1:] = token[1:] != token[:-1]
        first = np.maximum.accumulate(np.where(start, np.arange(len(token)), 0))
        of = [c[first] for c in cols]
        if hub is not None and hub[0] == token[0]:
            for c, x in zip(of, hub, strict=True):
                c[first == 0] = x
        alone = start.copy()
        alone[:-1] &= start[1:]
        if hub is not None and hub[0] == token[0] and hub != tuple(c[0] for c in cols):
            alone[0] = False
        hub, last = tuple(int(c[-1]) for c in of), tuple(int(c[-1]) for c in cols)
        keep = ~alone
        keep[-1] = False
        yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in (*cols, of[2], of[3], of[1])], HUBBED)
    if last is not None and last != hub:
        yield pa.RecordBatch.from_arrays([pa.array([x]) for x in (*last, hub[2], hub[3], hub[1])], HUBBED)


def _possible(percent: int, n1: str, pos1: str, n2: str, pos2: str):
    """Length filter and positional filter."""
    need = F.ceil(F.lit(percent) * (F.col(n1) + F.col(n2)) / F.lit(100 + percent))
    return (F.least(n1, n2) * 100 >= F.greatest(n1, n2) * percent) & (F.least(F.col(n1) - F.col(pos1), F.col(n2) - F.col(pos2)) >= need)


def _verified(pairs: DataFrame, docs: DataFrame, info: DataFrame, words: int, percent: int) -> DataFrame:
    """a, b of the pairs (a, b) that reach the threshold: suffix filter, then whole texts."""
    side = lambda x: info.select(F.col("doc").alias(x), F.col("n").alias(f"n_{x}"), F.col("spread").alias(f"s_{x}"))
    apart = F.aggregate(F.zip_with("s_a", "s_b", lambda x, y: F.abs(x - y)), F.lit(0), lambda s, x: s + x)
    near = pairs.join(side("a"), "a").join(side("b"), "b").where(apart * F.lit(100 + percent) <= (F.col("n_a") + F.col("n_b")) * F.lit(100 - percent)).select("a", "b")
    near = settle(near, "jaccard-near")
    asked = near.select(F.explode(F.array("a", "b")).alias("doc")).distinct()
    texts = settle(docs.join(asked, "doc", "left_semi"), "jaccard-texts")
    both = near.join(texts.select(F.col("doc").alias("a"), F.col("text").alias("text_a")), "a").join(texts.select(F.col("doc").alias("b"), F.col("text").alias("text_b")), "b")

    def work(batch):
        out = []
        left, right = utf8_column(batch.column(2)), utf8_column(batch.column(3))
        for lo, hi in slabs(np.diff(left[1]) + np.diff(right[1])):
            r, h = zip(*(distinct_shingles(raw[o[lo] : o[hi]], o[lo : hi + 1] - o[lo], words) for raw, o in (left, right)), strict=True)
            size = np.bincount(r[0], minlength=hi - lo) + np.bincount(r[1], minlength=hi - lo)
            row, key = np.concatenate(r), np.concatenate(h)
            order = _grouped(row, key)
            row, key = row[order], key[order]
            common = np.bincount(row[1:][(row[1:] == row[:-1]) & (key[1:] == key[:-1])], minlength=hi - lo)
            out.append(np.flatnonzero((100 * common >= percent * (size - common)) & (common > 0)) + lo)
        hit = pa.array(np.concatenate(out))
        yield pa.RecordBatch.from_arrays([batch.column(0).take(hit), batch.column(1).take(hit)], ["a", "b"])

    def cut(batch):
        step = max(1, int(batch.num_rows * (4 << 20) / max(batch.nbytes, 1)))
        for at in range(0, batch.num_rows, step):
            yield from work(batch.slice(at, step))

    return settle(map_batches(both.select("a", "b", "text_a", "text_b"), cut, "a long, b long"), "jaccard-links")


def components(links: DataFrame) -> DataFrame:
    """node, label: the smallest node of the component, for every node of the links (a, b)."""
    edges = settle(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "cc-edges")
    label = settle(edges.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.min("a")).alias("label")), "cc-label")
    while True:
        near = edges.join(label.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        joined = label.join(near, "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = label.select(F.col("node").alias("label"), F.col("label").alias("to"))
        step = settle(joined.join(jump, "label", "left").select("node", "old", F.least("label", F.coalesce("to", "label")).alias("label")), "cc-label")
        label = step.select("node", "label")
        if step.where("label <> old").isEmpty():
            return label


def _cross(multi: DataFrame, label: DataFrame, info: DataFrame, percent: int) -> DataFrame:
    """Pairs of members of one group that are in different components. (Below 51 percent sets of one and two shingles may
    be linked, which share no second one.)"""
    own = multi.join(label.withColumnRenamed("node", "doc"), "doc", "left").select(*MEMBERS, F.coalesce("label", "doc").alias("label"))
    shares = own.groupBy("token", "label").agg(F.count("*").alias("m"))
    main = shares.groupBy("token").agg(F.max_by("label", F.struct("m", "label")).alias("main"), F.count("*").alias("labels"), F.sum("m").alias("all"), F.max("m").alias("most")).where("labels > 1")
    split = settle(own.join(main.select("token", "main", (((F.col("all") - F.col("most")) * F.col("all") > MOST_PAIRS) & F.lit(percent > 50)).alias("large")), "token"), "jaccard-split")
    narrow = split.where("not large").select("token", F.lit(0).cast("long").alias("second"), F.lit(0).alias("band"), "main", "pos", "doc", "n", "label")
    band = F.floor(F.log("n") / F.log(F.lit(100.0 / percent)) / F.lit(1 + 1e-9)).cast("int")
    far = split.where("large").join(info.select("doc", "prefix"), "doc")
    far = far.select("token", F.explode(F.expr("slice(prefix, cast(pos as int) + 2, size(prefix))")).alias("second"), band.alias("band"), "main", "pos", "doc", "n", "label")
    side = lambda df, x: df.select("token", "second", "band", "main", *[F.col(c).alias(f"{c}_{x}") for c in ("pos", "doc", "n", "label")])
    left = side(narrow.unionByName(far).where("label <> main"), "a").drop("main")
    # sizes of a linked pair are in the same or in neighbouring bands
    right = side(narrow.unionByName(far.withColumn("band", F.explode(F.array(F.col("band") - 1, F.col("band"), F.col("band") + 1)))), "b")
    met = left.join(right, ["token", "second", "band"])
    once = (F.col("label_a") != F.col("label_b")) & ((F.col("label_b") == F.col("main")) | (F.col("doc_a") < F.col("doc_b")))
    met = met.where(once & _possible(percent, "n_a", "pos_a", "n_b", "pos_b"))
    return met.select(F.least("doc_a", "doc_b").alias("a"), F.greatest("doc_a", "doc_b").alias("b")).distinct()


def classes(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """doc, n, component of every row of `docs`."""
    keyed = _keyed(docs)
    rows = settle(profiles(keyed, words, percent, counters(keyed, words)), "jaccard-profiles")
    heads = settle(rows.groupBy("sig1", "sig2", "n").agg(F.min("doc").alias("head")), "jaccard-heads")
    one = rows.join(heads.where("n > 0").select(F.col("head").alias("doc")).distinct(), "doc", "left_semi")
    used = F.col("n") - F.ceil(F.lit(percent) * F.col("n") / F.lit(100)) + 1
    members = one.select("doc", "n", "cold", F.posexplode("prefix").alias("pos", "token")).where(F.col("pos") < used)
    members = members.select("token", F.col("pos").cast("long").alias("pos"), "doc", "n", (F.col("pos") < F.col("cold")).alias("rare"))
    rare = members.where("rare").select(*MEMBERS).repartition("token").sortWithinPartitions("token", "pos", "doc").mapInArrow(lean(_with_hubs), ", ".join(f"{c} long" for c in HUBBED))
    often = members.where("not rare").select(*MEMBERS)
    hubs = often.groupBy("token").agg(F.min(F.struct("pos", "doc", "n")).alias("h"), F.count("*").alias("m")).where("m > 1")
    hubs = hubs.select("token", F.col("h.doc").alias("hub"), F.col("h.n").alias("hub_n"), F.col("h.pos").alias("hub_pos"))
    multi = settle(rare.unionByName(often.join(hubs, "token")), "jaccard-groups")
    info = one.select("doc", "n", "spread", "prefix")
    first = settle(multi.where((F.col("doc") != F.col("hub")) & _possible(percent, "n", "pos", "hub_n", "hub_pos")).select(F.least("doc", "hub").alias("a"), F.greatest("doc", "hub").alias("b")).distinct(), "jaccard-first")
    links = _verified(first, keyed, info, words, percent)
    label = components(links)
    second = settle(_cross(multi, label, info, percent).join(first, ["a", "b"], "left_anti"), "jaccard-second")
    if not second.isEmpty():
        more = _verified(second, keyed, info, words, percent)
        if not more.isEmpty():
            label = components(links.unionByName(more))
    named = heads.join(label.withColumnRenamed("node", "head"), "head", "left").select("sig1", "sig2", "n", F.coalesce("label", "head").alias("class"))
    found = rows.select("doc", "n", "sig1", "sig2").join(named, ["sig1", "sig2", "n"])
    return found.select("doc", "n", F.when(F.col("n") > 0, F.col("class")).otherwise(F.col("doc")).alias("component"))


def representatives(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """The rows of `docs` that stay when one document (the smallest id) of each component does."""
    kept = classes(docs, words, percent).where("doc = component").select("doc").distinct()
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST_ID))
    return docs.withColumn("_catflow_doc", key).join(kept.withColumnRenamed("doc", "_catflow_doc"), "_catflow_doc", "left_semi").drop("_catflow_doc")


def op8_jaccard(spark, sf_dir):
    found = classes(table(spark, sf_dir, "documents"), words=3, percent=90)
    undo = lambda c: F.when(F.col(c) != LAST_ID, F.col(c))
    return found.select(undo("doc").alias("doc_id"), F.col("n").alias("n_shingles"), undo("component").alias("component_id"))
