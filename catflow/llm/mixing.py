"""Mixing sources to target weights by a low-discrepancy schedule.

Every slot of the mix takes one block of `block_words` words. Slot s gets the point frac((s+1) * golden ratio), as an
integer of 32 bits, and belongs to the source in whose share of the cumulative weights the point falls, so each source
is visited at nearly even distances. The slots of a source are ranked; slot rank r takes block r of the source's stream:
its documents in the order of a hash of their ids, cut into blocks of equal size, and started again when they end.
A source whose slots fall short of its target by the schedule's discrepancy gets the missing blocks at the end, and its
last block is cut at the target.

Order statistics (a document's place in its stream, a slot's rank) come from two levels: sums of many small groups, a
running sum over the groups, and a running sum inside each group, so no window holds a whole source.

Null texts have size 0. Documents of size 0 are taken 0 times; sources of size 0 have target 0. Repeated rows count as
rows of their own. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from catflow.llm.common import settle, table

WORDS = r"[^\x20\x09-\x0D]+"
#: Weights of the sources in order, repeating; part of the mix that is asked for; laps of a source's stream.
WEIGHTS, SHARE, LAPS = (3, 1, 2), 1.5, 2
GOLDEN, POINT_BITS = 2654435769, 32
BLOCK_WORDS = 2048
SLOT_CHUNK = 1 << 14
BIN_BITS = 12


def _size() -> Column:
    return F.coalesce(F.regexp_count(F.col("text"), F.lit(WORDS)).cast("long"), F.lit(0).cast("long"))


def _source_key() -> Column:
    return F.when(F.col("source").isNull(), F.lit("n")).otherwise(F.concat(F.lit("s"), F.col("source")))


def sizes(docs: DataFrame) -> DataFrame:
    """doc_id, source, size (words) and the stream order's keys, of every row."""
    order = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), _size().alias("size"), order.alias("place"),
    ).withColumns({"key": _source_key(), "bucket": F.substring("place", 1, 3)})


def targets(sized: DataFrame) -> DataFrame:
    """key, source_size, target, take: the words wanted of each source. One row per source, so small windows do."""
    total = sized.groupBy("key").agg(F.sum("size").alias("source_size"), F.first(F.col("source").isNull()).alias("unnamed"))
    order = Window.orderBy("unnamed", "key")
    weight = F.element_at(F.array(*map(F.lit, WEIGHTS)), (F.pmod(F.row_number().over(order) - 1, F.lit(len(WEIGHTS))) + 1).cast("int"))
    filled = total.select("*", weight.cast("double").alias("weight"), (F.col("source_size") * float(LAPS)).alias("cap"))
    by_ratio = Window.orderBy(F.col("cap") / F.col("weight"), "key")
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    want = F.sum("source_size").over(everything) * SHARE
    used = lambda c: F.coalesce(F.sum(c).over(before), F.lit(0.0))
    level = filled.select("*", (want - used("cap")).alias("left_over"), (F.sum("weight").over(everything) - used("weight")).alias("open_weight"))
    full = level.withColumn("full", F.col("left_over") / F.col("open_weight") >= F.col("cap") / F.col("weight"))
    # the level of all open sources is what the first of them sees: the remainder over the weights still open
    first_open = F.min_by(F.col("left_over") / F.col("open_weight"), F.when(~F.col("full"), F.struct(F.col("cap") / F.col("weight"), F.col("key")))).over(everything)
    target = F.when(F.col("full"), F.col("cap")).otherwise(F.col("weight") * first_open)
    return full.select("key", "source_size", target.alias("target")).withColumn("take", F.least(F.floor(F.col("target") + 0.5), F.col("source_size") * LAPS).cast("long"))


def running(df: DataFrame, outer: list[str], inner: str, order: list[str], value: Column, name: str) -> DataFrame:
    """`name`: sum of `value` over the rows before this one, by (inner, order) inside `outer`, in two levels."""
    part = df.groupBy(*outer, inner).agg(F.sum(value).alias("_part"))
    groups = Window.partitionBy(*outer).orderBy(inner).rowsBetween(Window.unboundedPreceding, -1)
    ahead = part.select(*outer, inner, F.coalesce(F.sum("_part").over(groups), F.lit(0)).alias("_ahead"))
    near = Window.partitionBy(*outer, inner).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return df.join(ahead, [*outer, inner]).withColumn(name, F.col("_ahead") + F.coalesce(F.sum(value).over(near), F.lit(0))).drop("_ahead")


def schedule(goal: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """slot, key, rank: which source each slot belongs to, and the rank of the slot among the source's slots."""
    spark = goal.sparkSession
    everything = Window.partitionBy()
    before = Window.orderBy("key").rowsBetween(Window.unboundedPreceding, -1)
    scale = F.lit(float(1 << POINT_BITS)) / F.sum("target").over(everything)
    upto = Window.orderBy("key").rowsBetween(Window.unboundedPreceding, 0)
    share = goal.where("target > 0").select(
        "key",
        F.ceil(F.col("take") / block_words).alias("quota"),
        F.floor(F.coalesce(F.sum("target").over(before), F.lit(0.0)) * scale).cast("long").alias("lo"),
        F.floor(F.sum("target").over(upto) * scale).cast("long").alias("hi"),
    )
    slots = int(goal.agg(F.ceil(F.sum("take") / block_words)).first()[0] or 0)
    s = F.col("slot") + 1
    high, low = F.floor(s / 65536).cast("long"), F.pmod(s, F.lit(65536))
    point = F.pmod(F.pmod(high * GOLDEN, F.lit(65536)) * 65536 + low * GOLDEN, F.lit(1 << POINT_BITS))
    shift = POINT_BITS - BIN_BITS
    points = spark.range(slots).select(F.col("id").alias("slot"), point.alias("point")).withColumn("bin", F.shiftright("point", shift))
    bins = share.where("hi > lo").select("*", F.explode(F.sequence(F.shiftright("lo", shift), F.shiftright(F.col("hi") - 1, shift))).alias("bin"))
    owned = points.join(bins, "bin").where("point >= lo and point < hi").select("slot", "key", "quota", F.floor(F.col("slot") / SLOT_CHUNK).alias("chunk"))
    ranked = running(owned, ["key"], "chunk", ["slot"], F.lit(1), "rank").select("slot", "key", "rank", "quota")
    # what the discrepancy leaves short of the quota is appended
    had = owned.groupBy("key").agg(F.count("*").alias("had"))
    short = share.join(had, "key", "left").select("key", F.coalesce("had", F.lit(0)).alias("had"), "quota").where("had < quota")
    missing = short.select("key", F.explode(F.sequence("had", F.col("quota") - 1)).alias("rank"))
    late = missing.select((F.lit(slots) + F.col("rank")).alias("slot"), "key", "rank")
    return ranked.where("rank < quota").select("slot", "key", "rank").unionByName(late)


def mix(docs: DataFrame, block_words: int = BLOCK_WORDS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, goal, pieces). rows: every document with its place; pieces: which words of which document each slot
    takes (slot, row, lap, from_word, to_word)."""
    sized = settle(sizes(docs), "mix-sizes")
    goal = settle(targets(sized), "mix-goal")
    placed = running(sized, ["key"], "bucket", ["place", "doc_id", "size"], F.col("size"), "start")
    near = Window.partitionBy("key", "bucket").orderBy("place", "doc_id", "size", "start")
    rows = settle(placed.withColumn("nth", F.row_number().over(near)).withColumn("row", F.concat_ws(":", "key", "bucket", "nth")), "mix-places")
    # sources are few beside documents; each row gets its source's numbers
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("lap"), (F.col("start") + F.col("source_size") * i).alias("a")) for i in range(LAPS)]))
    laps = rows.where("size > 0").join(goal, "key").select("row", "key", "doc_id", "size", "take", each.alias("x"))
    laps = laps.select("row", "key", "doc_id", "take", "x.lap", "x.a", F.least(F.col("x.a") + F.col("size"), F.col("take")).alias("b")).where("a < b")
    cut = laps.select("*", F.explode(F.sequence(F.floor(F.col("a") / block_words), F.floor((F.col("b") - 1) / block_words))).alias("rank"))
    from_, to = F.greatest("a", F.col("rank") * block_words) - F.col("a"), F.least("b", (F.col("rank") + 1) * block_words) - F.col("a")
    pieces = cut.join(schedule(goal, block_words), ["key", "rank"]).select("slot", "row", "doc_id", "lap", from_.alias("from_word"), to.alias("to_word"))
    return rows, goal, pieces


def taken(docs: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """doc_id, size, source_size, target, taken of every document."""
    rows, goal, pieces = mix(docs, block_words)
    got = pieces.groupBy("row").agg(F.sum(F.col("to_word") - F.col("from_word")).alias("got"))
    words = F.coalesce("got", F.lit(0)).cast("long").alias("taken")
    return rows.join(goal, "key").join(got, "row", "left").select("doc_id", "size", "source_size", "target", words)


def mixed_documents(docs: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """The documents that the mix takes, with the columns of `docs`: one row for each lap that takes the document, its
    text cut after the words taken in that lap, with the white space between them as it was (only the document where a
    source's target ends is cut)."""
    rows, _, pieces = mix(docs, block_words)
    same = Window.partitionBy("doc_id", "key", "size")
    laps = pieces.groupBy("row", "lap").agg(F.max("to_word").alias("_catflow_words"))
    wanted = rows.withColumn("_catflow_nth", F.row_number().over(same.orderBy("row"))).join(laps, "row")
    wanted = wanted.select(F.col("doc_id").alias("_catflow_id"), F.col("key").alias("_catflow_of"), F.col("size").alias("_catflow_all"), "_catflow_nth", "_catflow_words")
    equal_rows = Window.partitionBy("doc_id", "_catflow_key", "_catflow_size").orderBy("text")
    own = docs.withColumns({"_catflow_key": _source_key(), "_catflow_size": _size()}).withColumn("_catflow_row", F.row_number().over(equal_rows))
    same_row = (F.col("_catflow_key") == F.col("_catflow_of")) & (F.col("_catflow_size") == F.col("_catflow_all")) & (F.col("_catflow_row") == F.col("_catflow_nth"))
    joined = own.join(wanted, F.col("doc_id").eqNullSafe(F.col("_catflow_id")) & same_row)
    pieces_ = F.regexp_extract_all("text", F.lit(rf"([\x20\x09-\x0D]*{WORDS})"))  # each word with what stands before it
    head = F.array_join(F.slice(pieces_, F.lit(1), F.col("_catflow_words").cast("int")), "")
    cut = F.when(F.col("_catflow_words") >= F.col("_catflow_size"), F.col("text")).otherwise(head)
    return joined.select(*[cut.alias(c) if c == "text" else F.col(f"`{c}`") for c in docs.columns])


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
         md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS place
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, [3.0, 1.0, 2.0][1 + (row_number() OVER (ORDER BY (source IS NULL), encode(source)) - 1) % 3]::DOUBLE AS weight, source_size * 2.0::DOUBLE AS cap FROM s),
l AS (SELECT *, sum(source_size) OVER () * 1.5::DOUBLE - coalesce(sum(cap) OVER r, 0) AS left_over, sum(weight) OVER () - coalesce(sum(weight) OVER r, 0) AS open_weight
      FROM w WINDOW r AS (ORDER BY cap / weight, (source IS NULL) DESC, encode(source) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
f AS (SELECT *, left_over / open_weight >= cap / weight AS filled FROM l),
g AS (SELECT *, CASE WHEN filled THEN cap ELSE weight * (SELECT arg_min(left_over / open_weight, cap / weight) FROM f WHERE NOT filled) END AS target FROM f),
t AS (SELECT *, least(CAST(floor(target + 0.5) AS BIGINT), 2 * source_size) AS take FROM g),
p AS (SELECT d.*, coalesce(sum(size) OVER (PARTITION BY source ORDER BY place, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM d)
SELECT doc_id, size, source_size, CAST(target AS DOUBLE) AS target,
       CAST(greatest(0, least(start + size, take) - start) + greatest(0, least(start + source_size + size, take) - start - source_size) AS BIGINT) AS taken
FROM p JOIN t ON p.source IS NOT DISTINCT FROM t.source
"""


def op2_mixing(spark, sf_dir):
    return taken(table(spark, sf_dir, "documents"))
