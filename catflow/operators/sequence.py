"""Tuples from sequences: sliding windows of one global sequence or of one for each key."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def sliding_tuples(df: DataFrame, order: list[str], item: str, length: int, seq: list[str] | None = None) -> DataFrame:
    """e0..e{length-1}: every window of `length` following items, n - length + 1 of a sequence of n."""
    if seq:
        w = Window.partitionBy(*seq).orderBy(*order)
        rows = df.select(*[(F.col(item) if not j else F.lead(item, j).over(w)).cast("string").alias(f"e{j}") for j in range(length)], (F.count("*").over(Window.partitionBy(*seq)) - F.row_number().over(w) + 1).alias("_left"))
        return rows.where(F.col("_left") >= length).drop("_left")
    return global_windows(df, order, item, length)


def global_windows(df: DataFrame, order: list[str], item: str, length: int, slices: int | None = None) -> DataFrame:
    """Windows of one global sequence without a window over a single partition: rows are range-partitioned by the order,
    each partition makes its own windows, and the windows across a border come from the first length - 1 rows of the
    partitions that follow, which are few and are joined by partition number."""
    n = slices or df.sparkSession.conf.get("spark.sql.shuffle.partitions")
    from catflow.sources.tables import settle

    cut = df.select(*order, F.col(item).cast("string").alias("_item")).repartitionByRange(int(n), *order).withColumn("_part", F.spark_partition_id())
    rows = settle(cut, "sequence")
    w = Window.partitionBy("_part").orderBy(*order)
    placed = rows.withColumn("_nth", F.row_number().over(w))
    # number the partitions that have rows, so "the next one" is one that has rows
    sizes = rows.groupBy("_part").agg(F.count("*").alias("_size"))
    heads = placed.where(F.col("_nth") < length).groupBy("_part").agg(F.transform(F.array_sort(F.collect_list(F.struct("_nth", "_item"))), lambda x: x["_item"]).alias("_head"))
    chain = sizes.join(heads, "_part")  # a row for each partition
    following = Window.orderBy("_part").rowsBetween(1, length - 1)
    tail = chain.select("_part", "_size", F.slice(F.flatten(F.collect_list("_head").over(following)), 1, length - 1).alias("_tail"))
    joined = placed.join(F.broadcast(tail), "_part")
    own = [F.when(F.col("_nth") + j <= F.col("_size"), F.lead("_item", j).over(w) if j else F.col("_item")).otherwise(F.get("_tail", (F.col("_nth") + j - F.col("_size") - 1).cast("int"))) for j in range(length)]
    left = F.col("_size") - F.col("_nth") + 1 + F.size("_tail")
    return joined.select(*[x.alias(f"e{j}") for j, x in enumerate(own)], left.alias("_left")).where(F.col("_left") >= length).drop("_left")


def motifs(enc, w: DataFrame, q: int = 5, basin: int = 1) -> DataFrame:
    """The heaviest items of each window position: what tends to stand before what."""
    from catflow.operators.readout import top_nodes

    return top_nodes(enc, w, q, basin)
