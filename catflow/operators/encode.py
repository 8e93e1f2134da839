"""From a table to nodes and tuples of node ids.

A node is a value of a field; its id is a 64-bit hash of field number and value, so encoding needs no dictionary join:
it is a projection, then equal tuples are merged with their count. `nodes` is built in one pass over the merged tuples.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.sources.tables import settle


@dataclass
class Encoded:
    """tuples: n0..n{k-1}, cnt; nodes: field, field_name, node_id, value, freq."""

    tuples: DataFrame
    nodes: DataFrame
    fields: list[str]
    _ids: dict = field(default_factory=dict)

    @property
    def k(self) -> int:
        return len(self.fields)

    @cached_property
    def field_sizes(self) -> dict[int, int]:
        """Nodes of each field."""
        return {r["field"]: r["count"] for r in self.nodes.groupBy("field").count().collect()}

    @property
    def n_nodes(self) -> int:
        return sum(self.field_sizes.values())


def node_id(i: int, value) -> F.Column:
    return F.xxhash64(F.lit(i), value, value.isNull())


def encode(df: DataFrame, fields: list[str], *, distinct: bool = False, nulls: str = "member", keep: bool = True) -> Encoded:
    """nulls: "member" (null is a node of its own), "skip" (the member is absent) or "drop" (the row goes).

    distinct=True treats the table as a set: every tuple counts once. keep=True stores tuples and nodes, since every
    iteration reads them."""
    if nulls not in ("member", "skip", "drop"):
        raise ValueError(f"nulls={nulls!r}")
    values = df.select(*[F.col(f).cast("string").alias(f"v{i}") for i, f in enumerate(fields)])
    if nulls == "drop":
        values = values.dropna()
    merged = values.groupBy(*values.columns).agg(F.count("*").cast("long").alias("cnt"))
    if distinct:
        merged = merged.withColumn("cnt", F.lit(1).cast("long"))
    ids = [F.when(F.col(f"v{i}").isNotNull(), node_id(i, F.col(f"v{i}"))) if nulls == "skip" else node_id(i, F.col(f"v{i}")) for i in range(len(fields))]
    wide = merged.select(*[f"v{i}" for i in range(len(fields))], *[x.alias(f"n{i}") for i, x in enumerate(ids)], "cnt")
    wide = settle(wide, "tuples") if keep else wide
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("field"), F.lit(f).alias("field_name"), F.col(f"n{i}").alias("node_id"), F.col(f"v{i}").alias("value")) for i, f in enumerate(fields)]))
    nodes = wide.select(each.alias("x"), "cnt").select("x.*", "cnt").where(F.col("node_id").isNotNull()).groupBy("field", "field_name", "node_id", "value").agg(F.sum("cnt").alias("freq"))
    nodes = settle(nodes, "nodes") if keep else nodes
    return Encoded(wide.select(*[f"n{i}" for i in range(len(fields))], "cnt"), nodes, list(fields))


def collisions(enc: Encoded) -> DataFrame:
    """Ids that two values of one field share: empty unless a 64-bit hash collided."""
    return enc.nodes.groupBy("field", "node_id").agg(F.count("*").alias("values")).where("values > 1")


def key_like(enc: Encoded, share: float = 0.5) -> DataFrame:
    """Fields in which nearly every row has a value of its own: they carry no co-occurrence."""
    return enc.nodes.groupBy("field", "field_name").agg(F.count("*").alias("distinct"), F.sum("freq").alias("rows")).where(F.col("distinct") > F.col("rows") * share)
