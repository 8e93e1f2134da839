"""Reading the given tables and files, and intermediate results that outlive a lost executor."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
_OWN_DIR: list[str] = []


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package from where the driver has it."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(":"):
        env["PYTHONPATH"] = ":".join(x for x in (root, env.get("PYTHONPATH", "")) if x)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{str(sf_dir).rstrip('/')}/{name}.parquet")


def sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    """Run SQL in which {name} stands for a given table."""
    used = {t: load(spark, sf_dir, t) for t in TABLES if "{" + t + "}" in text}
    return spark.sql(text, **used) if used else spark.sql(text)


def plain_sql(text: str) -> str:
    """The same SQL for an engine in which the tables have their plain names."""
    for t in TABLES:
        text = text.replace("{" + t + "}", t)
    return text


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a temporary folder of our own where that is unset and all of Spark runs on this machine."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the whole cluster shares")
    if not _OWN_DIR:
        _OWN_DIR.append(tempfile.mkdtemp(prefix="catflow-"))
    return _OWN_DIR[0]


def settle(df: DataFrame, label: str) -> DataFrame:
    """Write to the shared folder and read back: cuts lineage; every executor can read it."""
    return _stored(df, f"{shared_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex}", "error")


def _stored(df: DataFrame, path: str, mode: str) -> DataFrame:
    df.write.mode(mode).option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def numbered(df: DataFrame, label: str) -> DataFrame:
    """`df`, stored, with a column d: whole numbers 0.. in the order of its partitions. Only their row counts reach the driver."""
    from pyspark.sql import functions as F

    raw = settle(df.withColumn("_at", F.monotonically_increasing_id()), label)
    part, before, total = F.shiftright("_at", 33), {}, 0
    for p, n in sorted(tuple(r) for r in raw.groupBy(part).count().collect()):
        before[p], total = total, total + n
    first = F.create_map(*[F.lit(x).cast("long") for pair in before.items() for x in pair]) if before else F.lit(None).cast("map<bigint,bigint>")
    return raw.withColumn("d", (F.element_at(first, part) + F.col("_at").bitwiseAND((1 << 33) - 1)).cast("int")).drop("_at")


class Slots:
    """`settle` into `n` folders in turn: what was stored n calls ago is overwritten, so a long iteration keeps few."""

    def __init__(self, spark: SparkSession, label: str, n: int):
        self.base, self.n, self.calls = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}", n, 0

    def __call__(self, df: DataFrame, label: str = "") -> DataFrame:
        self.calls += 1
        return _stored(df, f"{self.base}/{self.calls % self.n}", "overwrite")


def read_words(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """A table as a text file with fields set apart by blanks."""
    return spark.read.schema(schema).csv(path, sep=" ")


def write_words(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").csv(path, sep=" ", emptyValue="", nullValue="")
