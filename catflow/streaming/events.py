"""Streams: windows with watermarks, late rows, deduplication, joins, sliding tuples as keyed state, running counts."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from catflow import oracle as sqlgen
from catflow.sources.tables import load, settle, shared_dir, ship

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def split_files(spark: SparkSession, sf_dir: str, files: int = 4, late: bool = False) -> str:
    """The events as files in time order, written one after the other, for a stream that reads one file at a time. With
    `late`, a last file repeats the first one's rows, with other ids, long after their time."""
    path = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    ev = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    lo, hi = ev.agg(F.min("ts"), F.max("ts")).first()
    cuts = [lo + (hi - lo) * i / files for i in range(1, files)]
    for a, b in zip([None, *cuts], [*cuts, None], strict=True):
        part = ev.where((F.lit(a is None) | (F.col("ts") >= F.lit(a))) & (F.lit(b is None) | (F.col("ts") < F.lit(b))))
        part.coalesce(1).sortWithinPartitions("ts", "event_id").write.mode("append").parquet(path)
    if late:
        ev.where(F.col("ts") < F.lit(cuts[0])).withColumn("event_id", -F.col("event_id") - 1).coalesce(1).write.mode("append").parquet(path)
    return path


def read_stream(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", per_trigger).parquet(path)


def finish(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and return its result as a table in the shared folder."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/sink-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    last: dict[str, str] = {}

    def keep(batch: DataFrame, n: int) -> None:
        last["path"] = f"{base}/{n}"
        batch.write.mode("overwrite").parquet(last["path"])

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(last["path"])


def windowed(stream: DataFrame, kind: str = "tumbling", late: str = "2 hours") -> DataFrame:
    """start, end, event_type, n of tumbling, sliding or session windows."""
    w = {"tumbling": F.window("ts", "6 hours"), "sliding": F.window("ts", "6 hours", "3 hours"), "session": F.session_window("ts", "30 minutes")}[kind]
    keys = ["event_type"] if kind != "session" else ["event_type", "user_id"]
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n")).select("w.start", "w.end", *keys, "n")


def deduplicated(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_dimension(stream: DataFrame, dimension: DataFrame, most: int = 100_000) -> DataFrame:
    """Join with a static table; it is broadcast where it has at most `most` rows."""
    small = dimension.limit(most + 1).count() <= most
    return stream.join(F.broadcast(dimension) if small else dimension, "event_type")


def click_to_purchase(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    """Pairs of a click and a purchase of one user within the following hour; both sides keep an hour of state."""
    click = stream.where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("cu"), F.col("ts").alias("ct")).withWatermark("ct", late)
    buy = stream.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", late)
    return click.join(buy, F.expr("cu = pu AND pt > ct AND pt <= ct + INTERVAL 1 HOUR")).select("click", "purchase", F.col("cu").alias("user_id"))


def stream_tuples(stream: DataFrame, length: int = 4, late: str = "1 day") -> DataFrame:
    """e0..e{length-1} per user: the last length - 1 items of each user are the state, dropped when the watermark is a
    day past the user's last row. Rows of a user must come in order of time across batches."""
    ship(stream.sparkSession)

    def windows(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        kept = [x for x in state.get[0].split("\t") if x] if state.exists else []
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        items = kept + rows["event_type"].tolist()
        state.update(("\t".join(items[-(length - 1) :]),))
        state.setTimeoutTimestamp(max(int(rows["ts"].max().timestamp() * 1000) + 86_400_000, state.getCurrentWatermarkMs() + 1))
        out = [items[i : i + length] for i in range(len(items) - length + 1)]
        yield pd.DataFrame(out, columns=[f"e{j}" for j in range(length)])

    out = ", ".join(f"e{j} string" for j in range(length))
    return stream.withWatermark("ts", late).groupBy("user_id").applyInPandasWithState(windows, out, "last string", "append", GroupStateTimeout.EventTimeTimeout)


def running_counts(spark: SparkSession, path: str, fields: list[str], every: bool = False) -> DataFrame | list[DataFrame]:
    """Distinct tuples with their counts, merged micro-batch by micro-batch; equals the batch result. every=True: after
    each micro-batch."""
    base = f"{shared_dir(spark)}/counts-{uuid.uuid4().hex}"
    state: dict = {"path": None, "all": []}

    def merge(batch: DataFrame, n: int) -> None:
        new = batch.groupBy(*fields).agg(F.count("*").alias("cnt"))
        if state["path"]:
            new = new.unionByName(batch.sparkSession.read.parquet(state["path"])).groupBy(*fields).agg(F.sum("cnt").alias("cnt"))
        new.write.mode("overwrite").parquet(f"{base}/{n}")
        state["path"] = f"{base}/{n}"
        state["all"].append(state["path"])

    q = read_stream(spark, path).withColumn("hour", F.hour("ts").cast("string")).writeStream.foreachBatch(merge).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return [spark.read.parquet(x) for x in state["all"]] if every else spark.read.parquet(state["path"])


def weighted(counts: DataFrame, fields: list[str]):
    """Tuples and nodes of a table of distinct tuples with counts."""
    from catflow.operators.encode import Encoded, node_id

    values = counts.select(*[F.col(f).cast("string").alias(f) for f in fields], "cnt")
    ids = [node_id(i, F.col(f)) for i, f in enumerate(fields)]
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("field"), F.lit(f).alias("field_name"), ids[i].alias("node_id"), F.col(f).alias("value")) for i, f in enumerate(fields)]))
    nodes = values.select(each.alias("x"), "cnt").groupBy("x.field", "x.field_name", "x.node_id", "x.value").agg(F.sum("cnt").alias("freq"))
    return Encoded(values.select(*[x.alias(f"n{i}") for i, x in enumerate(ids)], "cnt"), settle(nodes, "nodes"), fields)


def warm_restart(spark: SparkSession, sf_dir: str, rounds: int = 3) -> DataFrame:
    """Weights over all tuples that a stream has counted, from a few rounds that start at the basin of its first half."""
    from catflow.operators.combiners import Combiner
    from catflow.operators.initial import init_from, init_uniform
    from catflow.operators.propagate import Spec, run
    from catflow.operators.readout import named, top_nodes

    fields, spec = ["event_type", "hour"], Spec(Combiner.sum())
    states = running_counts(spark, split_files(spark, sf_dir), fields, every=True)
    before = weighted(states[len(states) // 2 - 1], fields)
    known = named(before, run(before, init_uniform(before), spec, rounds).weights, 15).select("field_name", "value", "w1")
    enc = weighted(states[-1], fields)
    return top_nodes(enc, run(enc, init_from(enc, known), spec, rounds).weights, 10)


# ---------------------------------------------------------------- queries


def _stream(spark, sf_dir, late=False):
    """One file a trigger, so state and watermarks carry over."""
    return read_stream(spark, split_files(spark, sf_dir, late=late))


def stream_tumbling(spark, sf_dir):
    """Windows in complete mode, so that the newest are there too."""
    return finish(windowed(_stream(spark, sf_dir)), "complete").select(F.unix_timestamp("start").alias("start_s"), "event_type", "n")


def stream_sliding(spark, sf_dir):
    return finish(windowed(_stream(spark, sf_dir), "sliding"), "complete").select(F.unix_timestamp("start").alias("start_s"), "event_type", "n")


def stream_session(spark, sf_dir):
    """Sessions in complete mode: those still open at the end are there too."""
    return finish(windowed(_stream(spark, sf_dir), "session"), "complete").select(F.unix_timestamp("start").alias("start_s"), F.unix_timestamp("end").alias("end_s"), "event_type", "user_id", "n")


def stream_late(spark, sf_dir):
    """Closed windows of a stream whose last file comes too late: its rows change nothing."""
    return finish(windowed(_stream(spark, sf_dir, late=True))).select(F.unix_timestamp("start").alias("start_s"), "event_type", "n")


def stream_dedup(spark, sf_dir):
    stream = _stream(spark, sf_dir)
    return finish(deduplicated(stream.unionByName(stream))).select("event_id", "user_id")


def stream_static_join(spark, sf_dir):
    dim = load(spark, sf_dir, "events").select("event_type").distinct().withColumn("label", F.upper("event_type"))
    return finish(with_dimension(_stream(spark, sf_dir), dim)).select("event_id", "label")


def stream_interval_join(spark, sf_dir):
    return finish(click_to_purchase(_stream(spark, sf_dir)))


def stream_windows(spark, sf_dir):
    return finish(stream_tuples(_stream(spark, sf_dir)))


def stream_counts(spark, sf_dir):
    return running_counts(spark, split_files(spark, sf_dir), ["event_type", "hour"])


def stream_warm_restart(spark, sf_dir):
    return warm_restart(spark, sf_dir)


_SEC = "CAST(floor(epoch(ts)) AS BIGINT)"
QUERIES = {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_session, stream_late, stream_dedup, stream_static_join, stream_interval_join, stream_windows, stream_counts, stream_warm_restart)}
_HALF = "SELECT min(ts) + (max(ts) - min(ts)) / 2 FROM events"
_WARM = ["event_type", "hour"]
_COUNTED = "SELECT event_type, CAST(hour(ts) AS VARCHAR) AS hour FROM events"
_FIRST, _LAST1 = sqlgen.rounds_sql(2, "sum", 3, sqlgen.start_sql("uniform", 2))
_AGAIN, _LAST2 = sqlgen.rounds_sql(2, "sum", 3, "SELECT n.field, n.value, coalesce(e.w1, 0.0) AS w1 FROM nodes n LEFT JOIN e USING (field, value)", name="b")
SQL = {
    "stream_session": f"""WITH d AS (SELECT event_type, user_id, epoch_us(ts) AS us, lag(epoch_us(ts)) OVER w AS before FROM events WINDOW w AS (PARTITION BY event_type, user_id ORDER BY ts)),
 g AS (SELECT *, sum(CASE WHEN before IS NULL OR us - before > 1800000000 THEN 1 ELSE 0 END) OVER (PARTITION BY event_type, user_id ORDER BY us) AS nth FROM d)
 SELECT min(us) // 1000000 AS start_s, (max(us) + 1800000000) // 1000000 AS end_s, event_type, user_id, count(*) AS n FROM g GROUP BY event_type, user_id, nth""",
    "stream_late": f"SELECT * FROM (SELECT {_SEC} // 21600 * 21600 AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2) WHERE (start_s + 21600) * 1000000 <= (SELECT epoch_us(max(ts)) // 1000 * 1000 FROM events) - 7200000000",
    "stream_warm_restart": f"""WITH e AS MATERIALIZED (SELECT field, value, round(w1, 15) AS w1 FROM (WITH {sqlgen.tuples_sql(_COUNTED + f' WHERE ts < ({_HALF})', _WARM)},
{_FIRST} SELECT * FROM {_LAST1})), {sqlgen.tuples_sql(_COUNTED, _WARM)},
{_AGAIN}, r AS (SELECT n.field, n.field_name, n.value, round(w1, 6) + 0.0 AS w1 FROM {_LAST2} JOIN nodes n USING (field, value))
SELECT * FROM (SELECT field_name, row_number() OVER (PARTITION BY field ORDER BY w1 DESC, value) AS rank, value, w1 AS weight, round(w1 * w1 / sum(w1 * w1) OVER (PARTITION BY field), 6) AS weight_share,
 round(abs(w1) / sum(abs(w1)) OVER (PARTITION BY field), 6) AS l1_share FROM r) WHERE rank <= 10""",
    "stream_tumbling": f"SELECT {_SEC} // 21600 * 21600 AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_sliding": f"SELECT s AS start_s, event_type, count(*) AS n FROM (SELECT event_type, unnest([{_SEC} // 10800 * 10800, {_SEC} // 10800 * 10800 - 10800]) AS s FROM events) GROUP BY 1, 2",
    "stream_dedup": "SELECT event_id, user_id FROM events",
    "stream_static_join": "SELECT event_id, upper(event_type) AS label FROM events",
    "stream_interval_join": "SELECT a.event_id AS click, b.event_id AS purchase, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
    "stream_windows": "SELECT e0, e1, e2, e3 FROM (SELECT event_type AS e0, lead(event_type, 1) OVER w AS e1, lead(event_type, 2) OVER w AS e2, lead(event_type, 3) OVER w AS e3 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE e3 IS NOT NULL",
    "stream_counts": "SELECT event_type, CAST(hour(ts) AS VARCHAR) AS hour, count(*) AS cnt FROM events GROUP BY 1, 2",
}
