"""Operators around the methods: what builds their inputs and reads their results. Each is a query with an SQL twin."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from catflow.functions.portable import hash_number, hash_number_sql
from catflow.oracle import weights_sql
from catflow.sources.tables import load, read_words, shared_dir, ship

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


class T:
    """The given tables by name, as attributes."""

    def __init__(self, spark, sf_dir):
        self._spark, self._dir = spark, sf_dir

    def __getattr__(self, name):
        return load(self._spark, self._dir, name)


def op(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = lambda spark, sf_dir: f(T(spark, sf_dir))
        if sql:
            SQL[f.__name__] = sql
        return f

    return register


def _path(t: T, label: str) -> str:
    import uuid

    return f"{shared_dir(t._spark)}/{label}-{uuid.uuid4().hex}"


def c(name: str):
    return F.col(name)


# ---------------------------------------------------------------- scans, sources, sinks


@op("SELECT l_returnflag, l_linestatus, l_quantity FROM lineitem")
def scan_parquet_pruned(t):
    return t.lineitem.select("l_returnflag", "l_linestatus", "l_quantity")


@op("SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 200000 AND o_orderstatus = 'F'")
def scan_pushdown(t):
    return t.orders.where((c("o_totalprice") > 200000) & (c("o_orderstatus") == "F")).select("o_orderkey", "o_totalprice")


@op("SELECT p_partkey, p_brand, p_size FROM part")
def scan_text_whitespace(t):
    path = _path(t, "words")
    t.part.select("p_partkey", "p_brand", "p_size").write.csv(path, sep=" ")
    return read_words(t._spark, path, "p_partkey long, p_brand string, p_size int")


@op("SELECT event_id, user_id, event_type, value FROM events")
def scan_json_lines(t):
    path = _path(t, "json")
    t.events.select("event_id", "user_id", "event_type", "value").write.json(path)
    return t._spark.read.schema("event_id long, user_id long, event_type string, value double").json(path)


@op("SELECT n_nationkey, n_name, n_regionkey FROM nation")
def scan_orc_roundtrip(t):
    path = _path(t, "orc")
    t.nation.select("n_nationkey", "n_name", "n_regionkey").write.orc(path)
    return t._spark.read.orc(path)


@op("SELECT event_id, user_id FROM events WHERE event_type = 'purchase'")
def scan_partition_pruned(t):
    path = _path(t, "parts")
    t.events.select("event_id", "user_id", "event_type").write.partitionBy("event_type").parquet(path)
    return t._spark.read.parquet(path).where(c("event_type") == "purchase").select("event_id", "user_id")


@op(f"SELECT o_orderkey AS id, CAST({hash_number_sql('o_orderkey', 1)} AS BIGINT) AS h FROM orders WHERE o_orderkey >= 1")
def source_range(t):
    """The portable hash of a range of keys of a given table, pushed down to the scan."""
    return t.orders.where(c("o_orderkey") >= 1).select(c("o_orderkey").alias("id"), hash_number(c("o_orderkey"), 1).alias("h"))


# ---------------------------------------------------------------- projections, filters, predicates


@op("SELECT l_orderkey, l_partkey AS part, CAST(l_quantity AS BIGINT) AS quantity, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem")
def project_derived(t):
    return t.lineitem.select("l_orderkey", c("l_partkey").alias("part"), c("l_quantity").cast("long").alias("quantity"), F.round(c("l_extendedprice") * (1 - c("l_discount")), 4).alias("net"))


@op("SELECT o_orderkey FROM orders WHERE (o_totalprice BETWEEN 100000 AND 150000 OR o_orderstatus IN ('O','P')) AND NOT o_orderpriority = '1-URGENT'")
def filter_compound(t):
    return t.orders.where((c("o_totalprice").between(100000, 150000) | c("o_orderstatus").isin("O", "P")) & ~(c("o_orderpriority") == "1-URGENT")).select("o_orderkey")


@op("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%' AND regexp_matches(p_type, '^[A-M]')")
def filter_pattern(t):
    return t.part.where(c("p_name").like("%a%") & c("p_type").rlike("^[A-M]")).select("p_partkey", "p_name")


@op("SELECT d.doc_id, coalesce(toxic, -1) AS toxic, quality IS NOT DISTINCT FROM toxic AS same FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE toxic IS NULL OR toxic = 1")
def filter_null_safe(t):
    return t.documents.select("doc_id").join(t.labels, "doc_id", "left").where(c("toxic").isNull() | (c("toxic") == 1)).select("doc_id", F.coalesce("toxic", F.lit(-1)).alias("toxic"), c("quality").eqNullSafe(c("toxic")).alias("same"))


@op("SELECT l_orderkey, CAST(floor(l_quantity / 10) AS BIGINT) AS bucket, CASE WHEN l_discount < 0.03 THEN 'low' WHEN l_discount < 0.07 THEN 'mid' ELSE 'high' END AS level FROM lineitem")
def bucketise(t):
    return t.lineitem.select("l_orderkey", F.floor(c("l_quantity") / 10).alias("bucket"), F.when(c("l_discount") < 0.03, "low").when(c("l_discount") < 0.07, "mid").otherwise("high").alias("level"))


@op("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS first_day FROM orders")
def date_fields(t):
    return t.orders.select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.date_trunc("month", "o_orderdate").cast("date").cast("string").alias("first_day"))


# ---------------------------------------------------------------- joins


@op("SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def join_inner_broadcast(t):
    place = t.nation.join(F.broadcast(t.region), c("n_regionkey") == c("r_regionkey"))  # 25 nations
    return t.customer.join(F.broadcast(place), c("c_nationkey") == c("n_nationkey")).select("c_custkey", "n_name", "r_name")


@op("SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_sort_merge(t):
    return t.lineitem.join(t.orders.hint("merge"), c("l_orderkey") == c("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@op("SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_shuffle_hash(t):
    return t.lineitem.join(t.part.hint("shuffle_hash"), c("l_partkey") == c("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@op("SELECT d.doc_id, quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def join_left(t):
    return t.documents.select("doc_id").join(t.labels, "doc_id", "left").select("doc_id", "quality")


@op("SELECT d.doc_id, l.toxic FROM labels l RIGHT JOIN documents d ON d.doc_id = l.doc_id")
def join_right(t):
    return t.labels.join(t.documents.select("doc_id"), "doc_id", "right").select("doc_id", "toxic")


@op("SELECT o_orderkey, k FROM orders FULL JOIN (SELECT DISTINCT l_orderkey AS k FROM lineitem) ON o_orderkey = k")
def join_full(t):
    return t.orders.select("o_orderkey").join(t.lineitem.select(c("l_orderkey").alias("k")).distinct(), c("o_orderkey") == c("k"), "full")


@op("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_semi(t):
    return t.orders.join(t.lineitem, c("l_orderkey") == c("o_orderkey"), "left_semi").select("o_orderkey")


@op("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(t):
    return t.orders.join(t.lineitem, c("l_orderkey") == c("o_orderkey"), "left_anti").select("o_orderkey")


@op("SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b")
def join_cross(t):
    return t.region.select(c("r_name").alias("a")).crossJoin(t.region.select(c("r_name").alias("b")))


@op("SELECT c_nationkey, count(*) AS n FROM customer JOIN supplier ON c_nationkey = s_nationkey AND c_acctbal < s_acctbal GROUP BY 1")
def join_theta(t):
    return t.customer.join(t.supplier, (c("c_nationkey") == c("s_nationkey")) & (c("c_acctbal") < c("s_acctbal"))).groupBy("c_nationkey").agg(F.count("*").alias("n"))


_SEC = "CAST(floor(epoch(ts)) AS BIGINT)"


def _events(t):
    return t.events.withColumn("s", F.unix_timestamp(c("ts").cast("timestamp")))


@op(f"WITH e AS (SELECT event_id, user_id, {_SEC} AS s FROM events) SELECT a.event_id AS a, b.event_id AS b FROM e a JOIN e b ON a.user_id = b.user_id AND b.s BETWEEN a.s AND a.s + 3600 AND a.event_id <> b.event_id")
def join_range(t):
    e = _events(t).select("event_id", "user_id", "s")
    left = e.select(c("event_id").alias("a"), "user_id", c("s").alias("sa"), F.explode(F.array(F.floor(c("s") / 3600), F.floor(c("s") / 3600) + 1)).alias("slot"))
    right = e.select(c("event_id").alias("b"), "user_id", c("s").alias("sb"), F.floor(c("s") / 3600).alias("slot"))
    return left.join(right, ["user_id", "slot"]).where((c("sb") >= c("sa")) & (c("sb") <= c("sa") + 3600) & (c("a") != c("b"))).select("a", "b")


@op(f"WITH e AS (SELECT *, {_SEC} AS s FROM events) SELECT p.event_id, (SELECT max(k.s) FROM e k WHERE k.event_type = 'click' AND k.user_id = p.user_id AND k.s < p.s) AS click_s FROM e p WHERE p.event_type = 'purchase'")
def join_asof(t):
    e = _events(t).where(c("event_type").isin("click", "purchase"))
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(Window.unboundedPreceding, -1)
    return e.select("event_id", "event_type", F.last(F.when(c("event_type") == "click", c("s")), ignorenulls=True).over(w).alias("click_s")).where(c("event_type") == "purchase").select("event_id", "click_s")


_SESSIONS = f"""WITH d AS (SELECT user_id, {_SEC} AS s, lag({_SEC}) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events),
 g AS (SELECT *, sum(CASE WHEN before IS NULL OR s - before > 1800 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY s ROWS UNBOUNDED PRECEDING) AS nth FROM d),
 v AS (SELECT user_id, min(s) AS lo, max(s) + 300 AS hi FROM g GROUP BY user_id, nth)"""


@op(_SESSIONS + " SELECT a.user_id AS a, a.lo AS a_start, b.user_id AS b, b.lo AS b_start FROM v a JOIN v b ON a.user_id < b.user_id AND a.lo < b.hi AND b.lo < a.hi")
def join_interval(t):
    """Sessions of two users that overlap (a session: events at most half an hour apart, and five minutes after)."""
    near = Window.partitionBy("user_id").orderBy("s", "event_id")
    parted = _events(t).withColumn("new", F.coalesce((c("s") - F.lag("s").over(near) > 1800).cast("int"), F.lit(1))).withColumn("nth", F.sum("new").over(near.rowsBetween(Window.unboundedPreceding, 0)))
    v = parted.groupBy("user_id", "nth").agg(F.min("s").alias("lo"), (F.max("s") + 300).alias("hi"))
    cut = lambda x: v.select(c("user_id").alias(x), c("lo").alias(f"{x}_start"), c("hi").alias(f"{x}_end"), F.explode(F.sequence(F.floor(c("lo") / 900), F.floor((c("hi") - 1) / 900))).alias("slot"))
    met = cut("a").join(cut("b"), "slot").where((c("a") < c("b")) & (c("a_start") < c("b_end")) & (c("b_start") < c("a_end")))
    # a pair meets in each quarter of an hour it shares; it is kept in the first one
    return met.where(c("slot") == F.floor(F.greatest("a_start", "b_start") / 900)).select("a", "a_start", "b", "b_start")


@op("WITH i AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT a.l_partkey AS a, b.l_partkey AS b, count(*) AS n FROM i a JOIN i b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY 1, 2")
def join_self_pairs(t):
    i = t.lineitem.select("l_orderkey", "l_partkey").distinct()
    return i.select("l_orderkey", c("l_partkey").alias("a")).join(i.select("l_orderkey", c("l_partkey").alias("b")), "l_orderkey").where("a < b").groupBy("a", "b").agg(F.count("*").alias("n"))


@op("SELECT event_type, label, count(*) AS n FROM events JOIN (SELECT DISTINCT event_type, upper(event_type) AS label FROM events) USING (event_type) GROUP BY 1, 2")
def join_skew_salted(t, salts: int = 8):
    dim = t.events.select("event_type").distinct().select("event_type", F.upper("event_type").alias("label"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    facts = t.events.select("event_type", F.pmod("event_id", F.lit(salts)).cast("int").alias("salt"))
    return facts.join(dim.hint("merge"), ["event_type", "salt"]).groupBy("event_type", "label").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- aggregations


@op("SELECT l_returnflag, round(sum(l_quantity), 2) AS total, round(avg(l_extendedprice), 4) AS mean, min(l_discount) AS low, max(l_tax) AS high, count(*) AS n, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem GROUP BY 1")
def agg_basic(t):
    return t.lineitem.groupBy("l_returnflag").agg(F.round(F.sum("l_quantity"), 2).alias("total"), F.round(F.avg("l_extendedprice"), 4).alias("mean"), F.min("l_discount").alias("low"), F.max("l_tax").alias("high"), F.count("*").alias("n"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"))


@op("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def agg_distinct(t):
    return t.lineitem.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@op()
def agg_approx_distinct(t):
    return t.lineitem.groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"))


@op("SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS done, round(coalesce(sum(CASE WHEN o_orderstatus = 'O' THEN o_totalprice END), 0), 2) AS open_value FROM orders GROUP BY 1")
def agg_conditional(t):
    return t.orders.groupBy("o_orderpriority").agg(F.count_if(c("o_orderstatus") == "F").alias("done"), F.round(F.coalesce(F.sum(F.when(c("o_orderstatus") == "O", c("o_totalprice"))), F.lit(0.0)), 2).alias("open_value"))


@op("SELECT user_id, arg_max(event_id, (value, event_id)) AS top_event FROM events GROUP BY 1")
def agg_arg_max(t):
    return t.events.groupBy("user_id").agg(F.max_by("event_id", F.struct("value", "event_id")).alias("top_event"))


@op("SELECT user_id, array_to_string(list_sort(list_distinct(list(event_type))), ',') AS types FROM events GROUP BY 1")
def agg_collect(t):
    return t.events.groupBy("user_id").agg(F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("types"))


@op("SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 500")
def agg_having(t):
    return t.lineitem.groupBy("l_suppkey").agg(F.count("*").alias("n")).where("n > 500")


@op("SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY 1")
def agg_percentile(t):
    return t.orders.groupBy("o_orderstatus").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90"))


@op("SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_samp(l_quantity, l_extendedprice), 2) AS cov FROM lineitem GROUP BY 1")
def agg_corr(t):
    return t.lineitem.groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_samp("l_quantity", "l_extendedprice"), 2).alias("cov"))


@op("SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())")
def agg_grouping_sets(t):
    return t.part.groupingSets([("p_brand",), ("p_type",), ()], "p_brand", "p_type").agg(F.count("*").alias("n"))


@op("SELECT p_brand, p_type, p_size, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type, p_size)")
def agg_cube(t):
    return t.part.cube("p_brand", "p_type", "p_size").agg(F.count("*").alias("n"))


@op("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(t):
    return t.customer.join(t.nation, c("c_nationkey") == c("n_nationkey")).join(t.region, c("n_regionkey") == c("r_regionkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@op("SELECT hour(ts) AS h, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def agg_pivot(t):
    return t.events.groupBy(F.hour("ts").cast("long").alias("h")).pivot("event_type", ["click", "purchase"]).agg(F.count("event_id")).na.fill(0, ["click", "purchase"])


@op("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
def agg_two_phase(t, salts: int = 16):
    part = t.events.groupBy("event_type", F.pmod("event_id", F.lit(salts)).alias("salt")).agg(F.count("*").alias("n"), F.sum("value").alias("v"))
    return part.groupBy("event_type").agg(F.sum("n").alias("n"), F.round(F.sum("v"), 4).alias("total"))


@op("""WITH n AS (SELECT p_brand AS a, p_type AS b, count(*)::DOUBLE AS o FROM part GROUP BY 1, 2),
m AS (SELECT *, sum(o) OVER (PARTITION BY a) AS ra, sum(o) OVER (PARTITION BY b) AS rb, sum(o) OVER () AS total FROM n)
SELECT a, b, CAST(o AS BIGINT) AS n, round(o * total / (ra * rb), 6) AS lift, round(pow(o - ra * rb / total, 2) / (ra * rb / total), 6) AS chi2, round(o / total * ln(o * total / (ra * rb)), 6) AS mutual FROM m""")
def contingency(t):
    n = t.part.groupBy(c("p_brand").alias("a"), c("p_type").alias("b")).agg(F.count("*").cast("double").alias("o"))
    m = n.select("*", F.sum("o").over(Window.partitionBy("a")).alias("ra"), F.sum("o").over(Window.partitionBy("b")).alias("rb"), F.sum("o").over(Window.partitionBy()).alias("total"))
    e = c("ra") * c("rb") / c("total")
    return m.select("a", "b", c("o").cast("long").alias("n"), F.round(c("o") * c("total") / (c("ra") * c("rb")), 6).alias("lift"), F.round(F.pow(c("o") - e, 2) / e, 6).alias("chi2"), F.round(c("o") / c("total") * F.ln(c("o") * c("total") / (c("ra") * c("rb"))), 6).alias("mutual"))


# ---------------------------------------------------------------- windows


def _cn():
    return Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"))


def _ck():
    return Window.partitionBy("c_nationkey").orderBy("c_custkey")


def _ev():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")



@op("SELECT c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS rn, rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC) AS rk, dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC) AS dr FROM customer")
def win_rank(t):
    return t.customer.select("c_custkey", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")).cast("long").alias("rn"), F.rank().over(_cn()).cast("long").alias("rk"), F.dense_rank().over(_cn()).cast("long").alias("dr"))


@op("SELECT c_custkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER w AS quarter FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey)")
def win_dist(t):
    return t.customer.select("c_custkey", F.round(F.percent_rank().over(_ck()), 6).alias("pr"), F.round(F.cume_dist().over(_ck()), 6).alias("cd"), F.ntile(4).over(_ck()).cast("long").alias("quarter"))


@op("SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_lead(t):
    return t.events.select("event_id", F.lag("event_type").over(_ev()).alias("before"), F.lead("event_type").over(_ev()).alias("after"))


@op("SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(t):
    w = _ev().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t.events.select("event_id", F.first("event_id").over(w).alias("first"), F.last("event_id").over(w).alias("last"), F.nth_value("event_id", 2).over(w).alias("second"))


@op("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS running FROM orders")
def win_running(t):
    return t.orders.select("o_orderkey", F.round(F.sum("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"))


@op("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 6) AS moving FROM events")
def win_moving(t):
    return t.events.select("event_id", F.round(F.avg("value").over(_ev().rowsBetween(-3, 3)), 6).alias("moving"))


@op(f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY {_SEC} RANGE BETWEEN 7200 PRECEDING AND CURRENT ROW) AS recent FROM events")
def win_range(t):
    return _events(t).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-7200, 0)).alias("recent"))


@op("SELECT p_brand, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM part GROUP BY 1")
def win_share(t):
    n = t.part.groupBy("p_brand").agg(F.count("*").alias("n"))
    return n.select("p_brand", "n", F.round(c("n") / F.sum("n").over(Window.partitionBy()), 6).alias("share"))


@op("SELECT max(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY text")
def win_dedup(t):
    key = F.sha2(F.coalesce("text", F.lit("")), 256)
    w = Window.partitionBy("key")
    d = t.documents.select("doc_id", key.alias("key"))
    return d.select("doc_id", F.row_number().over(w.orderBy(F.desc("doc_id"))).alias("r"), F.count("*").over(w).alias("copies")).where("r = 1").select("doc_id", "copies")


@op(f"WITH g AS (SELECT event_id, user_id, ts, CASE WHEN {_SEC} - lag({_SEC}) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= 1800 THEN 0 ELSE 1 END AS fresh FROM events) SELECT event_id, CAST(sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS session FROM g")
def win_sessionise(t):
    g = _events(t).select("event_id", "user_id", "ts", F.when(c("s") - F.lag("s").over(_ev()) <= 1800, 0).otherwise(1).alias("fresh"))
    return g.select("event_id", F.sum("fresh").over(_ev()).alias("session"))


# ---------------------------------------------------------------- sort, limit, top-k


@op("SELECT l_orderkey, l_partkey, l_suppkey, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_partkey, l_suppkey")
def sort_total(t):
    return t.lineitem.select("l_orderkey", "l_partkey", "l_suppkey", "l_extendedprice").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_partkey", "l_suppkey")


@op("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 40")
def limit_offset(t):
    return t.orders.select("o_orderkey").orderBy("o_orderkey").offset(40).limit(20)


@op("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_global(t):
    return t.orders.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@op("SELECT * FROM (SELECT l_suppkey, l_orderkey, l_partkey, l_extendedprice, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_partkey) AS r FROM lineitem) WHERE r <= 3")
def topk_group(t):
    w = Window.partitionBy("l_suppkey").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_partkey")
    return t.lineitem.select("l_suppkey", "l_orderkey", "l_partkey", "l_extendedprice", F.row_number().over(w).cast("long").alias("r")).where("r <= 3")


# ---------------------------------------------------------------- set operations

_CS = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"


def _keys(t):
    return t.customer.where("c_nationkey < 20").select(c("c_nationkey").alias("k")), t.supplier.where("s_nationkey > 5").select(c("s_nationkey").alias("k"))


_A, _B = _CS[0] + " WHERE c_nationkey < 20", _CS[1] + " WHERE s_nationkey > 5"


@op("SELECT c_nationkey AS k, c_mktsegment AS segment FROM customer UNION ALL SELECT s_nationkey, NULL FROM supplier")
def set_union_all(t):
    return t.customer.select(c("c_nationkey").alias("k"), c("c_mktsegment").alias("segment")).unionByName(t.supplier.select(c("s_nationkey").alias("k")), allowMissingColumns=True)


@op(f"{_A} UNION {_B}")
def set_union(t):
    a, b = _keys(t)
    return a.union(b).distinct()


@op(f"{_A} INTERSECT {_B}")
def set_intersect(t):
    a, b = _keys(t)
    return a.intersect(b)


@op(f"{_A} EXCEPT {_B}")
def set_except(t):
    a, b = _keys(t)
    return a.subtract(b)


@op("SELECT l_orderkey AS k FROM lineitem INTERSECT ALL SELECT o_orderkey AS k FROM orders")
def set_intersect_all(t):
    return t.lineitem.select(c("l_orderkey").alias("k")).intersectAll(t.orders.select(c("o_orderkey").alias("k")))


@op("SELECT l_orderkey AS k FROM lineitem EXCEPT ALL SELECT o_orderkey AS k FROM orders")
def set_except_all(t):
    return t.lineitem.select(c("l_orderkey").alias("k")).exceptAll(t.orders.select(c("o_orderkey").alias("k")))


@op("SELECT DISTINCT l_returnflag, l_linestatus, l_linenumber FROM lineitem")
def set_dropdup(t):
    return t.lineitem.select("l_returnflag", "l_linestatus", "l_linenumber").dropDuplicates(["l_returnflag", "l_linestatus", "l_linenumber"])


# ---------------------------------------------------------------- scalar functions


@op("SELECT p_partkey, upper(p_brand) AS up, trim(p_name) AS trimmed, substr(p_type, 2, 3) AS part, length(p_name) AS len, concat_ws('/', p_brand, p_type) AS both, translate(p_type, 'AEIOU', 'aeiou') AS low, reverse(p_brand) AS rev FROM part")
def str_basic(t):
    return t.part.select("p_partkey", F.upper("p_brand").alias("up"), F.trim("p_name").alias("trimmed"), F.substring("p_type", 2, 3).alias("part"), F.length("p_name").cast("long").alias("len"), F.concat_ws("/", "p_brand", "p_type").alias("both"), F.translate("p_type", "AEIOU", "aeiou").alias("low"), F.reverse("p_brand").alias("rev"))


@op(r"SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_replace(url, '[?#].*$', '') AS plain FROM pages")
def str_regex(t):
    return t.pages.select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.regexp_replace("url", "[?#].*$", "").alias("plain"))


@op("SELECT p_partkey, split_part(p_name, ' ', 1) AS first, len(string_split(p_name, ' ')) AS words FROM part")
def str_split(t):
    return t.part.select("p_partkey", F.split("p_name", " ")[0].alias("first"), F.size(F.split("p_name", " ")).cast("long").alias("words"))


@op("SELECT p_partkey, levenshtein(p_name, p_type) AS d, CAST(levenshtein(lower(p_name), lower(p_brand)) AS BIGINT) AS e FROM part")
def str_distance(t):
    """Edit distances of each part's name from its type and brand."""
    return t.part.select("p_partkey", F.levenshtein("p_name", "p_type").cast("long").alias("d"), F.levenshtein(F.lower("p_name"), F.lower("p_brand")).cast("long").alias("e"))


@op("SELECT o_orderkey, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH AS DATE) AS VARCHAR) AS next_month, CAST(last_day(CAST(o_orderdate AS DATE)) AS VARCHAR) AS month_end, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 10 DAY AS DATE) AS VARCHAR) AS later FROM orders")
def date_math(t):
    d = c("o_orderdate").cast("date")
    return t.orders.select("o_orderkey", F.datediff(d, F.lit("1990-01-01").cast("date")).cast("long").alias("days"), F.add_months(d, 1).cast("string").alias("next_month"), F.last_day(d).cast("string").alias("month_end"), (d + F.expr("INTERVAL 10 DAYS")).cast("date").cast("string").alias("later"))


@op("SELECT l_orderkey, l_partkey, round(pow(l_quantity, 2), 4) AS sq, sign(l_discount - 0.05) AS sgn, round(sqrt(l_extendedprice), 6) AS root, round(ln(l_quantity + 1), 6) AS lg, round(exp(l_tax), 6) AS e, ((l_orderkey % 7) - 3 + 5) % 5 AS md, greatest(l_discount, l_tax) AS hi, least(l_discount, l_tax) AS lo FROM lineitem")
def math_fn(t):
    return t.lineitem.select("l_orderkey", "l_partkey", F.round(F.pow("l_quantity", F.lit(2)), 4).alias("sq"), F.signum(c("l_discount") - 0.05).cast("tinyint").alias("sgn"), F.round(F.sqrt("l_extendedprice"), 6).alias("root"), F.round(F.ln(c("l_quantity") + 1), 6).alias("lg"), F.round(F.exp("l_tax"), 6).alias("e"), F.pmod((c("l_orderkey") % 7) - 3, F.lit(5)).alias("md"), F.greatest("l_discount", "l_tax").alias("hi"), F.least("l_discount", "l_tax").alias("lo"))


_BASKET = "WITH b AS (SELECT l_orderkey, list_sort(list(DISTINCT l_partkey)) AS parts FROM lineitem GROUP BY 1)"


def _baskets(t):
    return t.lineitem.groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("parts"))


@op(_BASKET + " SELECT l_orderkey, len(parts) AS n, list_contains(parts, 100) AS has100, array_to_string(parts[1:3], ',') AS head FROM b")
def array_basic(t):
    return _baskets(t).select("l_orderkey", F.size("parts").cast("long").alias("n"), F.array_contains("parts", 100).alias("has100"), F.array_join(F.slice("parts", 1, 3), ",").alias("head"))


@op(_BASKET + " SELECT x.l_orderkey, len(list_intersect(x.parts, y.parts)) AS common, len(list_distinct(list_concat(x.parts, y.parts))) AS either, len(list_filter(x.parts, lambda p: NOT list_contains(y.parts, p))) AS only_first, round(len(list_intersect(x.parts, y.parts)) / len(list_distinct(list_concat(x.parts, y.parts))), 6) AS jaccard FROM b x JOIN b y ON x.l_orderkey + 1 = y.l_orderkey")
def array_sets(t):
    b = _baskets(t)
    y = b.select((c("l_orderkey") - 1).alias("l_orderkey"), c("parts").alias("other"))
    common, either = F.size(F.array_intersect("parts", "other")), F.size(F.array_union("parts", "other"))
    return b.join(y, "l_orderkey").select("l_orderkey", common.cast("long").alias("common"), either.cast("long").alias("either"), F.size(F.array_except("parts", "other")).cast("long").alias("only_first"), F.round(common / either, 6).alias("jaccard"))


@op("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 6) AS sq, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")
def array_higher(t):
    return t.embeddings.select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x), F.lit(0.0), lambda s, x: s + x), 6).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@op(_BASKET + " SELECT l_orderkey, unnest(parts) AS part, generate_subscripts(parts, 1) - 1 AS pos FROM b")
def array_explode(t):
    return _baskets(t).select("l_orderkey", F.posexplode("parts").alias("pos", "part")).select("l_orderkey", "part", c("pos").cast("long").alias("pos"))


@op("SELECT event_id, event_type AS k, value AS v, 2 AS n FROM events")
def map_fn(t):
    m = F.map_from_arrays(F.array(c("event_type"), F.lit("~")), F.array(c("value"), F.lit(0.0)))
    return t.events.select("event_id", m.alias("m")).select("event_id", F.array_min(F.map_keys("m")).alias("k"), c("m")[F.array_min(F.map_keys("m"))].alias("v"), F.size("m").alias("n"))


@op("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, '{\"k\":' || json_extract_string(props, '$.k') || '}' AS back FROM events")
def json_fn(t):
    e = t.events.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long").alias("j"))
    return e.select("event_id", "k", F.to_json("j").alias("back"))


@op("SELECT o_orderkey, o_orderstatus AS s, o_totalprice AS p FROM orders")
def struct_fn(t):
    return t.orders.select("o_orderkey", F.struct(c("o_orderstatus").alias("s"), c("o_totalprice").alias("p")).alias("x")).select("o_orderkey", "x.s", "x.p")


@op("SELECT d.doc_id, coalesce(quality, 9) AS q, nullif(toxic, 0) AS t, CASE WHEN toxic IS NOT NULL THEN 'yes' ELSE 'no' END AS has FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def null_fn(t):
    return t.documents.select("doc_id").join(t.labels, "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(9)).alias("q"), F.nullif("toxic", F.lit(0)).alias("t"), F.nvl2("toxic", F.lit("yes"), F.lit("no")).alias("has"))


@op("SELECT o_orderkey, o_totalprice - 200000 AS x, round(sign(o_totalprice - 200000) * pow(abs(o_totalprice - 200000), 1.0/3), 6) + 0.0 AS root FROM orders")
def signed_root(t):
    from catflow.functions.portable import signed_root as root

    return t.orders.select("o_orderkey", (c("o_totalprice") - 200000).alias("x"), (F.round(root(c("o_totalprice") - 200000, 3), 6) + F.lit(0.0)).alias("root"))


# ---------------------------------------------------------------- vectors and text


@op("""WITH v AS (SELECT vec_id, embedding::DOUBLE[64] AS e FROM embeddings), s AS (
SELECT a.vec_id AS q, b.vec_id AS id, round(array_cosine_similarity(a.e, b.e), 6) AS sim FROM v a JOIN v b ON a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id)
SELECT q, id, sim FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY sim DESC, id) AS r FROM s) WHERE r <= 5""")
def vec_cosine_topk(t):
    """Exact top-5 of the rows whose id is divisible by 100: some thousands of them at a time are broadcast, and the
    table is scanned once for those."""
    v = t.embeddings.select("vec_id", c("embedding").cast("array<double>").alias("e"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    asked = v.where("vec_id % 100 = 0").select(c("vec_id").alias("q"), c("e").alias("qe"))
    blocks, found = max(1, -(-asked.count() // 4096)), []
    for i in range(blocks):
        some = F.broadcast(asked.where(F.pmod(F.xxhash64("q"), F.lit(blocks)) == i))
        s = v.join(some, c("q") != c("vec_id")).select("q", c("vec_id").alias("id"), F.round(dot("e", "qe") / F.sqrt(dot("e", "e") * dot("qe", "qe")), 6).alias("sim"))
        found.append(s.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("sim"), "id"))).where("r <= 5").select("q", "id", "sim"))
    return reduce(DataFrame.unionByName, found)


@op(r"WITH w AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM documents), f AS (SELECT word, count(*) AS df FROM w GROUP BY 1) SELECT word, df FROM f WHERE df BETWEEN 5 AND 400")
def text_tokens(t):
    w = t.documents.select("doc_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)")))).alias("word"))
    return w.groupBy("word").agg(F.count("*").alias("df")).where(c("df").between(5, 400))


@op("WITH l AS (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) SELECT md5(line) AS line, count(*) AS docs FROM l WHERE line <> '' GROUP BY 1 HAVING count(*) > 1")
def text_lines_dup(t):
    lines = t.documents.select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).where("line <> ''")
    return lines.groupBy(F.md5("line").alias("line")).agg(F.count("*").alias("docs")).where("docs > 1")


@op("SELECT lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, max(n_chars) AS longest FROM documents GROUP BY 1")
def text_lang_stats(t):
    return t.documents.groupBy("lang").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"), F.max("n_chars").alias("longest"))


# ---------------------------------------------------------------- SQL and UDF surface


def _view(t, text, **args):
    from catflow.sources.tables import TABLES

    return t._spark.sql(text, **{x: getattr(t, x) for x in TABLES if "{" + x + "}" in text}, **args)


def sql_op(text: str, oracle: str | None = None):
    """A query that is SQL in both engines."""

    def register(f):
        QUERIES[f.__name__] = lambda spark, sf_dir: _view(T(spark, sf_dir), text)
        plain = oracle or text
        for x in ("orders", "customer", "events", "lineitem"):
            plain = plain.replace("{" + x + "}", x)
        SQL[f.__name__] = plain
        return f

    return register


@sql_op("WITH big AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey), top AS (SELECT * FROM big WHERE n > 12) SELECT o_custkey, n FROM top")
def sql_cte(): ...


@sql_op("SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM {orders})")
def sql_scalar_subquery(): ...


@sql_op("SELECT c_custkey, (SELECT count(*) FROM {orders} WHERE o_custkey = c_custkey) AS n FROM {customer}")
def sql_correlated(): ...


@sql_op("SELECT o_orderkey FROM {orders} o WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o.o_orderkey AND l_quantity > 45) AND o_custkey NOT IN (SELECT c_custkey FROM {customer} WHERE c_acctbal < 0)")
def sql_exists_in(): ...


@sql_op("SELECT event_id, w FROM {events} LATERAL VIEW explode(array(event_type, upper(event_type))) x AS w", "SELECT event_id, unnest([event_type, upper(event_type)]) AS w FROM events")
def sql_lateral(): ...


@op("SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 300000 AND o_orderstatus = 'O'")
def sql_params(t):
    t.orders.createOrReplaceTempView("catflow_orders")
    return t._spark.sql("SELECT o_orderkey, o_totalprice FROM catflow_orders WHERE o_totalprice > :least AND o_orderstatus = :status", args={"least": 300000, "status": "O"})


@op("SELECT o_orderkey, round(sign(o_totalprice - 150000) * pow(abs(o_totalprice - 150000), 1.0/3), 6) + 0.0 AS root FROM orders")
def udf_scalar_pandas(t):
    ship(t._spark)

    @F.pandas_udf("double")
    def root(x: pd.Series) -> pd.Series:
        import numpy as np

        return np.sign(x) * np.abs(x) ** (1 / 3)

    return t.orders.select("o_orderkey", (F.round(root(c("o_totalprice") - 150000), 6) + F.lit(0.0)).alias("root"))


@op("SELECT p_brand, round(count(*) FILTER (p_size > 25) / count(*), 6) AS share FROM part GROUP BY 1")
def udaf_pandas(t):
    ship(t._spark)

    @F.pandas_udf("double")
    def share(x: pd.Series) -> float:
        return float((x > 25).mean())

    return t.part.groupBy("p_brand").agg(F.round(share("p_size"), 6).alias("share"))


@op("SELECT p_partkey, p_brand, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS place FROM part")
def udf_grouped_map(t):
    ship(t._spark)

    def place(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["p_retailprice", "p_partkey"], ascending=[False, True])
        return pdf.assign(place=range(1, len(pdf) + 1))[["p_partkey", "p_brand", "place"]]

    return t.part.select("p_partkey", "p_brand", "p_retailprice").groupBy("p_brand").applyInPandas(place, "p_partkey long, p_brand string, place long")


@op(weights_sql("SELECT * FROM part", ["p_brand", "p_type", "p_size"], "absmax", 1))
def udf_map_arrow(t):
    """One pass of the propagation kernel from uniform weights."""
    from catflow.operators.combiners import Combiner
    from catflow.operators.encode import encode
    from catflow.operators.initial import init_uniform
    from catflow.operators.propagate import Spec
    from catflow.operators.readout import named
    from catflow.plans.kernel import run_kernel

    enc = encode(t.part, ["p_brand", "p_type", "p_size"])
    w = run_kernel(enc, init_uniform(enc), Spec(Combiner.absmax()), 1)
    return named(enc, w).select("field_name", "value", c("w1").alias("weight"))


@op("SELECT p_type AS value, count(*)::DOUBLE AS weight FROM part GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 3")
def udtf_top_nodes(t, q: int = 3):
    """A Python table function over value and weight arguments: the q heaviest."""
    ship(t._spark)

    @F.udtf(returnType="value string, weight double")
    class TopNodes:
        def __init__(self):
            self.best = []

        def eval(self, row, q):
            self.best.append((-row["weight"], row["value"]))
            self.best.sort()
            del self.best[q:]

        def terminate(self):
            for w, v in self.best:
                yield v, -w

    t._spark.udtf.register("top_nodes", TopNodes)
    t.part.groupBy(c("p_type").alias("value")).agg(F.count("*").cast("double").alias("weight")).createOrReplaceTempView("catflow_weights")
    return t._spark.sql(f"SELECT * FROM top_nodes(TABLE(catflow_weights) WITH SINGLE PARTITION, {q})")


