"""The experiments' tables on the given data, and the experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from catflow import measures, planted
from catflow.operators.basins import basin_measure, basin_similarity, discover_basins
from catflow.operators.combiners import Combiner
from catflow.operators.encode import Encoded, encode
from catflow.operators.initial import init_many, init_over, init_random, init_uniform
from catflow.operators.propagate import Spec, canonical_sign, run
from catflow.operators.readout import ends, named, plot_frame, top_nodes
from catflow.operators.sequence import sliding_tuples
from catflow.operators.sets import incidence, run_sets, start_sets, token_sets
from catflow.sources.tables import load, settle, sql

#: Base tables as SQL that both engines read ({name}: a given table).
PARTS = "SELECT p_brand, p_type, CAST(p_size AS STRING) AS p_size FROM {part}"
PARTS_FIELDS = ["p_brand", "p_type", "p_size"]
_TRADE = """SELECT cn.n_name AS cust_nation, sn.n_name AS supp_nation, p_brand, CAST(year(o_orderdate) AS STRING) AS year
 FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {nation} cn ON c_nationkey = cn.n_nationkey
 JOIN {supplier} ON l_suppkey = s_suppkey JOIN {nation} sn ON s_nationkey = sn.n_nationkey JOIN {part} ON l_partkey = p_partkey
 WHERE cn.n_regionkey = sn.n_regionkey"""
TWO = _TRADE + " AND cn.n_regionkey IN (0, 1)"
FIVE = _TRADE
TWO_FIELDS = ["cust_nation", "supp_nation", "p_brand", "year"]
HOURS = """SELECT event_type, CAST(hour AS STRING) AS hour, CAST(next_hour AS STRING) AS next_hour FROM (
 SELECT event_type, hour(ts) AS hour, lead(hour(ts)) OVER (ORDER BY ts, event_id) AS next_hour FROM {events}) WHERE next_hour IS NOT NULL"""
HOURS_FIELDS = ["event_type", "hour", "next_hour"]
PEOPLE = """SELECT CAST(c_custkey AS STRING) AS person, CAST(l_suppkey AS STRING) AS other_person, p_brand, CAST(year(o_orderdate) AS STRING) AS year
 FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {part} ON l_partkey = p_partkey"""
SALES = """SELECT p_brand, p_name, s_name, c_mktsegment, CAST(month(o_orderdate) AS STRING) AS month
 FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {supplier} ON l_suppkey = s_suppkey JOIN {part} ON l_partkey = p_partkey"""
DOC_FIELDS = "SELECT lang, source, CAST(quality AS STRING) AS quality, CAST(toxic AS STRING) AS toxic FROM {documents} d JOIN {labels} l ON d.doc_id = l.doc_id"
PAGE_FIELDS = r"SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(url, '^https?://[^/]+/([^/?#]+)', 1) AS path_lang, regexp_extract(html, 'lang=.([a-z]+)', 1) AS html_lang FROM {pages}"
SIX = "SELECT a, b, c FROM (VALUES ('A','W','1'),('A','X','1'),('B','W','2'),('B','X','2'),('C','Y','3'),('C','Z','3')) AS v(a, b, c)"
#: Few enough nodes to try every split, of every lineitem row.
FLAGS = "SELECT l_returnflag AS flag, l_linestatus AS status, CAST(year(l_shipdate) AS STRING) AS year FROM {lineitem}"
FLAGS_FIELDS = ["flag", "status", "year"]

RULES = {"product": Combiner.product(), "sum": Combiner.sum(), "power3": Combiner.power(3), "power5": Combiner.power(5), "absmax": Combiner.absmax()}


def encoded(spark: SparkSession, sf_dir: str, text: str, fields: list[str], **options) -> Encoded:
    return encode(sql(spark, sf_dir, text), fields, **options)


def two_communities(spark, sf_dir, **options) -> Encoded:
    return encoded(spark, sf_dir, TWO, TWO_FIELDS, **options)


def region_truth(spark, sf_dir) -> DataFrame:
    """Nations of the two trade fields with their region as group."""
    n = load(spark, sf_dir, "nation")
    return n.select(F.explode(F.array(F.lit(0), F.lit(1))).alias("field"), F.col("n_name").alias("value"), F.col("n_regionkey").cast("string").alias("grp"))


def w01_six_tuples(spark, rule: str = "absmax", rounds: int = 2) -> DataFrame:
    enc = encode(spark.sql(SIX), ["a", "b", "c"])
    return top_nodes(enc, run(enc, init_uniform(enc), Spec(RULES[rule]), rounds).weights, 9)


def w02_planted_cluster(spark, sf_dir, extra: int = 200, rule: str = "absmax", rounds: int = 10, seed: int = 1) -> list[float]:
    """Purity after each round."""
    enc = encode(planted.planted_one(spark, sf_dir, extra), ["f0", "f1", "f2"])
    truth = planted.truth(spark, {"A": range(10)})
    found = run(enc, init_random(enc, seed), Spec(RULES[rule]), rounds, trace=True)
    return measures.purity_series(enc, found.history, truth)


def w03_two_clusters(spark, sf_dir, extra: int = 200, rule: str = "absmax", rounds: int = 20, seed: int = 1, ortho: str = "global", every: int = 5) -> list[float]:
    """Separation in the first non-principal basin, every few rounds."""
    enc = encode(planted.planted_two(spark, sf_dir, extra), ["f0", "f1", "f2"])
    truth = planted.truth(spark, {"A": range(10), "B": range(10, 20)})
    found = run(enc, init_random(enc, seed, m=2), Spec(RULES[rule], m=2, ortho=ortho), rounds, trace=True)
    return measures.separation_series(enc, found.history[::every], truth)


def w04_redundant_columns(spark, sf_dir, columns_: int = 2, extra: int = 200, rule: str = "absmax", rounds: int = 10, seed: int = 1) -> float:
    enc = encode(planted.planted_one(spark, sf_dir, extra, columns_), [f"f{i}" for i in range(3 + columns_)])
    truth = planted.truth(spark, {"A": range(10)})
    return measures.purity(enc, run(enc, init_random(enc, seed), Spec(RULES[rule]), rounds).weights, truth)


def w04_random_columns(spark, sf_dir, columns_: int = 2, extra: int = 100, rule: str = "absmax", rounds: int = 10, starts: int = 10, table: int = 0) -> list[float]:
    """Purity of the planted cluster beside columns of random attributes, for each of some starts that run at once."""
    enc = encode(planted.planted_random(spark, sf_dir, extra, columns_, table), [f"f{i}" for i in range(3 + columns_)])
    w = run(enc, init_many(enc, [1 + 17 * s for s in range(starts)]), Spec(RULES[rule]), rounds).weights
    return measures.starts_purity(enc, w, planted.truth(spark, {"A": range(10)}), starts)


def w05_rule_comparison(spark, rule: str, rounds: int = 12, seed: int = 1, q: int = 20, width: int = 40, enc: Encoded | None = None) -> list[float]:
    """Share of the larger set's nodes among the q heaviest of their fields, after each round (q / width at best)."""
    enc = enc or encode(planted.two_sets(spark, width=width), ["f0", "f1", "f2"])
    truth = planted.truth(spark, {"B": range(width, 2 * width)})
    combiner = Combiner.power(2, allow_even=True) if rule == "power2" else RULES[rule]
    found = run(enc, init_random(enc, seed), Spec(combiner), rounds, trace=True)
    return [s * width / q for s in measures.purity_series(enc, found.history, truth, q)]


def w08_region_split(spark, sf_dir, rule: str = "absmax", rounds: int = 30, seed: int = 1, m: int = 2, ortho: str = "field") -> DataFrame:
    """field_name, value, region, side in basin 2."""
    enc = two_communities(spark, sf_dir)
    w = canonical_sign(run(enc, init_random(enc, seed, m=m), Spec(RULES[rule], m=m, ortho=ortho), rounds).weights)
    side = named(enc, w).where("field < 2").select("field", "field_name", "value", F.signum(F.round("w2", 6)).cast("int").alias("side"))
    return side.join(F.broadcast(region_truth(spark, sf_dir)), ["field", "value"]).select("field_name", "value", F.col("grp").alias("region"), "side")


def w09_over_nation(spark, sf_dir, nation: str, rounds: int = 5) -> DataFrame:
    enc = two_communities(spark, sf_dir)
    return top_nodes(enc, run(enc, init_over(enc, "cust_nation", nation), Spec(Combiner.product()), rounds).weights, 10)


def with_next_hour(spark, sf_dir, **columns_) -> DataFrame:
    """Columns of each event, its hour and that of the next one, by the windows of the global sequence."""
    names = [*columns_, "hour"]
    item = F.concat_ws("\t", *[F.coalesce(x.cast("string"), F.lit("")) for x in columns_.values()], F.hour("ts").cast("string"))
    pairs = sliding_tuples(load(spark, sf_dir, "events").select("ts", "event_id", item.alias("item")), ["ts", "event_id"], "item", 2)
    this, after = F.split("e0", "\t"), F.split("e1", "\t")
    return pairs.select(*[this[i].alias(n) for i, n in enumerate(names)], after[len(names) - 1].alias("next_hour"))


def w10_over_hour(spark, sf_dir, hour: str = "12", rounds: int = 5, norm: str = "l2") -> DataFrame:
    enc = encode(with_next_hour(spark, sf_dir, event_type=F.col("event_type")), HOURS_FIELDS)
    return top_nodes(enc, run(enc, init_over(enc, "hour", hour), Spec(Combiner.product(), norm=norm), rounds).weights, 6)


def w11_visits(spark, sf_dir, rounds: int = 10) -> DataFrame:
    rows = with_next_hour(spark, sf_dir, user_id=F.col("user_id"), k=F.get_json_object("props", "$.k"))
    enc = encode(rows, ["user_id", "k", "hour", "next_hour"])
    return top_nodes(enc, run(enc, init_uniform(enc), Spec(), rounds).weights, 5)


def event_windows(spark, sf_dir, length: int = 4) -> DataFrame:
    return sliding_tuples(load(spark, sf_dir, "events"), ["ts", "event_id"], "event_type", length, ["user_id"])


def role_windows(spark, sf_dir, length: int = 4) -> DataFrame:
    return sliding_tuples(load(spark, sf_dir, "conversations"), ["turn"], "role", length, ["conv_id"])


def w12_window_basin(spark, sf_dir, rounds: int = 8, events: bool = False) -> DataFrame:
    """The heaviest items of each place in windows of roles, or of event types."""
    enc = encode((event_windows if events else role_windows)(spark, sf_dir), ["e0", "e1", "e2", "e3"])
    return top_nodes(enc, run(enc, init_uniform(enc), Spec(Combiner.product()), rounds).weights, 3)


def w13_documents(spark, sf_dir, rounds: int = 20, seed: int = 1, density: int = 1) -> DataFrame:
    """The plot of the second basin of documents with labels, for `density` in 100 of the tuples."""
    enc = encoded(spark, sf_dir, DOC_FIELDS, ["lang", "source", "quality", "toxic"])
    return plot_frame(enc, canonical_sign(run(enc, init_random(enc, seed, m=2), Spec(m=2), rounds).weights), 2, density)


def w13_page_languages(spark, sf_dir, rounds: int = 20, seed: int = 1) -> DataFrame:
    enc = encoded(spark, sf_dir, PAGE_FIELDS, ["host", "path_lang", "html_lang"])
    w = run(enc, init_random(enc, seed, m=2), Spec(m=2), rounds).weights
    return named(enc, canonical_sign(w)).where("field > 0").select("field_name", "value", "w2")


def w14_masking(spark, sf_dir, rounds: int = 10, starts: int = 6, text: str = DOC_FIELDS, fields=("lang", "source", "quality", "toxic"), masked=("lang", "en")) -> DataFrame:
    """How many distinct basins random starts reach with and without a frequent value masked."""
    enc = encoded(spark, sf_dir, text, list(fields))
    out = []
    for name, masks in (("none", ()), ("=".join(masked), ((masked[0], (masked[1],)),))):
        w = run(enc, init_many(enc, [11 + s for s in range(starts)]), Spec(Combiner.product(), masks=masks), rounds).weights
        each = F.explode(F.array(*[F.struct(F.lit(s).alias("start"), F.round(f"w{s + 1}", 3).alias("w")) for s in range(starts)]))
        long = enc.nodes.join(w, ["field", "node_id"]).select("field", "value", each.alias("x")).select("field", "value", "x.*")
        place = Window.partitionBy("start", "field").orderBy(F.desc("w"), "value")
        top = long.withColumn("rank", F.row_number().over(place)).where("rank = 1").groupBy("start").agg(F.array_sort(F.collect_list(F.struct("field", "value"))).alias("top"))
        out.append((name, top.select("top").distinct().count()))
    return spark.createDataFrame(out, "masked string, basins int")


def w15_basins(spark, sf_dir, eps: float = 0.25, b_max: int = 4) -> DataFrame:
    enc = encode(planted.complete_union(spark, 4, 2), ["f0", "f1", "f2"])
    return basin_measure(discover_basins(enc, Spec(Combiner.product()), eps, b_max))


def w15_five_regions(spark, sf_dir, eps: float = 0.2, b_max: int = 5, iters: int = 12) -> DataFrame:
    """Basins of the product rule on the trade of five regions, and how often random starts reach each."""
    return basin_measure(discover_basins(encoded(spark, sf_dir, FIVE, TWO_FIELDS), Spec(Combiner.product()), eps, b_max, iters))


def w15_start_nodes(spark, a: int = 3, b: int = 2) -> DataFrame:
    enc = encode(planted.complete_union(spark, a, b), ["f0", "f1", "f2"])
    return basin_similarity(enc, "f0", Spec(Combiner.product()), iters=6)


def _word_languages(inc: DataFrame, docs: DataFrame) -> DataFrame:
    """node_id, lang: the language of most documents that hold a word."""
    counts = inc.join(docs.select(F.col("doc_id").alias("set_id"), "lang"), "set_id").groupBy("node_id", "lang").agg(F.count("*").alias("n"))
    return counts.groupBy("node_id").agg(F.max_by("lang", F.struct("n", "lang")).alias("lang"))


def w16_token_basin(spark, sf_dir, rule: str = "sum", rounds: int = 10, q: int = 20) -> DataFrame:
    """rank, value, weight of the heaviest words, with each word's main language."""
    docs = load(spark, sf_dir, "documents")
    inc = settle(token_sets(docs), "tokens")
    w = run_sets(inc, start_sets(inc), RULES[rule], rounds)
    top = w.orderBy(F.desc(F.round("w1", 9)), "node_id").limit(q)
    return top.join(_word_languages(inc, docs), "node_id").select(F.col("node_id").alias("word"), F.round("w1", 6).alias("weight"), "lang")


def w16_token_basins(spark, sf_dir, rule: str = "absmax", rounds: int = 25, m: int = 5, q: int = 20) -> DataFrame:
    """basin, side, main (the commonest main language of the q words at that end), share: how the non-principal basins of
    documents as sets of words part the languages."""
    docs = load(spark, sf_dir, "documents")
    inc = settle(token_sets(docs), "tokens")
    w = settle(run_sets(inc, start_sets(inc, seed=1, m=m), RULES[rule], rounds), "token-weights")
    each = F.explode(F.array(*[F.struct(F.lit(b).alias("basin"), F.round(f"w{b}", 9).alias("w")) for b in range(2, m + 1)]))
    long = w.select("node_id", each.alias("x")).select("node_id", "x.*").where("w <> 0").withColumn("side", F.when(F.col("w") > 0, "+").otherwise("-"))
    place = Window.partitionBy("basin", "side").orderBy(F.desc(F.abs("w")), "node_id")
    ends_ = long.withColumn("rank", F.row_number().over(place)).where(F.col("rank") <= q)
    words = F.broadcast(ends_.select("node_id").distinct())  # at most q for each end
    ends_ = ends_.join(_word_languages(inc.join(words, "node_id", "left_semi"), docs), "node_id")
    counts = ends_.groupBy("basin", "side", "lang").agg(F.count("*").alias("n"))
    return counts.groupBy("basin", "side").agg(F.max_by("lang", F.struct("n", "lang")).alias("main"), F.round(F.max("n") / F.sum("n"), 6).alias("share"))


def baskets(spark, sf_dir) -> DataFrame:
    return load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_partkey").alias("parts"))


def basket_incidence(spark, sf_dir) -> DataFrame:
    return incidence(baskets(spark, sf_dir), "l_orderkey", "parts")


def w17_trajectory(spark, sf_dir, rounds: int = 4, q: int = 5) -> DataFrame:
    enc = two_communities(spark, sf_dir)
    found = run(enc, init_uniform(enc), Spec(Combiner.absmax()), rounds, trace=True)
    out = None
    for i, w in enumerate(found.history):
        part = top_nodes(enc, w, q).select(F.lit(i).alias("iter"), "field_name", "rank", "value", "weight")
        out = part if out is None else out.unionByName(part)
    return out


def w18_sales(spark, sf_dir, rounds: int = 10) -> DataFrame:
    enc = encoded(spark, sf_dir, SALES, ["p_brand", "p_name", "s_name", "c_mktsegment", "month"])
    return top_nodes(enc, run(enc, init_uniform(enc), Spec(), rounds).weights, 5)


def w07_people(spark, sf_dir, rounds: int = 10) -> DataFrame:
    enc = encoded(spark, sf_dir, PEOPLE, ["person", "other_person", "p_brand", "year"])
    return ends(enc, canonical_sign(run(enc, init_random(enc, 1, m=2), Spec(m=2), rounds).weights), 5)


def line_wide(spark, sf_dir, k: int = 5, shuffle_digits: bool = True) -> tuple[DataFrame, list[str]]:
    """k fields of lineitem rows for timing: distinct-rich ones first, so that few tuples are equal."""
    line = load(spark, sf_dir, "lineitem")
    exprs = {"partkey": F.col("l_partkey"), "suppkey": F.col("l_suppkey"), "quantity": F.col("l_quantity").cast("int"), "shipmonth": F.date_format("l_shipdate", "yyyy-MM"), "discount": F.round(F.col("l_discount") * 100).cast("int"), "tax": F.round(F.col("l_tax") * 100).cast("int"), "returnflag": F.col("l_returnflag"), "linestatus": F.col("l_linestatus")}
    names = list(exprs)[:k]
    return line.select(*[exprs[n].alias(n) for n in names]), names


def w06_timing_run(spark, sf_dir, k: int = 5, m: int = 5, rounds: int = 10) -> DataFrame:
    """Ten rounds with four non-principal basins over every lineitem row, by the kernel plan if the weights fit it."""
    from catflow.plans.kernel import fits_wide

    df, names = line_wide(spark, sf_dir, k)
    enc, spec = encode(df, names), Spec(m=m)
    return run(enc, init_random(enc, 1, m=m), spec, rounds, plan="kernel" if fits_wide(enc, spec) else "auto").weights


