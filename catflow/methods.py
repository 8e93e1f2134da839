"""Queries for the methods, their variants, baselines, measures and experiments, with SQL twins where SQL has the method."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from catflow import baselines, measures, planted, theory
from catflow import oracle as sqlgen
from catflow import workloads as wl
from catflow.operators import basins as bs
from catflow.operators import readout as ro
from catflow.operators.combiners import Combiner
from catflow.operators.encode import encode
from catflow.operators.initial import init_many, init_over, init_random, init_uniform
from catflow.operators.propagate import Spec, canonical_sign, columns, delta, gram_schmidt, mask_frequent, run
from catflow.operators.sequence import sliding_tuples
from catflow.operators.sets import start_sets, step_sets
from catflow.sources.tables import load, plain_sql, settle, sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

TWO, TF = plain_sql(wl.TWO), wl.TWO_FIELDS
PARTS, PF = plain_sql(wl.PARTS), wl.PARTS_FIELDS
HOURS, HF = plain_sql(wl.HOURS), wl.HOURS_FIELDS


def query(sql_text: str | None = None, name: str | None = None):
    def register(f):
        QUERIES[name or f.__name__] = f
        if sql_text:
            SQL[name or f.__name__] = sql_text
        return f

    return register


def weights(enc, w):
    return ro.named(enc, w).select("field_name", "value", F.col("w1").alias("weight"))


def rows_of(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


# ---------------------------------------------------------------- tables as nodes and tuples

_NODES = "SELECT field_name, value, freq FROM nodes"


@query(f"WITH {sqlgen.tuples_sql(PARTS, PF)} {_NODES}")
def nodes_parts(spark, sf_dir):
    return wl.encoded(spark, sf_dir, wl.PARTS, PF).nodes.select("field_name", "value", "freq")


@query(f"WITH {sqlgen.tuples_sql(PARTS, PF)} SELECT f0 AS p_brand, f1 AS p_type, f2 AS p_size, cnt FROM t")
def tuples_parts(spark, sf_dir):
    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    return ro.decode_tuples(enc, enc.tuples)


@query(f"WITH {sqlgen.tuples_sql(TWO, TF)} {_NODES}")
def nodes_two_communities(spark, sf_dir):
    return wl.two_communities(spark, sf_dir).nodes.select("field_name", "value", "freq")


# ---------------------------------------------------------------- one round and three rounds of every rule


def _rule(rule: str, text: str, plain: str, fields: list[str], rounds: int, name: str, spec_options=None, sql_options=None, distinct: bool = False):
    spec = Spec(wl.RULES[rule], **(spec_options or {}))

    def f(spark, sf_dir):
        enc = wl.encoded(spark, sf_dir, text, fields, distinct=distinct)
        return weights(enc, run(enc, init_uniform(enc), spec, rounds).weights)

    query(sqlgen.weights_sql(plain, fields, rule, rounds, distinct=distinct, **(sql_options or {})), name)(f)


for _r in ("product", "sum", "power3", "power5", "absmax"):
    _rule(_r, wl.PARTS, PARTS, PF, 1, f"step_{_r}")
for _r in ("product", "sum", "power3", "power5", "absmax"):
    _rule(_r, wl.TWO, TWO, TF, 3, f"iterate3_{_r}")
_rule("absmax", wl.TWO, TWO, TF, 3, "iterate3_distinct", distinct=True)
_rule("absmax", wl.TWO, TWO, TF, 3, "iterate3_l1", {"norm": "l1"}, {"norm": "l1"})
_rule("sum", wl.TWO, TWO, TF, 3, "iterate3_max_norm", {"norm": "max"}, {"norm": "max"})
_rule("sum", wl.TWO, TWO, TF, 3, "iterate3_global_norm", {"norm_scope": "global"}, {"scope": "global"})


@query()
def step_power2(spark, sf_dir):
    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    return weights(enc, run(enc, init_uniform(enc), Spec(Combiner.power(2, allow_even=True)), 1).weights)


@query(sqlgen.weights_sql(PARTS, PF, "product", 1))
def step_custom(spark, sf_dir):
    """A rule of the user's own (here: a product, written by hand)."""
    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    own = Combiner.custom(lambda xs: xs[0] * xs[1] if len(xs) == 2 else xs[0])
    return weights(enc, run(enc, init_uniform(enc), Spec(own), 1).weights)


@query(sqlgen.weights_sql(PARTS, PF, "absmax", 2))
def regime_large(spark, sf_dir):
    """Two rounds by the plan for tables whose nodes fit no executor."""
    from catflow.operators.propagate import normalise
    from catflow.plans.regimes import long_propagate
    from catflow.sources.tables import settle

    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    w = init_uniform(enc)
    for _ in range(2):
        w = settle(normalise(long_propagate(enc, w, Combiner.absmax())), "large")
    return weights(enc, w)


@query(sqlgen.weights_sql(TWO, TF, "absmax", 3))
def kernel_absmax(spark, sf_dir):
    from catflow.plans.kernel import run_kernel

    enc = wl.two_communities(spark, sf_dir)
    return weights(enc, run_kernel(enc, init_uniform(enc), Spec(Combiner.absmax()), 3))


# ---------------------------------------------------------------- starts


@query(sqlgen.weights_sql(TWO, TF, "sum", 0), name="init_uniform")
def start_uniform(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    return weights(enc, init_uniform(enc))


@query(sqlgen.weights_sql(TWO, TF, "sum", 0, start="random", arg=5), name="init_random")
def start_random(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    return weights(enc, init_random(enc, 5))


def _nation(spark, sf_dir):
    return load(spark, sf_dir, "nation").where("n_nationkey = 0").first()["n_name"]


@query(name="init_over")
def start_over(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    name = enc.nodes.where("field = 0").agg(F.min("value")).first()[0]
    return weights(enc, init_over(enc, "cust_nation", name))


SQL["init_over"] = f"""WITH {sqlgen.tuples_sql(TWO, TF)}, v AS (SELECT min(f0) AS v FROM t),
near AS ({' UNION '.join(f"SELECT {i} AS field, f{i} AS value FROM t, v WHERE f0 = v.v" for i in range(4))}),
s AS (SELECT n.field, n.field_name, n.value, CASE WHEN near.value IS NULL THEN 0.0 ELSE 1.0 END AS w FROM nodes n LEFT JOIN near ON n.field = near.field AND n.value = near.value)
SELECT field_name, value, round(w / sqrt(sum(w * w) OVER (PARTITION BY field)), 6) + 0.0 AS weight FROM s"""


@query(sqlgen.weights_sql(TWO, TF, "sum", 0, start="many", arg=[1, 2, 3], cols=("w1", "w2", "w3"), start_norm="none", select="SELECT n.field_name, n.value, round(w1, 6) + 0.0 AS w1, round(w2, 6) + 0.0 AS w2, round(w3, 6) + 0.0 AS w3 FROM {last} JOIN nodes n USING (field, value)"), name="init_many")
def start_many(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    return ro.named(enc, init_many(enc, [1, 2, 3])).select("field_name", "value", "w1", "w2", "w3")


# ---------------------------------------------------------------- focus

_TOP = "(SELECT f1 FROM t GROUP BY f1 ORDER BY sum(cnt) DESC, f1 LIMIT 1)"


@query(sqlgen.weights_sql(PARTS, PF, "absmax", 2, masks=((1, ("__TOP__",)),)).replace("'__TOP__'", _TOP))
def mask_top(spark, sf_dir):
    """Hide the most frequent value of a field."""
    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    return weights(enc, run(enc, init_uniform(enc), mask_frequent(enc, Spec(Combiner.absmax()), "p_type", 1), 2).weights)


@query(sqlgen.weights_sql(PARTS, PF, "sum", 2, augments=((1, "__TOP__", 0.5),)).replace("'__TOP__'", _TOP))
def augment_one(spark, sf_dir):
    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    top = enc.nodes.where("field = 1").orderBy(F.desc("freq"), "value").first()["value"]
    return weights(enc, run(enc, init_uniform(enc), Spec(Combiner.sum()).augment("p_type", top, 0.5), 2).weights)


@query(sqlgen.weights_sql(TWO, TF[:3], "absmax", 2))
def mask_fields(spark, sf_dir):
    """Leave a field out: a projection."""
    enc = wl.encoded(spark, sf_dir, wl.TWO, TF[:3])
    return weights(enc, run(enc, init_uniform(enc), Spec(Combiner.absmax()), 2).weights)


# ---------------------------------------------------------------- convergence

_D = sqlgen.rounds_sql(4, "sum", 3, sqlgen.start_sql("uniform", 4))[0]


@query(f"WITH {sqlgen.tuples_sql(TWO, TF)},\n{_D}\nSELECT CAST(1 AS INTEGER) AS basin, round(max(abs(a.w1 - b.w1)), 6) AS delta FROM x3 a JOIN x2 b USING (field, value)")
def delta_rounds(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    found = run(enc, init_uniform(enc), Spec(Combiner.sum()), 3, trace=True)
    return delta(found.history[2], found.history[3]).select("basin", F.round("delta", 6).alias("delta"))


@query()
def cycle_two_fields(spark, sf_dir):
    """kind and period of what a signed start reaches with two fields (a cycle of two is possible)."""
    enc = wl.encoded(spark, sf_dir, wl.TWO, TF[:2])
    return run(enc, init_random(enc, 3, low=-1.0, high=1.0), Spec(Combiner.sum()), 60, tol=1e-6).basins()


@query()
def early_stop(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    return run(enc, init_uniform(enc), Spec(Combiner.sum()), 40, tol=1e-9).basins()


# ---------------------------------------------------------------- several basins



def _projected(source: str, by: str, length: str) -> str:
    over = "OVER (PARTITION BY field)" if by == "field" else "OVER ()"
    return f"""SELECT field, value, w1, u / sqrt(sum(u * u) {over}) * {length} AS w2 FROM (
 SELECT field, value, w1, w2 - w1 * sum(w1 * w2) {over} / sum(w1 * w1) {over} AS u FROM ({source}))"""


def _two_basins(ortho: str) -> str:
    """One round of the sum rule on two configurations, made orthogonal before and after."""
    length = "sqrt(3.0)" if ortho == "global" else "1.0"
    start = sqlgen.scaled_sql(sqlgen.start_sql("many", 3, [5, 6]), "l2", "field", ["w1", "w2"])
    ctes, last = sqlgen.rounds_sql(3, "sum", 1, "SELECT * FROM o", cols=("w1", "w2"), start_norm="none")
    return f"""WITH {sqlgen.tuples_sql(PARTS, PF)}, o AS MATERIALIZED ({_projected(start, ortho, length)}),
{ctes}, z AS ({_projected(f'SELECT * FROM {last}', ortho, length)})
SELECT n.field_name, n.value, round(w1, 6) + 0.0 AS w1, round(w2, 6) + 0.0 AS w2 FROM z JOIN nodes n USING (field, value)"""


def _basins(ortho: str):
    def f(spark, sf_dir):
        enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
        w = run(enc, init_random(enc, 5, m=2), Spec(Combiner.sum(), m=2, ortho=ortho), 1).weights
        return ro.named(enc, w).select("field_name", "value", "w1", "w2")

    return f


query(_two_basins("global"), "basins_two_round1")(_basins("global"))
query(_two_basins("field"), "basins_two_field_round1")(_basins("field"))


@query(_two_basins("global"))
def basins_two_sequential(spark, sf_dir):
    """The same by the sequential procedure."""
    from catflow.operators.propagate import normalise, propagate

    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    w = gram_schmidt(init_random(enc, 5, m=2), "global", enc.k)
    w = gram_schmidt(normalise(propagate(enc, w, Combiner.sum())), "global", enc.k)
    return ro.named(enc, w).select("field_name", "value", "w1", "w2")


@query()
def basins_five(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    w = canonical_sign(run(enc, init_random(enc, 1, m=5), Spec(m=5), 5).weights)
    return ro.named(enc, w).select("field_name", "value", *columns(w))


@query()
def region_split(spark, sf_dir):
    """Two communities told apart by the sign of the second basin."""
    return wl.w08_region_split(spark, sf_dir, rounds=12)


def _basin2(spark, sf_dir, rounds=8):
    enc = wl.two_communities(spark, sf_dir)
    return enc, canonical_sign(run(enc, init_random(enc, 1, m=2), Spec(m=2, ortho="field"), rounds).weights)


@query()
def ends_ten(spark, sf_dir):
    enc, w = _basin2(spark, sf_dir)
    return ro.ends(enc, w, 10)


def _trade_basin2(spark, sf_dir):
    """Only the two nation fields: their communities share no tuple, so the second basin parts them."""
    enc = wl.encoded(spark, sf_dir, wl.TWO, TF[:2])
    return enc, canonical_sign(run(enc, init_random(enc, 1, m=2, by_field=False), Spec(m=2, ortho="field"), 10).weights)


@query()
def partition_quality(spark, sf_dir):
    enc, w = _trade_basin2(spark, sf_dir)
    return ro.partition_quality(enc, ro.partition(w))


@query()
def dense_tuples(spark, sf_dir):
    enc, w = _trade_basin2(spark, sf_dir)
    return ro.decode_tuples(enc, ro.dense_tuples(enc, ro.partition(w)))


@query()
def end_purity(spark, sf_dir):
    enc, w = _basin2(spark, sf_dir)
    return measures.end_purity(enc, w, wl.region_truth(spark, sf_dir), 5)


# ---------------------------------------------------------------- read-outs on three rounds

_R3, _L3 = sqlgen.rounds_sql(4, "absmax", 3, sqlgen.start_sql("uniform", 4))
_N3 = f"WITH {sqlgen.tuples_sql(TWO, TF)},\n{_R3},\nr AS (SELECT n.field, n.field_name, n.value, round(w1, 6) + 0.0 AS w FROM {_L3} JOIN nodes n USING (field, value))"


def _three(spark, sf_dir, rule="absmax"):
    enc = wl.two_communities(spark, sf_dir)
    return enc, run(enc, init_uniform(enc), Spec(wl.RULES[rule]), 3).weights


@query(_N3 + " SELECT * FROM (SELECT field_name, row_number() OVER (PARTITION BY field ORDER BY w DESC, value) AS rank, value, w AS weight, round(w * w / sum(w * w) OVER (PARTITION BY field), 6) AS weight_share, round(w / sum(w) OVER (PARTITION BY field), 6) AS l1_share FROM r) WHERE rank <= 5")
def top_nodes(spark, sf_dir):
    enc, w = _three(spark, sf_dir)
    return ro.top_nodes(enc, w, 5)


@query(_N3 + f" SELECT f0 AS cust_nation, f1 AS supp_nation, f2 AS p_brand, f3 AS year, cnt, round({sqlgen.combine_sql('absmax', ['a.w1', 'b.w1', 'c.w1', 'd.w1'])}, 6) + 0.0 AS score FROM t JOIN {_L3} a ON a.field = 0 AND a.value = f0 JOIN {_L3} b ON b.field = 1 AND b.value = f1 JOIN {_L3} c ON c.field = 2 AND c.value = f2 JOIN {_L3} d ON d.field = 3 AND d.value = f3")
def tuple_scores(spark, sf_dir):
    enc, w = _three(spark, sf_dir)
    return ro.score_tuples(enc, w, Combiner.absmax())


_POINTS = " UNION ALL ".join(f"SELECT tuple, cnt, {i} AS position, f{i} AS value, round(w1, 6) + 0.0 AS y FROM p JOIN {_L3} a ON a.field = {i} AND a.value = f{i}" for i in range(4))


@query(_N3 + f", q AS (SELECT *, {sqlgen.string_number_sql('concat_ws(chr(124), f0, f1, f2, f3)')} AS tuple FROM t), p AS (SELECT * FROM q WHERE tuple % 100 < 5) {_POINTS}")
def plot_edges(spark, sf_dir):
    enc, w = _three(spark, sf_dir)
    return ro.plot_frame(enc, w, density=5)


@query()
def node_similarity(spark, sf_dir):
    enc, w = _basin2(spark, sf_dir)
    return ro.node_similarity(enc, w, "cust_nation", 50)


@query()
def trajectory(spark, sf_dir):
    return wl.w17_trajectory(spark, sf_dir, rounds=3)


@query(sqlgen.weights_sql(PARTS, PF, "absmax", 1, select="SELECT CAST(0 AS INTEGER) AS run_id, CAST(1 AS INTEGER) AS basin, n.field_name, n.value, round(w1, 6) + 0.0 AS weight FROM {last} JOIN nodes n USING (field, value)"))
def sink_weights(spark, sf_dir):
    """Weights in long form, stored by run and basin, and read back with a partition filter."""
    import uuid

    from catflow.operators.propagate import long_form
    from catflow.sources.tables import shared_dir

    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    path = f"{shared_dir(spark)}/weights-{uuid.uuid4().hex}"
    long_form(run(enc, init_uniform(enc), Spec(Combiner.absmax()), 1).weights).write.partitionBy("run_id", "basin").parquet(path)
    back = spark.read.parquet(path).where("run_id = 0 and basin = 1").join(enc.nodes, ["field", "node_id"])
    return back.select("run_id", "basin", "field_name", "value", (F.round("weight", 6) + F.lit(0.0)).alias("weight"))


@query()
def plan_costs(spark, sf_dir):
    """What one round costs: scans, exchanges, broadcasts and Python steps of its plan."""
    from catflow.operators.propagate import propagate
    from catflow.plans.costs import plan_costs as costs

    enc = wl.two_communities(spark, sf_dir)
    return costs(propagate(enc, init_uniform(enc), Combiner.absmax()))


# ---------------------------------------------------------------- starts over a node, sequences


def _over_sql(base, fields, i, value, rule, rounds, q, norm="l2"):
    ctes, last = sqlgen.rounds_sql(len(fields), rule, rounds, sqlgen.start_sql("over", len(fields), (i, value)), norm=norm)
    return f"WITH {sqlgen.tuples_sql(base, fields)},\n{ctes},\nr AS (SELECT n.field, n.field_name, n.value, round(w1, 6) + 0.0 AS w FROM {last} JOIN nodes n USING (field, value)) SELECT * FROM (SELECT field_name, row_number() OVER (PARTITION BY field ORDER BY w DESC, value) AS rank, value, w AS weight FROM r) WHERE rank <= {q}"


@query(_over_sql(HOURS, HF, 1, "12", "product", 3, 6, "l1"))
def over_hour(spark, sf_dir):
    return wl.w10_over_hour(spark, sf_dir, rounds=3, norm="l1").select("field_name", "rank", "value", "weight")


@query(f"SELECT rank, value, weight, CAST(least(abs(CAST(value AS DOUBLE) - 12), 24 - abs(CAST(value AS DOUBLE) - 12)) AS DOUBLE) AS gap FROM ({_over_sql(HOURS, HF, 1, '12', 'product', 3, 6, 'l1')}) WHERE field_name = 'hour'")
def hour_proximity(spark, sf_dir):
    return ro.proximity(wl.w10_over_hour(spark, sf_dir, rounds=3, norm="l1").where("field_name = 'hour'"), 12, 24)


@query()
def over_nation(spark, sf_dir):
    name = _nation(spark, sf_dir)
    return wl.w09_over_nation(spark, sf_dir, name, 4)


_W4 = lambda table, item, seq, order: f"SELECT e0, e1, e2, e3 FROM (SELECT {item} AS e0, lead({item}, 1) OVER w AS e1, lead({item}, 2) OVER w AS e2, lead({item}, 3) OVER w AS e3, lead(1, 3) OVER w AS more FROM {table} WINDOW w AS ({seq} ORDER BY {order})) WHERE more IS NOT NULL"


@query(_W4("events", "event_type", "PARTITION BY user_id", "ts, event_id"))
def event_windows(spark, sf_dir):
    return wl.event_windows(spark, sf_dir)


@query(_W4("conversations", "role", "PARTITION BY conv_id", "turn"))
def role_windows(spark, sf_dir):
    return wl.role_windows(spark, sf_dir)


@query(_W4("events", "event_type", "", "ts, event_id"))
def global_windows(spark, sf_dir):
    """One sequence over all users, without a window over a single partition."""
    return sliding_tuples(load(spark, sf_dir, "events"), ["ts", "event_id"], "event_type", 4)


@query()
def window_basin(spark, sf_dir):
    return wl.w12_window_basin(spark, sf_dir)


@query()
def login_visits(spark, sf_dir):
    return wl.w11_visits(spark, sf_dir)


@query()
def page_languages(spark, sf_dir):
    return wl.w13_page_languages(spark, sf_dir)


@query()
def masking_basins(spark, sf_dir):
    return wl.w14_masking(spark, sf_dir)


@query()
def sale_fields(spark, sf_dir):
    return wl.w18_sales(spark, sf_dir)


@query()
def people_venue_year(spark, sf_dir):
    return wl.w07_people(spark, sf_dir, 3)


# ---------------------------------------------------------------- sets

_SETS = """WITH inc AS MATERIALIZED (SELECT DISTINCT l_orderkey AS s, CAST(l_partkey AS VARCHAR) AS n FROM lineitem),
u AS (SELECT n, 1.0 / sqrt(count(*) OVER ()) AS w FROM (SELECT DISTINCT n FROM inc)), g AS MATERIALIZED (SELECT s, n, w FROM inc JOIN u USING (n)),
p AS (SELECT a.s, a.n, {others} AS x FROM g a JOIN g b ON a.s = b.s AND a.n <> b.n GROUP BY 1, 2),
z AS (SELECT u.n, coalesce(sum(x), 0) AS w FROM u LEFT JOIN p USING (n) GROUP BY 1)
SELECT n AS value, round(w / sqrt(sum(w * w) OVER ()), 6) + 0.0 AS weight FROM z"""


def _set_step(rule: str, others: str):
    def f(spark, sf_dir):
        inc = wl.basket_incidence(spark, sf_dir)
        w = step_sets(inc, start_sets(inc), wl.RULES[rule])
        return w.select(F.col("node_id").alias("value"), (F.round("w1", 6) + F.lit(0.0)).alias("weight"))

    query(_SETS.replace("{others}", others), f"set_step_{rule}")(f)


_set_step("sum", "sum(b.w)")
_set_step("product", "product(b.w)")
_set_step("absmax", "max(b.w)")
_set_step("power3", "pow(sum(b.w * b.w * b.w), 1.0 / 3)")


@query()
def token_sums(spark, sf_dir):
    """The heaviest words of three rounds of the sum rule over documents as sets of words."""
    return wl.w16_token_basin(spark, sf_dir, rounds=3)


@query()
def token_basins(spark, sf_dir):
    """Five basins of documents as sets of words under the largest-magnitude rule: which languages their ends hold."""
    return wl.w16_token_basins(spark, sf_dir, rounds=10)


@query()
def set_basins_round1(spark, sf_dir):
    """One round of the sum rule on two orthogonal configurations over baskets."""
    from catflow.operators.sets import run_sets

    inc = wl.basket_incidence(spark, sf_dir)
    w = run_sets(inc, start_sets(inc, seed=5, m=2), Combiner.sum(), 1)
    return w.select(F.col("node_id").alias("value"), *[(F.round(c, 6) + F.lit(0.0)).alias(c) for c in ("w1", "w2")])


@query()
def event_window_basin(spark, sf_dir):
    return wl.w12_window_basin(spark, sf_dir, events=True)


@query()
def document_plot(spark, sf_dir):
    return wl.w13_documents(spark, sf_dir, density=5)


@query()
def masking_trade(spark, sf_dir):
    """Masking a nation in the two-community table."""
    return wl.w14_masking(spark, sf_dir, text=wl.TWO, fields=wl.TWO_FIELDS, masked=("cust_nation", _nation(spark, sf_dir)))


@query()
def five_region_basins(spark, sf_dir):
    return wl.w15_five_regions(spark, sf_dir)


# ---------------------------------------------------------------- theory

_SIX = plain_sql(wl.SIX)


@query(sqlgen.weights_sql(_SIX, ["a", "b", "c"], "product", 3, distinct=True, norm="none", select="SELECT n.field_name, n.value, CAST(w1 AS BIGINT) AS trees FROM {last} JOIN nodes n USING (field, value)"))
def tree_counts(spark, sf_dir):
    enc = encode(spark.sql(wl.SIX), ["a", "b", "c"])
    return theory.tree_counts(enc, 3).join(enc.nodes, ["field", "node_id"]).select("field_name", "value", "trees")


_TRADE = "SELECT DISTINCT 'c' || CAST(c_nationkey AS VARCHAR) AS src, 's' || CAST(s_nationkey AS VARCHAR) AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE l_quantity > 48"


def _trade(spark, sf_dir):
    text = "SELECT 'c' || CAST(c_nationkey AS STRING) AS src, 's' || CAST(s_nationkey AS STRING) AS dst FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {supplier} ON l_suppkey = s_suppkey WHERE l_quantity > 48"
    one = sql(spark, sf_dir, text).distinct()
    return one.union(one.select("dst", "src"))


@query(f"""WITH o AS ({_TRADE}), e AS MATERIALIZED (SELECT src, dst FROM o UNION ALL SELECT dst, src FROM o),
a AS (SELECT src AS node, count(*) AS w FROM e GROUP BY 1), b AS (SELECT src AS node, sum(w) AS w FROM e JOIN a ON dst = a.node GROUP BY 1)
SELECT src AS node, CAST(sum(w) AS BIGINT) AS walks FROM e JOIN b ON dst = b.node GROUP BY 1""")
def walk_counts(spark, sf_dir):
    return theory.walk_counts(_trade(spark, sf_dir), 3).select("node", F.col("walks").cast("long").alias("walks"))


@query(f"WITH {sqlgen.tuples_sql(PARTS, PF)} " + " UNION ALL ".join(f"SELECT '{PF[i]}' AS a_field, f{i} AS a, '{PF[j]}' AS b_field, f{j} AS b, CAST(sum(cnt) AS BIGINT) AS cnt FROM t GROUP BY f{i}, f{j}" for i in range(3) for j in range(3) if i != j))
def linear_matrix(spark, sf_dir):
    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    n = enc.nodes.select("field", "node_id", F.col("field_name").alias("a_field"), F.col("value").alias("a"))
    o = enc.nodes.select(F.col("field").alias("other_field"), F.col("node_id").alias("other_id"), F.col("field_name").alias("b_field"), F.col("value").alias("b"))
    return theory.linear_matrix(enc).join(n, ["field", "node_id"]).join(o, ["other_field", "other_id"]).select("a_field", "a", "b_field", "b", "cnt")


_FLAGS = "SELECT DISTINCT a.l_returnflag AS src, b.l_returnflag AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_returnflag <> b.l_returnflag"


def _averages_sql(rounds: int) -> str:
    x = "x0 AS (SELECT src AS node, CASE WHEN src = (SELECT min(src) FROM e) THEN 3.0::DOUBLE ELSE 0.0 END AS x FROM e GROUP BY 1)"
    more = "".join(f", x{i + 1} AS MATERIALIZED (SELECT src AS node, avg(x) AS x FROM e JOIN x{i} ON dst = node GROUP BY 1)" for i in range(rounds))
    return f"WITH e AS MATERIALIZED ({_FLAGS}), {x}{more} SELECT node, round(x, 6) AS x FROM x{rounds}"


@query(_averages_sql(5))
def triangle_average(spark, sf_dir):
    """Averages over the neighbours in the graph of return flags that meet in an order: a triangle, as all three do."""
    flags = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_returnflag").distinct()
    met = flags.groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_returnflag")).alias("met")).select("met").distinct()
    edges = settle(met.select(F.explode("met").alias("src"), "met").select("src", F.explode("met").alias("dst")).where("src <> dst").distinct(), "flag-edges")
    nodes = edges.select(F.col("src").alias("node")).distinct()
    x = nodes.crossJoin(F.broadcast(nodes.agg(F.min("node").alias("first")))).select("node", F.when(F.col("node") == F.col("first"), 3.0).otherwise(0.0).alias("x"))
    return theory.neighbour_average(edges, x, 5).select("node", F.round("x", 6).alias("x"))


def _who_wins(spark, crossings: int) -> DataFrame:
    out = []
    for a, b in ((2, 1), (3, 2), (4, 2)):
        enc = encode(planted.complete_union(spark, a, b, crossings=crossings), ["f0", "f1", "f2"])
        ends = bs.iterate_many(enc, init_many(enc, list(range(1, 33))), Spec(Combiner.product()), 6)
        of = lambda x: F.sum(F.when(F.col("value").startswith(x), F.col("weight"))).alias(x.lower())
        sums = ends.join(enc.nodes, ["field", "node_id"]).groupBy("run_id").agg(of("A"), of("B"))
        won = sums.agg(F.avg((F.col("a") > F.col("b")).cast("double"))).first()[0]
        out.append((a, b, 32, float(won), theory.larger_wins_bound(a, b)))
    return rows_of(spark, out, "a int, b int, starts int, larger double, bound double")


@query()
def complete_union_starts(spark, sf_dir):
    """a, b, starts, larger (share that went to the larger hypergraph), bound (least chance by the theorem)."""
    return _who_wins(spark, 0)


@query()
def crossing_union_starts(spark, sf_dir):
    """The same with two tuples across the two hypergraphs."""
    return _who_wins(spark, 2)


@query(planted.complete_union_of_sql("lineitem", "l_suppkey", 3, 2))
def complete_union(spark, sf_dir):
    """The union of two complete hypergraphs, over the three most frequent suppliers and over the two next ones."""
    return planted.complete_union_of(load(spark, sf_dir, "lineitem"), "l_suppkey", 3, 2)


_SHARES = """SELECT p_type, n::DOUBLE / sum(n) OVER () AS eps, count(*) OVER (ORDER BY n DESC RANGE UNBOUNDED PRECEDING) AS b
 FROM (SELECT p_type, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1)"""


@query(f"SELECT p_type, round(eps, 9) AS eps, CAST(b AS BIGINT) AS b, greatest(1, CAST(ceil(2 / eps * ln(b)) AS BIGINT)) AS starts FROM ({_SHARES})")
def starts_needed(spark, sf_dir):
    """Types of parts as basins: eps (a type's share of the lines), b (types with that share or more), starts that find all these."""
    line, part = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "part")
    n = line.join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "p_type").collect()  # a row for each type
    total = sum(r["n"] for r in n)
    rows = [(r["p_type"], r["n"] / total, sum(x["n"] >= r["n"] for x in n)) for r in n]
    return rows_of(spark, [(v, round(e, 9), b, bs.starts_needed(e, b)) for v, e, b in rows], "p_type string, eps double, b long, starts long")


@query()
def basin_measure(spark, sf_dir):
    return wl.w15_basins(spark, sf_dir)


@query()
def basin_discovery(spark, sf_dir):
    enc = wl.two_communities(spark, sf_dir)
    return bs.basin_measure(bs.discover_basins(enc, Spec(Combiner.product()), 0.5, 4, iters=6))


@query()
def basin_similarity(spark, sf_dir):
    return wl.w15_start_nodes(spark)


# ---------------------------------------------------------------- planted tables and measures


@query("SELECT f0, f1, f2, grp FROM (" + planted.planted_one_sql(200) + ")")
def planted_one(spark, sf_dir):
    return planted.planted_one(spark, sf_dir).select("f0", "f1", "f2", "grp")


@query("SELECT f0, f1, f2, grp FROM (" + planted.planted_two_sql(200) + ")")
def planted_two(spark, sf_dir):
    return planted.planted_two(spark, sf_dir)


@query(planted.planted_one_sql(200, 6))
def planted_wide(spark, sf_dir):
    return planted.planted_one(spark, sf_dir, 200, 6)


@query(planted.drawn_sets_sql("orders", "o_orderkey"))
def two_sets(spark, sf_dir):
    """Two sets of tuples, one for each order, in the ratio of 1,000 to 1,100."""
    return planted.drawn_sets(load(spark, sf_dir, "orders"), "o_orderkey")


def _purity_sql(extra: int, rounds: int, redundant: int = 0) -> str:
    fields = [f"f{i}" for i in range(3 + redundant)]
    ctes, last = sqlgen.rounds_sql(len(fields), "sum", rounds, sqlgen.start_sql("uniform", len(fields)))
    return f"""WITH {sqlgen.tuples_sql(planted.planted_one_sql(extra, redundant), fields)},
{ctes}, r AS (SELECT field, value, row_number() OVER (PARTITION BY field ORDER BY round(w1, 6) DESC, value) AS rank FROM {last})
SELECT CAST({extra} AS INTEGER) AS extra, CAST({rounds} AS INTEGER) AS rounds, round(count(*) / 30.0, 6) AS purity FROM r WHERE rank <= 10 AND field < 3 AND TRY_CAST(value AS BIGINT) < 10"""


@query(" UNION ALL ".join(f"SELECT * FROM ({_purity_sql(e, 2)})" for e in (50, 200)))
def purity_rounds(spark, sf_dir):
    truth, out = planted.truth(spark, {"A": range(10)}), []
    for extra in (50, 200):
        enc = encode(planted.planted_one(spark, sf_dir, extra), ["f0", "f1", "f2"])
        out.append((extra, 2, round(measures.purity(enc, run(enc, init_uniform(enc), Spec(Combiner.sum()), 2).weights, truth), 6)))
    return rows_of(spark, out, "extra int, rounds int, purity double")


@query()
def planted_cluster(spark, sf_dir):
    """iter, purity of the largest-magnitude rule on the planted cluster."""
    return rows_of(spark, [(i, round(p, 9)) for i, p in enumerate(wl.w02_planted_cluster(spark, sf_dir, rounds=5))], "iter long, purity double")


@query()
def separation_rounds(spark, sf_dir):
    return rows_of(spark, [(i * 4, s) for i, s in enumerate(wl.w03_two_clusters(spark, sf_dir, rounds=8, every=4, ortho="field"))], "iter long, separation double")


@query()
def rule_comparison(spark, sf_dir):
    """rule, iters to 90 % of the larger set (-1: not within the rounds), monotone."""
    out, enc = [], encode(planted.two_sets(spark), ["f0", "f1", "f2"])
    for rule in ("absmax", "power5", "power3", "power2", "sum", "product"):
        shares = wl.w05_rule_comparison(spark, rule, enc=enc)
        n = measures.iters_to(shares)
        out.append((rule, -1 if n is None else n, measures.is_monotone(shares)))
    return rows_of(spark, out, "rule string, iters int, monotone boolean")


@query()
def redundant_columns(spark, sf_dir):
    return rows_of(spark, [(c, round(wl.w04_redundant_columns(spark, sf_dir, c), 9)) for c in (0, 3)], "columns int, purity double")


@query("SELECT f0, f1, f2, f3, f4, f5, grp FROM (" + planted.planted_random_sql(200, 3) + ")")
def planted_random(spark, sf_dir):
    return planted.planted_random(spark, sf_dir)


@query()
def random_columns(spark, sf_dir):
    """Purity after ten rounds beside columns of random attributes, averaged over four starts."""
    got = [(c, wl.w04_random_columns(spark, sf_dir, c, 200, starts=4)) for c in (0, 3)]
    return rows_of(spark, [(c, round(sum(x) / len(x), 9)) for c, x in got], "columns int, purity double")


# ---------------------------------------------------------------- baselines


@query()
def spectral_partition(spark, sf_dir):
    edges = _trade(spark, sf_dir).withColumn("cnt", F.lit(1))
    w = baselines.spectral_partition(edges, m=2, iters=12)
    return w.select("node", F.round("w1", 4).alias("w1"), F.round(F.abs("w2"), 4).alias("w2"))


@query(f"WITH {sqlgen.tuples_sql(PARTS, PF)}, p AS (" + " UNION ALL ".join(f"SELECT '{PF[i]}' AS a_field, f{i} AS a, '{PF[j]}' AS b_field, f{j} AS b, CAST(sum(cnt) AS BIGINT) AS support FROM t GROUP BY f{i}, f{j}" for i in range(3) for j in range(3) if i != j) + ") SELECT a_field, a, b_field, b, support, round(support / freq, 6) AS confidence FROM p JOIN nodes ON field_name = a_field AND value = a WHERE support >= 5 AND round(support / freq, 6) >= 0.05")
def association_rules(spark, sf_dir):
    return baselines.association_rules(wl.encoded(spark, sf_dir, wl.PARTS, PF), 5, 0.05)


@query(f"""WITH {sqlgen.tuples_sql(PARTS, PF)}, c AS MATERIALIZED (SELECT f1 AS v, 0 AS fld, f0 AS o, CAST(sum(cnt) AS BIGINT) AS n FROM t GROUP BY 1, 3 UNION ALL SELECT f1, 2, f2, CAST(sum(cnt) AS BIGINT) FROM t GROUP BY 1, 3),
s AS (SELECT v, count(*) AS k, sum(n * n)::DOUBLE AS q FROM c GROUP BY 1), j AS (SELECT x.v AS a, y.v AS b, count(*) AS shared, sum(x.n * y.n) AS dot FROM c x JOIN c y ON x.fld = y.fld AND x.o = y.o AND x.v < y.v GROUP BY 1, 2)
SELECT a, b, round(shared / (sa.k + sb.k - shared), 6) AS jaccard, round(dot / sqrt(sa.q * sb.q), 6) AS cosine FROM j JOIN s sa ON sa.v = a JOIN s sb ON sb.v = b""")
def context_similarity(spark, sf_dir):
    return baselines.context_similarity(wl.encoded(spark, sf_dir, wl.PARTS, PF), "p_type")


@query("SELECT CAST(p_brand AS VARCHAR) AS p_brand, CAST(p_type AS VARCHAR) AS p_type, count(*) AS support, CAST(grouping_id(p_brand, p_type) AS BIGINT) AS level FROM part GROUP BY CUBE (p_brand, p_type) HAVING count(*) >= 10")
def cross_support(spark, sf_dir):
    return baselines.cross_support(load(spark, sf_dir, "part"), ["p_brand", "p_type"], 10)


@query("WITH w AS (SELECT event_id, event_type AS first, unnest([lead(event_type, 1) OVER s, lead(event_type, 2) OVER s, lead(event_type, 3) OVER s]) AS second FROM events WINDOW s AS (PARTITION BY user_id ORDER BY ts, event_id)) SELECT first, second, count(DISTINCT event_id) AS support FROM w WHERE second IS NOT NULL GROUP BY 1, 2")
def episodes(spark, sf_dir):
    return baselines.episodes(load(spark, sf_dir, "events"), ["ts", "event_id"], "event_type", 4, ["user_id"])


@query("""WITH l AS (SELECT event_id, event_type AS first, lead(event_type, 1) OVER s AS x, lead(event_type, 2) OVER s AS y, lead(event_type, 3) OVER s AS z FROM events WINDOW s AS (PARTITION BY user_id ORDER BY ts, event_id)),
 p AS (SELECT event_id, first, x AS second, y AS third FROM l UNION ALL SELECT event_id, first, x, z FROM l UNION ALL SELECT event_id, first, y, z FROM l)
SELECT first, second, third, count(DISTINCT event_id) AS support FROM p WHERE second IS NOT NULL AND third IS NOT NULL GROUP BY 1, 2, 3""")
def episode_triples(spark, sf_dir):
    return baselines.episode_triples(load(spark, sf_dir, "events"), ["ts", "event_id"], "event_type", 4, ["user_id"])


@query()
def k_modes(spark, sf_dir):
    rows, _, _ = baselines.k_modes(load(spark, sf_dir, "part"), PF, 4, 3)
    return rows.groupBy("cluster").agg(F.sum("cnt").alias("rows"), F.sum(F.col("cnt") * F.col("distance")).alias("cost"))


@query()
def frequent_hypergraph(spark, sf_dir):
    rows = load(spark, sf_dir, "part").select(F.array(F.concat(F.lit("b:"), "p_brand"), F.concat(F.lit("t:"), "p_type"), F.concat(F.lit("s:"), F.col("p_size").cast("string"))).alias("items"))
    return baselines.frequent_hypergraph(rows, "items", 0.004, 2)


@query()
def frequent_sets(spark, sf_dir):
    rows = load(spark, sf_dir, "part").select(F.array("p_brand", "p_type").alias("items"))
    sets, _ = baselines.frequent_sets(rows, "items", 0.005)
    return sets.select(F.array_join(F.array_sort("items"), "|").alias("items"), "freq")


SQL["frequent_sets"] = "WITH n AS (SELECT count(*) AS n FROM part), s AS (SELECT p_brand AS items, count(*) AS freq FROM part GROUP BY 1 UNION ALL SELECT p_type, count(*) FROM part GROUP BY 1 UNION ALL SELECT CASE WHEN p_brand < p_type THEN p_brand || '|' || p_type ELSE p_type || '|' || p_brand END, count(*) FROM part GROUP BY p_brand, p_type) SELECT items, freq FROM s, n WHERE freq >= ceil(0.005 * n)"


@query()
def onehot_pca(spark, sf_dir):
    enc = wl.encoded(spark, sf_dir, wl.PARTS, PF)
    return ro.named(enc, baselines.onehot_pca(enc, 2, 5), 4).select("field_name", "value", "w1", "w2")


@query()
def brute_bisection(spark, sf_dir):
    enc = wl.encoded(spark, sf_dir, wl.FLAGS, wl.FLAGS_FIELDS)
    cut, half = baselines.brute_bisection(enc)
    return rows_of(spark, [(cut, len(half))], "crossing long, half int")


@query()
def timing_run(spark, sf_dir):
    """Ten rounds, four non-principal basins, five fields of every lineitem row."""
    return wl.w06_timing_run(spark, sf_dir)


def _more() -> None:
    from catflow.twins import twins

    SQL.update(twins(_TRADE))


_more()
