"""SQL twins of the queries that run several rounds, several basins or several starts: rounds unrolled, measures in SQL."""

from __future__ import annotations

from catflow import oracle as gen
from catflow import planted
from catflow import workloads as wl
from catflow.operators.basins import starts_needed
from catflow.sources.tables import plain_sql
from catflow.theory import larger_wins_bound

TWO, TF = plain_sql(wl.TWO), wl.TWO_FIELDS
PARTS, PF = plain_sql(wl.PARTS), wl.PARTS_FIELDS
LEAD = "lead({0}, 1) OVER w AS e1, lead({0}, 2) OVER w AS e2, lead({0}, 3) OVER w AS e3, lead(1, 3) OVER w AS more"
ROLES = f"SELECT e0, e1, e2, e3 FROM (SELECT role AS e0, {LEAD.format('role')} FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)) WHERE more IS NOT NULL"
VISITS = """SELECT user_id, json_extract_string(props, '$.k') AS k, hour, next_hour FROM (
 SELECT user_id, props, hour(ts) AS hour, lead(hour(ts)) OVER (ORDER BY ts, event_id) AS next_hour FROM events) WHERE next_hour IS NOT NULL"""


def iterated(base: str, fields: list[str], rule: str, rounds: int, start: str, *, cols: tuple[str, ...] = ("w1",), signed: bool = False, **options) -> str:
    """WITH ... up to r: field, field_name, value, freq and rounded weights of the last round."""
    ctes, last = gen.rounds_sql(len(fields), rule, rounds, start, cols=cols, **options)
    source = f"({gen.signed_sql(last, list(cols))})" if signed else last
    out = ", ".join(f"round({c}, 6) + 0.0 AS {c}" for c in cols)
    return f"WITH {gen.tuples_sql(base, fields)},\n{ctes},\nr AS MATERIALIZED (SELECT n.field, n.field_name, n.value, n.freq, {out} FROM {source} JOIN nodes n USING (field, value))"


def top_sql(q: int, c: str = "w1", source: str = "r", more: str = "") -> str:
    """The q heaviest values of each field."""
    return f"""SELECT * FROM (SELECT {more}field_name, row_number() OVER (PARTITION BY field ORDER BY {c} DESC, value) AS rank, value, {c} AS weight,
 round({c} * {c} / nullif(sum({c} * {c}) OVER (PARTITION BY field), 0), 6) AS weight_share, round(abs({c}) / nullif(sum(abs({c})) OVER (PARTITION BY field), 0), 6) AS l1_share FROM {source}) WHERE rank <= {q}"""


def ends_sql(q: int, c: str = "w2") -> str:
    """The q values of each field at either end."""
    side = lambda s, order, sign: f"SELECT * FROM (SELECT field, field_name, '{s}' AS side, row_number() OVER (PARTITION BY field ORDER BY {c} {order}, value) AS rank, value, {c} AS weight FROM r WHERE {c} {sign} 0) WHERE rank <= {q}"
    return f"{side('+', 'DESC', '>')} UNION ALL {side('-', 'ASC', '<')}"


def _pair(base: str, fields: list[str], rounds: int, rule: str = "absmax", ortho: str = "field", seeds=(1, 2), signed: bool = True, by_field: bool = True) -> str:
    """Two configurations from random starts."""
    return iterated(base, fields, rule, rounds, gen.start_sql("many", len(fields), list(seeds), by_field), cols=("w1", "w2"), ortho=ortho, signed=signed)


def basins() -> dict[str, str]:
    regions = "SELECT unnest([0, 1]) AS field, n_name AS value, CAST(n_regionkey AS VARCHAR) AS grp FROM nation"
    five = tuple(f"w{i}" for i in range(1, 6))
    two, trade = _pair(TWO, TF, 8), _pair(TWO, TF[:2], 10, by_field=False)
    sides = ", s AS MATERIALIZED (SELECT field, value, CAST(sign(w2) AS INTEGER) AS side FROM r), z AS (SELECT t.*, a.side AS s0, b.side AS s1 FROM t JOIN s a ON a.field = 0 AND a.value = f0 JOIN s b ON b.field = 1 AND b.value = f1)"
    # signs come from the weights before rounding
    trade = trade.replace("round(w2, 6) + 0.0 AS w2", "w2")
    kind = """CASE WHEN least(s0, s1) < 0 AND greatest(s0, s1) > 0 THEN 'crossing' WHEN greatest(s0, s1) > 0 THEN CASE WHEN least(s0, s1) > 0 THEN 'inside +' ELSE 'partly +' END
 WHEN least(s0, s1) < 0 THEN CASE WHEN greatest(s0, s1) < 0 THEN 'inside -' ELSE 'partly -' END ELSE 'neutral' END"""
    dot = lambda x, y: f"({x}.w1 * {y}.w1 + {x}.w2 * {y}.w2)"
    docs = _pair(plain_sql(wl.DOC_FIELDS), ["lang", "source", "quality", "toxic"], 20, ortho="global")
    points = " UNION ALL ".join(f"SELECT tuple, cnt, {i} AS position, f{i} AS value, w2 AS y FROM p JOIN r ON r.field = {i} AND r.value = f{i}" for i in range(4))
    return {
        "document_plot": docs + f", p AS (SELECT * FROM (SELECT *, {gen.string_number_sql('concat_ws(chr(124), f0, f1, f2, f3)')} AS tuple FROM t) WHERE tuple % 100 < 5) {points}",
        "basins_five": iterated(TWO, TF, "absmax", 5, gen.start_sql("many", 4, [1, 2, 3, 4, 5]), cols=five, ortho="global", signed=True) + f" SELECT field_name, value, {', '.join(five)} FROM r",
        "region_split": _pair(TWO, TF, 12) + f" SELECT field_name, r.value, grp AS region, CAST(sign(w2) AS INTEGER) AS side FROM r JOIN ({regions}) g ON g.field = r.field AND g.value = r.value",
        "ends_ten": two + f" SELECT field_name, side, rank, value, weight FROM ({ends_sql(10)})",
        "end_purity": two + f""", c AS (SELECT side, grp, count(*) AS n FROM ({ends_sql(5)}) e JOIN ({regions}) g ON g.field = e.field AND g.value = e.value GROUP BY 1, 2)
 SELECT side, CAST(sum(n) AS BIGINT) AS nodes, arg_max(grp, n * 100 + CAST(grp AS BIGINT)) AS main, round(max(n) / sum(n), 6) AS share FROM c GROUP BY side""",
        "node_similarity": two.replace("round(w1, 6) + 0.0 AS w1", "w1").replace("round(w2, 6) + 0.0 AS w2", "w2") + f""", v AS MATERIALIZED (SELECT value, w1, w2 FROM r WHERE field = 0 ORDER BY freq DESC, value LIMIT 50)
 SELECT a.value AS a, b.value AS b, round({dot('a', 'b')} / nullif(sqrt({dot('a', 'a')} * {dot('b', 'b')}), 0), 6) + 0.0 AS similarity FROM v a JOIN v b ON a.value < b.value""",
        "partition_quality": trade + sides + f" SELECT kind, CAST(sum(cnt) AS BIGINT) AS tuples, round(sum(cnt) / (SELECT sum(cnt) FROM z), 6) AS share FROM (SELECT *, {kind} AS kind FROM z) GROUP BY kind",
        "dense_tuples": trade + sides + " SELECT f0 AS cust_nation, f1 AS supp_nation, cnt, s0 AS side FROM z WHERE s0 = s1 AND s0 <> 0",
        "page_languages": _pair(plain_sql(wl.PAGE_FIELDS), ["host", "path_lang", "html_lang"], 20, ortho="global") + " SELECT field_name, value, w2 FROM r WHERE field > 0",
        "people_venue_year": _pair(plain_sql(wl.PEOPLE), ["person", "other_person", "p_brand", "year"], 3, ortho="global") + f" SELECT field_name, side, rank, value, weight FROM ({ends_sql(5)})",
    }


def readings() -> dict[str, str]:
    uniform = lambda base, fields, rule, rounds: iterated(base, fields, rule, rounds, gen.start_sql("uniform", len(fields)))
    states, _ = gen.rounds_sql(4, "absmax", 3, gen.start_sql("uniform", 4))
    all_ = " UNION ALL ".join(f"SELECT {i} AS iter, n.field, n.field_name, n.value, round(w1, 6) + 0.0 AS w1 FROM x{i} JOIN nodes n USING (field, value)" for i in range(4))
    four = top_sql(5, source="r", more="iter, ").replace("PARTITION BY field", "PARTITION BY iter, field")
    over = iterated(TWO, TF, "product", 4, gen.start_sql("over", 4, (0, "__NATION__"))).replace("'__NATION__'", "(SELECT n_name FROM nation WHERE n_nationkey = 0)")
    words = r"""WITH inc AS MATERIALIZED (SELECT DISTINCT doc_id AS s, n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '(\w+)')) AS n FROM documents)),
 x0 AS MATERIALIZED (SELECT n, 1.0 / sqrt(count(*) OVER ()) AS w FROM (SELECT DISTINCT n FROM inc))"""
    for i in range(3):
        words += f""", s{i} AS (SELECT s, sum(w) AS total, count(*) AS size FROM inc JOIN x{i} USING (n) GROUP BY s),
 y{i} AS (SELECT n, sum(total - w) AS w FROM inc JOIN x{i} USING (n) JOIN s{i} USING (s) WHERE size > 1 GROUP BY n),
 x{i + 1} AS MATERIALIZED (SELECT n, w / sqrt(sum(w * w) OVER ()) AS w FROM (SELECT x{i}.n, coalesce(y{i}.w, 0) AS w FROM x{i} LEFT JOIN y{i} USING (n)))"""
    unit = lambda seed: gen.hash_unit_sql(gen.string_number_sql("n"), seed)
    apart = lambda source: gen.orthogonal_sql(source, ["w1", "w2"], "global", 1)
    whole = lambda source: gen.scaled_sql(source, "l2", "global", ["w1", "w2"])
    baskets = f"""WITH inc AS MATERIALIZED (SELECT DISTINCT l_orderkey AS s, CAST(l_partkey AS VARCHAR) AS n FROM lineitem),
 x0 AS MATERIALIZED ({apart(whole(f"SELECT 0 AS field, n AS value, {unit(5)} AS w1, {unit(6)} AS w2 FROM (SELECT DISTINCT n FROM inc)"))}),
 a AS (SELECT s, sum(w1) AS t1, sum(w2) AS t2, count(*) AS size FROM inc JOIN x0 ON n = value GROUP BY s),
 y AS (SELECT value, sum(t1 - w1) AS w1, sum(t2 - w2) AS w2 FROM inc JOIN x0 ON n = value JOIN a USING (s) WHERE size > 1 GROUP BY value),
 x1 AS ({apart(whole("SELECT 0 AS field, x0.value, coalesce(y.w1, 0) AS w1, coalesce(y.w2, 0) AS w2 FROM x0 LEFT JOIN y USING (value)"))})
 SELECT value, round(w1, 6) + 0.0 AS w1, round(w2, 6) + 0.0 AS w2 FROM x1"""
    steps = f"SELECT e0, e1, e2, e3 FROM (SELECT event_type AS e0, {LEAD.format('event_type')} FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE more IS NOT NULL"
    return {
        "set_basins_round1": baskets,
        "event_window_basin": uniform(steps, ["e0", "e1", "e2", "e3"], "product", 8) + " " + top_sql(3),
        "step_power2": gen.weights_sql(PARTS, PF, "power2", 1),
        "trajectory": f"WITH {gen.tuples_sql(TWO, TF)},\n{states},\nr AS ({all_}) SELECT iter, field_name, rank, value, weight FROM ({four})",
        "over_nation": over + " " + top_sql(10),
        "window_basin": uniform(ROLES, ["e0", "e1", "e2", "e3"], "product", 8) + " " + top_sql(3),
        "login_visits": uniform(VISITS, ["user_id", "k", "hour", "next_hour"], "absmax", 10) + " " + top_sql(5),
        "sale_fields": uniform(plain_sql(wl.SALES), ["p_brand", "p_name", "s_name", "c_mktsegment", "month"], "absmax", 10) + " " + top_sql(5),
        "token_sums": words + """, l AS (SELECT n, arg_max(lang, (c, lang)) AS lang FROM (SELECT n, lang, count(*) AS c FROM inc JOIN documents ON s = doc_id GROUP BY 1, 2) GROUP BY 1)
 SELECT n AS word, round(w, 6) + 0.0 AS weight, lang FROM (SELECT * FROM x3 ORDER BY round(w, 9) DESC, n LIMIT 20) JOIN l USING (n)""",
    }


def _halts(base: str, fields: list[str], start: str, rounds: int, tol: float) -> str:
    """Where the sum rule stops: the first round that repeats one of the four before it."""
    ctes, _ = gen.rounds_sql(len(fields), "sum", rounds, start)
    near = " UNION ALL ".join(f"SELECT {n} AS iters, {p} AS period, max(abs(a.w1 - b.w1)) AS gap FROM x{n} a JOIN x{n - p} b USING (field, value)" for n in range(1, rounds + 1) for p in range(1, 5) if n >= p)
    return f"""WITH {gen.tuples_sql(base, fields)},\n{ctes},
h AS (SELECT iters, period FROM ({near}) WHERE gap <= {tol!r} UNION ALL SELECT {rounds + 1}, 0 ORDER BY iters, period LIMIT 1)
SELECT 0 AS run_id, 1 AS basin, CASE period WHEN 0 THEN 'open' WHEN 1 THEN 'fixed' ELSE 'cycle' END AS kind, period, least(iters, {rounds}) AS iters FROM h"""


def stops() -> dict[str, str]:
    signed = f"SELECT field, value, w1 * 2.0 - 1.0 AS w1 FROM ({gen.start_sql('random', 2, 3)})"
    return {
        "cycle_two_fields": _halts(TWO, TF[:2], signed, 60, 1e-6),
        "early_stop": _halts(TWO, TF, gen.start_sql("uniform", 4), 40, 1e-9),
    }


def _shares(base: str, fields: list[str], rule: str, rounds: int, start: str, q: int, known: str, every: int = 1, scale: str = "1.0", cols: tuple[str, ...] = ("w1",), **options) -> str:
    """iter, share: known values (a condition) among the q heaviest of their fields, over all known ones, every few rounds."""
    ctes, _ = gen.rounds_sql(len(fields), rule, rounds, start, cols=cols, **options)
    each = " UNION ALL ".join(f"SELECT {i} AS iter, field, value, row_number() OVER (PARTITION BY field ORDER BY round(w1, 6) DESC, value) AS rank FROM x{i}" for i in range(0, rounds + 1, every))
    return f"SELECT iter, count(*) FILTER (rank <= {q} AND field < 3 AND {known}) * {scale} AS share FROM (WITH {gen.tuples_sql(base, fields)},\n{ctes}\n{each}) GROUP BY iter"


def accuracy() -> dict[str, str]:
    three = ["f0", "f1", "f2"]
    purity = lambda extra, columns, rounds: _shares(planted.planted_one_sql(extra, columns), [f"f{i}" for i in range(3 + columns)], "absmax", rounds, gen.start_sql("random", 3, 1), 10, "TRY_CAST(value AS BIGINT) < 10", scale="1.0 / 30")
    wide = " UNION ALL ".join(f"SELECT {c} AS columns, round(share, 9) AS purity FROM ({purity(200, c, 10)}) WHERE iter = 10" for c in (0, 3))
    four = []
    for n in (0, 3):
        names, cols = [f"f{i}" for i in range(3 + n)], ("w1", "w2", "w3", "w4")
        ctes, last = gen.rounds_sql(3 + n, "absmax", 10, gen.start_sql("many", 3 + n, [1 + 17 * s for s in range(4)]), cols=cols)
        ranks = " UNION ALL ".join(f"SELECT field, value, row_number() OVER (PARTITION BY field ORDER BY round({c}, 6) DESC, value) AS rank FROM {last}" for c in cols)
        four.append(f"SELECT {n} AS columns, round(count(*) FILTER (rank <= 10 AND field < 3 AND TRY_CAST(value AS BIGINT) < 10) / 120.0, 9) AS purity FROM (WITH {gen.tuples_sql(planted.planted_random_sql(200, n), names)},\n{ctes}\n{ranks})")
    x, _ = gen.rounds_sql(3, "absmax", 8, gen.start_sql("many", 3, [1, 2]), cols=("w1", "w2"), ortho="field")
    both = lambda n: f"""SELECT {n} AS iter, (abs(sum(CASE WHEN side = '+' THEN g END) ) + abs(sum(CASE WHEN side = '-' THEN g END))) / 60.0 AS separation FROM (
 SELECT side, CASE WHEN CAST(value AS BIGINT) < 10 THEN 1 WHEN CAST(value AS BIGINT) < 20 THEN -1 ELSE 0 END AS g FROM (
 SELECT value, '+' AS side, row_number() OVER (PARTITION BY field ORDER BY w DESC, value) AS rank FROM (SELECT field, value, round(w2, 6) AS w FROM x{n}) WHERE w > 0
 UNION ALL SELECT value, '-', row_number() OVER (PARTITION BY field ORDER BY w, value) FROM (SELECT field, value, round(w2, 6) AS w FROM x{n}) WHERE w < 0) WHERE rank <= 10)"""  # noqa: E731
    rules = " UNION ALL ".join(
        f"""SELECT '{rule}' AS rule, coalesce(min(iter) FILTER (share >= 0.9), -1) AS iters, bool_and(coalesce(share >= before - 1e-12, TRUE)) AS monotone
 FROM (SELECT *, lag(share) OVER (ORDER BY iter) AS before FROM ({_shares(planted.two_sets_sql(), three, rule, 12, gen.start_sql('random', 3, 1), 20, "CAST(value AS BIGINT) >= 40", scale="1.0 / 120 * 40 / 20")}))"""
        for rule in ("absmax", "power5", "power3", "power2", "sum", "product")
    )
    return {
        "planted_cluster": f"SELECT iter, round(share, 9) AS purity FROM ({purity(200, 0, 5)})",
        "redundant_columns": wide,
        "random_columns": " UNION ALL ".join(four),
        "separation_rounds": f"WITH {gen.tuples_sql('SELECT f0, f1, f2 FROM (' + planted.planted_two_sql(200) + ')', three)},\n{x}\n" + " UNION ALL ".join(both(n) for n in (0, 4, 8)),
        "rule_comparison": rules,
    }


def starts() -> dict[str, str]:
    """Many starts: who wins, and which end states are nearly parallel."""
    three = ["f0", "f1", "f2"]

    def who_wins(crossings: int) -> str:
        out = []
        for a, b in ((2, 1), (3, 2), (4, 2)):
            cols = tuple(f"w{i}" for i in range(1, 33))
            ctes, last = gen.rounds_sql(3, "product", 6, gen.start_sql("many", 3, list(range(1, 33))), cols=cols)
            sums = " UNION ALL ".join(f"SELECT sum(CASE WHEN value LIKE 'A%' THEN {c} END) AS a, sum(CASE WHEN value LIKE 'B%' THEN {c} END) AS b FROM {last}" for c in cols)
            base = planted.complete_union_sql(a, b, crossings=crossings)
            out.append(f"SELECT {a} AS a, {b} AS b, 32 AS starts, avg(CASE WHEN a > b THEN 1.0 ELSE 0.0 END) AS larger, {larger_wins_bound(a, b)!r}::DOUBLE AS bound FROM (WITH {gen.tuples_sql(base, three)},\n{ctes}\n{sums})")
        return " UNION ALL ".join(out)

    def measured(base: str, fields: list[str], eps: float, most: int, rounds: int) -> str:
        n = starts_needed(eps, most)
        cols = tuple(f"w{i}" for i in range(1, n + 1))
        ctes, last = gen.rounds_sql(len(fields), "product", rounds, gen.start_sql("many", len(fields), [1 + 31 * i for i in range(n)]), cols=cols)
        long = " UNION ALL ".join(f"SELECT {i + 1} AS run, field, value, {c} AS w FROM {last}" for i, c in enumerate(cols))
        return f"""WITH {gen.tuples_sql(base, fields)},\n{ctes}, e AS MATERIALIZED ({long}),
d AS MATERIALIZED (SELECT a.run AS p, b.run AS q, sum(a.w * b.w) AS dot FROM e a JOIN e b USING (field, value) GROUP BY 1, 2),
s AS (SELECT p AS run, sqrt(dot) AS size FROM d WHERE p = q),
k AS MATERIALIZED (SELECT d.p, d.q FROM d JOIN s a ON a.run = d.p JOIN s b ON b.run = d.q WHERE d.p = d.q OR dot / nullif(a.size * b.size, 0) > 0.99),
l0 AS (SELECT p AS run, p AS basin_id FROM k GROUP BY 1), {", ".join(f"l{i + 1} AS MATERIALIZED (SELECT p AS run, min(basin_id) AS basin_id FROM k JOIN l{i} ON run = q GROUP BY 1)" for i in range(6))}, j AS (SELECT basin_id FROM l6)
SELECT basin_id, count(*) AS runs, round(count(*) / {float(n)}, 6) AS measure FROM j GROUP BY 1"""

    return {
        "five_region_basins": measured(plain_sql(wl.FIVE), TF, 0.2, 5, 12),
        "complete_union_starts": who_wins(0),
        "crossing_union_starts": who_wins(2),
        "basin_measure": measured(planted.complete_union_sql(4, 2), three, 0.25, 4, 12),
        "basin_discovery": measured(TWO, TF, 0.5, 4, 6),
        "masking_basins": _masked(plain_sql(wl.DOC_FIELDS), ["lang", "source", "quality", "toxic"], "en", "'lang=en'"),
        "masking_trade": _masked(TWO, TF, "__NATION__", "'cust_nation=' || '__NATION__'").replace("'__NATION__'", "(SELECT n_name FROM nation WHERE n_nationkey = 0)"),
    }


def _masked(base: str, fields: list[str], value: str, label: str) -> str:
    """Distinct basins of six starts with and without a value of the first field."""
    masks = []
    for name, hidden in (("'none'", ()), (label, ((0, (value,)),))):
        tops, chains = [], []
        for s in range(6):
            ctes, last = gen.rounds_sql(4, "product", 10, gen.start_sql("random", 4, 11 + s), masks=hidden, name=f"s{s}")
            chains.append(ctes)
            tops.append(f"SELECT {s} AS s, string_agg(value, '|' ORDER BY field) AS top FROM (SELECT field, value, row_number() OVER (PARTITION BY field ORDER BY round(w1, 3) DESC, value) AS rank FROM {last}) WHERE rank = 1")
        joined = ",\n".join(chains)
        masks.append(f"SELECT {name} AS masked, count(DISTINCT top) AS basins FROM (WITH {gen.tuples_sql(base, fields)},\n{joined}\n{' UNION ALL '.join(tops)})")
    return " UNION ALL ".join(masks)


def contrasted(trade: str) -> dict[str, str]:
    """The approaches that weight propagation is contrasted with; trade: SQL of the graph's edges in one direction."""
    both = ["w1", "w2"]
    unit = lambda source: gen.scaled_sql(source, "l2", "global", both)
    apart = lambda source: unit(gen.orthogonal_sql(source, both, "global", 1))
    hashed = lambda number, seed: gen.hash_unit_sql(number, seed)
    start = f"SELECT 0 AS field, src AS value, 1.0::DOUBLE AS w1, {hashed(gen.string_number_sql('src'), 2)} AS w2 FROM e GROUP BY src"
    spectral = f"WITH o AS ({trade}), e AS MATERIALIZED (SELECT src, dst FROM o UNION ALL SELECT dst, src FROM o), s AS MATERIALIZED (SELECT max(n)::DOUBLE AS c FROM (SELECT count(*) AS n FROM e GROUP BY src)), x0 AS MATERIALIZED ({apart(start)})"
    for i in range(12):
        sums = f"SELECT src AS value, sum(w1) AS a1, sum(w2) AS a2 FROM e JOIN x{i} ON dst = value GROUP BY src"
        spectral += f",\nx{i + 1} AS MATERIALIZED ({apart(f'SELECT field, value, a1 + w1 * c AS w1, a2 + w2 * c AS w2 FROM x{i} JOIN ({sums}) USING (value), s')})"
    pairs = " UNION ALL ".join(f"SELECT {i} AS field, f{i} AS value, {j} AS of, f{j} AS ov, sum(cnt) AS n FROM t GROUP BY f{i}, f{j}" for i in range(3) for j in range(3) if i != j)
    number = f"({gen.string_number_sql('value')} + field)"
    axes = f"WITH {gen.tuples_sql(PARTS, PF)}, p AS MATERIALIZED ({pairs}), c AS (SELECT sum(cnt)::DOUBLE AS all_ FROM t), x0 AS MATERIALIZED ({apart(f'SELECT field, value, {hashed(number, 3)} - 0.5 AS w1, {hashed(number, 4)} - 0.5 AS w2 FROM nodes')})"
    for i in range(5):
        sums = f"SELECT p.field, p.value, sum(n * w1) AS a1, sum(n * w2) AS a2 FROM p JOIN x{i} x ON x.field = of AND x.value = ov GROUP BY 1, 2"
        mean = f"SELECT sum(freq * w1) AS m1, sum(freq * w2) AS m2 FROM x{i} JOIN nodes USING (field, value)"
        axes += f",\nx{i + 1} AS MATERIALIZED ({apart(f'SELECT field, value, a1 + freq * w1 - freq * m1 / all_ AS w1, a2 + freq * w2 - freq * m2 / all_ AS w2 FROM x{i} JOIN nodes USING (field, value) JOIN ({sums}) USING (field, value), ({mean}), c')})"
    modes = f"WITH {gen.tuples_sql(PARTS, PF)}, m0 AS MATERIALIZED (SELECT row_number() OVER (ORDER BY cnt DESC, f0, f1, f2) - 1 AS c, f0, f1, f2 FROM t ORDER BY c LIMIT 4)"
    for i in range(3):
        apart_ = " + ".join(f"CAST(t.f{j} IS DISTINCT FROM m.f{j} AS INTEGER)" for j in range(3))
        modes += f",\nr{i} AS MATERIALIZED (SELECT f0, f1, f2, cnt, arg_min(c, d * 10 + c) AS c, min(d) AS d FROM (SELECT t.*, m.c, {apart_} AS d FROM t, m{i} m) GROUP BY f0, f1, f2, cnt)"
        best = ", ".join(f"coalesce((SELECT f{j} FROM r{i} WHERE r{i}.c = m.c GROUP BY f{j} ORDER BY sum(cnt) DESC, f{j} LIMIT 1), f{j}) AS f{j}" for j in range(3))
        modes += f",\nm{i + 1} AS MATERIALIZED (SELECT c, {best} FROM m{i} m)"
    bit = lambda f, v: f"(SELECT b FROM n WHERE n.field = {f} AND n.value = {v})"
    halves = f"""WITH {gen.tuples_sql(plain_sql(wl.FLAGS), wl.FLAGS_FIELDS)}, n AS MATERIALIZED (SELECT field, value, CAST(1 << (row_number() OVER (ORDER BY field, value) - 1) AS BIGINT) AS b FROM nodes),
 k AS (SELECT cnt, {' | '.join(bit(i, f'f{i}') for i in range(3))} AS mask FROM t), s AS (SELECT range AS side FROM range(1 << (SELECT count(*) FROM n)) WHERE range % 2 = 1 AND bit_count(range) = (SELECT count(*) // 2 FROM n)),
 z AS (SELECT side, sum(CASE WHEN mask & side = mask OR mask & side = 0 THEN 0 ELSE cnt END) AS cut FROM k, s GROUP BY side)
 SELECT CAST(min(cut) AS BIGINT) AS crossing, (SELECT count(*) // 2 FROM n) AS half FROM z"""
    return {
        "spectral_partition": spectral + " SELECT value AS node, round(w1, 4) AS w1, round(abs(w2), 4) AS w2 FROM x12",
        "onehot_pca": axes + " SELECT field_name, value, round(w1, 4) + 0.0 AS w1, round(w2, 4) + 0.0 AS w2 FROM x5 JOIN nodes USING (field, value)",
        "k_modes": modes + " SELECT c AS cluster, CAST(sum(cnt) AS BIGINT) AS rows, CAST(sum(cnt * d) AS BIGINT) AS cost FROM r2 GROUP BY c",
        "brute_bisection": halves,
    }


def twins(trade: str) -> dict[str, str]:
    return {**basins(), **readings(), **stops(), **accuracy(), **starts(), **contrasted(trade)}
