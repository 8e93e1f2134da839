"""The same iterations as one SQL text for another engine: rounds unrolled into common table expressions."""

from __future__ import annotations

from catflow.functions.portable import hash_unit_sql, string_number_sql


def larger_sql(xs: list[str]) -> str:
    """The one of largest magnitude; of equal magnitudes the larger."""
    high, low = f"greatest({', '.join(xs)})", f"least({', '.join(xs)})"
    return f"(CASE WHEN abs({high}) >= abs({low}) THEN {high} ELSE {low} END)"


def combine_sql(rule: str, xs: list[str]) -> str:
    if rule == "product":
        return "(" + " * ".join(xs) + ")"
    if rule == "sum":
        return "(" + " + ".join(xs) + ")"
    if rule == "absmax":
        return larger_sql(xs)
    p = int(rule.removeprefix("power"))
    total = " + ".join("(" + " * ".join([x] * p) + ")" for x in xs)
    return f"(sign({total}) * pow(abs({total}), {1.0 / p!r}))"


def scaled_sql(source: str, norm: str, scope: str, cols: list[str]) -> str:
    over = "OVER (PARTITION BY field)" if scope == "field" else "OVER ()"
    size = {"l2": "sqrt(sum({c} * {c}) " + over + ")", "l1": "sum(abs({c})) " + over, "max": "max(abs({c})) " + over, "none": "1.0"}[norm]
    out = ", ".join(f"CASE WHEN {size.format(c=c)} > 0 THEN {c} / {size.format(c=c)} ELSE 0.0 END AS {c}" for c in cols)
    return f"SELECT field, value, {out} FROM ({source})"


def orthogonal_sql(source: str, cols: list[str], scope: str, k: int) -> str:
    """Each column without its parts along those before it, of length sqrt(k) (whole) or 1 (in each field); the first
    stays."""
    over, length = ("OVER (PARTITION BY field)", "1.0") if scope == "field" else ("OVER ()", f"sqrt({float(k)})")
    for i, c in enumerate(cols[1:], 1):
        along = "".join(f" - {b} * (sum({b} * {c}) {over} / sum({b} * {b}) {over})" for b in cols[:i])
        rest = ", ".join([*cols[:i], *cols[i + 1 :]])
        inner = f"SELECT field, value, {rest}, {c}{along} AS u FROM ({source})"
        source = f"SELECT field, value, {rest}, u / sqrt(sum(u * u) {over}) * {length} AS {c} FROM ({inner})"
    return source


def signed_sql(source: str, cols: list[str]) -> str:
    """Every column but the first turned so that its entry of largest magnitude is positive."""
    turned = "".join(f", {c} * (SELECT CASE WHEN arg_max({c}, round(abs({c}), 9)) < 0 THEN -1.0 ELSE 1.0 END FROM {source}) AS {c}" for c in cols[1:])
    return f"SELECT field, value, {cols[0]}{turned} FROM {source}"


def tuples_sql(base: str, fields: list[str], distinct: bool = False) -> str:
    """CTEs t (f0.., cnt) and nodes (field, value, freq)."""
    f = ", ".join(f"CAST({x} AS VARCHAR) AS f{i}" for i, x in enumerate(fields))
    cols = ", ".join(f"f{i}" for i in range(len(fields)))
    nodes = " UNION ALL ".join(f"SELECT {i} AS field, '{x}' AS field_name, f{i} AS value, CAST(sum(cnt) AS BIGINT) AS freq FROM t GROUP BY f{i}" for i, x in enumerate(fields))
    count = "CAST(1 AS BIGINT)" if distinct else "count(*)"
    return f"t AS MATERIALIZED (SELECT {cols}, {count} AS cnt FROM (SELECT {f} FROM ({base})) GROUP BY {cols}),\nnodes AS MATERIALIZED ({nodes})"


def start_sql(kind: str, k: int, arg=None, by_field: bool = True) -> str:
    """Start weights before rescaling: uniform, random (a seed), over ((field, value)), many (seeds). by_field=False:
    numbers from the value alone."""
    if kind == "uniform":
        return "SELECT field, value, 1.0::DOUBLE AS w1 FROM nodes"
    unit = lambda seed: hash_unit_sql(f"({string_number_sql('coalesce(value, ' + chr(39) * 2 + ')')}{' + field * 7919' if by_field else ''})", seed)
    if kind == "random":
        return f"SELECT field, value, {unit(arg)} AS w1 FROM nodes"
    if kind == "many":
        return "SELECT field, value, " + ", ".join(f"{unit(s)} AS w{i + 1}" for i, s in enumerate(arg)) + " FROM nodes"
    fld, value = arg
    near = " UNION ".join(f"SELECT {i} AS field, f{i} AS value FROM t WHERE f{fld} = '{value}'" for i in range(k))
    return f"SELECT n.field, n.value, CASE WHEN x.value IS NULL THEN 0.0 ELSE 1.0 END AS w1 FROM nodes n LEFT JOIN ({near}) x ON n.field = x.field AND n.value = x.value"


def rounds_sql(k: int, rule: str, rounds: int, start: str, *, norm: str = "l2", scope: str = "field", cols: tuple[str, ...] = ("w1",), masks=(), augments=(), start_norm: str | None = None, ortho: str | None = None, name: str = "") -> tuple[str, str]:
    """CTEs for the rounds and the name of the last one (field, value, w1..). ortho: columns are kept orthogonal."""
    apart = (lambda source: orthogonal_sql(source, list(cols), ortho, k)) if ortho else (lambda source: source)
    if scope == "global":
        start = scaled_sql(start, "l2", "field", list(cols))
    ctes = [f"{name}x0 AS MATERIALIZED ({apart(scaled_sql(start, start_norm or norm, scope, list(cols)))})"]
    for r in range(rounds):
        joins = "".join(f" JOIN {name}x{r} a{i} ON a{i}.field = {i} AND a{i}.value IS NOT DISTINCT FROM t.f{i}" for i in range(k))
        gathered = f"SELECT t.*, {', '.join(f'a{i}.{c} AS {c}_{i}' for c in cols for i in range(k))} FROM t{joins}"
        parts = []
        for i in range(k):
            given = ", ".join(f"sum(cnt * {combine_sql(rule, [f'{c}_{j}' for j in range(k) if j != i])}) AS {c}" for c in cols)
            parts.append(f"SELECT {i} AS field, f{i} AS value, {given} FROM {name}g{r} GROUP BY f{i}")
        ctes.append(f"{name}g{r} AS MATERIALIZED ({gathered})")
        out = scaled_sql(" UNION ALL ".join(parts), norm, scope, list(cols))
        if masks or augments:
            hidden = " OR ".join(f"(field = {f} AND value = '{v}')" for f, vs in masks for v in vs) or "FALSE"
            extra = "".join(f" + CASE WHEN field = {f} AND value = '{v}' THEN {float(a)} ELSE 0.0 END" for f, v, a in augments)
            out = f"SELECT field, value, {', '.join(f'CASE WHEN {hidden} THEN 0.0 ELSE {c} END{extra if c == cols[0] else str()} AS {c}' for c in cols)} FROM ({out})"
        ctes.append(f"{name}x{r + 1} AS MATERIALIZED ({apart(out)})")
    return ",\n".join(ctes), f"{name}x{rounds}"


def weights_sql(base: str, fields: list[str], rule: str, rounds: int, start: str = "uniform", arg=None, distinct: bool = False, select: str | None = None, **options) -> str:
    """field_name, value, weight after some rounds; or `select` over CTEs t, nodes and the last round, named {last}."""
    ctes, last = rounds_sql(len(fields), rule, rounds, start_sql(start, len(fields), arg), **options)
    tail = select or "SELECT n.field_name, n.value, round(w1, 6) + 0.0 AS weight FROM {last} JOIN nodes n USING (field, value)"
    return f"WITH {tuples_sql(base, fields, distinct)},\n{ctes}\n{tail.replace('{last}', last)}"


