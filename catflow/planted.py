"""Tables with planted groups, by arithmetic alone, so that other engines can rebuild them."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from catflow.functions.portable import hash_bucket, hash_bucket_sql
from catflow.sources.tables import load, settle

BACKGROUND = """SELECT l_partkey % 1000 AS f0, (7 * l_orderkey + 131 * l_suppkey) % 1000 AS f1, CAST(round(l_extendedprice * 100) AS BIGINT) % 1000 AS f2,
 l_quantity AS q, l_discount AS d, l_tax AS t, l_linenumber AS ln, l_suppkey AS sk, month(l_shipdate) AS mo
 FROM {lineitem} ORDER BY l_orderkey, l_partkey, l_suppkey, l_extendedprice LIMIT 5000"""
ROWS, WIDTH = 5000, 1000
#: Real columns without relation to the planted groups, as whole numbers.
IRRELEVANT = ("CAST(q AS BIGINT)", "CAST(round(d * 100) AS BIGINT)", "CAST(round(t * 100) AS BIGINT)", "CAST(ln AS BIGINT)", "CAST(sk AS BIGINT)", "CAST(mo AS BIGINT)")


def background(spark: SparkSession, sf_dir: str, redundant: int = 0) -> DataFrame:
    line = load(spark, sf_dir, "lineitem")
    rows = line.orderBy("l_orderkey", "l_partkey", "l_suppkey", "l_extendedprice").limit(5000)
    rows = rows.select((F.col("l_partkey") % 1000).alias("f0"), ((7 * F.col("l_orderkey") + 131 * F.col("l_suppkey")) % 1000).alias("f1"), (F.round(F.col("l_extendedprice") * 100).cast("long") % 1000).alias("f2"), F.col("l_quantity").alias("q"), F.col("l_discount").alias("d"), F.col("l_tax").alias("t"), F.col("l_linenumber").alias("ln"), F.col("l_suppkey").alias("sk"), F.month("l_shipdate").alias("mo"))
    return rows.select("f0", "f1", "f2", *[F.expr(x).alias(f"f{3 + i}") for i, x in enumerate(IRRELEVANT[:redundant])], F.lit("").alias("grp"))


def planted_random(spark, sf_dir, extra: int = 200, columns: int = 3, table: int = 0) -> DataFrame:
    """The planted cluster with columns of random attributes: WIDTH values each, drawn for every row on its own. `table`
    picks other rows of the background and other draws."""
    line = load(spark, sf_dir, "lineitem").orderBy("l_orderkey", "l_partkey", "l_suppkey", "l_extendedprice").offset(ROWS * table).limit(ROWS)
    row = F.col("l_orderkey") * 7919 + F.col("l_partkey") * 31 + F.col("l_linenumber")
    own = [F.col("l_partkey") % 1000, (7 * F.col("l_orderkey") + 131 * F.col("l_suppkey")) % 1000, F.round(F.col("l_extendedprice") * 100).cast("long") % 1000]
    more = lambda x, s: [hash_bucket(x, s + 100 * table + i, WIDTH).alias(f"f{3 + i}") for i in range(columns)]
    rows = line.select(*[x.alias(f"f{i}") for i, x in enumerate(own)], *more(row, 60), F.lit("").alias("grp"))
    i = F.col("id") + 1
    planted = spark.range(extra).select(*[hash_bucket(i, s + 100 * table, 10).alias(f"f{s - 1}") for s in (1, 2, 3)], *more(i, 50), F.lit("A").alias("grp"))
    return rows.unionByName(planted)


def planted_rows(spark: SparkSession, extra: int, base: int, grp: str, fields: int = 3, width: int = 10, redundant: int = 0, skip: int = 0) -> DataFrame:
    """`extra` rows, but for the first `skip`, whose first fields take only the values base..base+width-1; redundant
    fields are spread at random."""
    i = F.col("id") + 1
    own = [(hash_bucket(i, s + base, width) + base).alias(f"f{s - 1}") for s in range(1, fields + 1)]
    more = [hash_bucket(i, 50 + s + base, 40).alias(f"f{fields + s}") for s in range(redundant)]
    return spark.range(skip, extra).select(*own, *more, F.lit(grp).alias("grp"))


def planted_one(spark, sf_dir, extra: int = 200, redundant: int = 0) -> DataFrame:
    return background(spark, sf_dir, redundant).unionByName(planted_rows(spark, extra, 0, "A", redundant=redundant))


def planted_two(spark, sf_dir, extra: int = 200) -> DataFrame:
    return planted_one(spark, sf_dir, extra).unionByName(planted_rows(spark, extra, 10, "B"))


def two_sets(spark, n_a: int = 1000, n_b: int = 1100, width: int = 40, table: int = 0) -> DataFrame:
    """Two sets of tuples on separate values; `table` draws others."""
    rows = planted_rows(spark, (table + 1) * n_a, 0, "A", width=width, skip=table * n_a)
    return rows.unionByName(planted_rows(spark, (table + 1) * n_b, width, "B", width=width, skip=table * n_b))


def drawn_sets(rows: DataFrame, key: str, width: int = 40) -> DataFrame:
    """Two sets of tuples on separate values, one tuple drawn for each row by its key; of every 21 keys 10 go to A, 11 to B."""
    draw = lambda base: [hash_bucket(F.col(key), s + base, width) + base for s in (1, 2, 3)]
    in_a = F.pmod(F.col(key), F.lit(21)) < 10
    return rows.select(*[F.when(in_a, a).otherwise(b).alias(f"f{i}") for i, (a, b) in enumerate(zip(draw(0), draw(width), strict=True))], F.when(in_a, "A").otherwise("B").alias("grp"))


def complete_union_of(rows: DataFrame, value: str, a: int, b: int, k: int = 3) -> DataFrame:
    """Every choice of one of the a most frequent values from each of k fields, and the same for the b next ones."""
    n = rows.where(F.col(value).isNotNull()).groupBy(F.col(value).cast("string").alias("v")).count()
    top = settle(n.orderBy(F.desc("count"), "v").limit(a + b).select(F.row_number().over(Window.orderBy(F.desc("count"), "v")).alias("r"), "v"), "union-values")  # a + b rows

    def whole(side: DataFrame) -> DataFrame:
        return reduce(lambda x, y: x.crossJoin(y), [side.select(F.col("v").alias(f"f{i}")) for i in range(k)])

    return whole(top.where(F.col("r") <= a)).unionByName(whole(top.where(F.col("r") > a)))


def complete_union(spark, a: int, b: int, k: int = 3, crossings: int = 0) -> DataFrame:
    """Every choice of one of a values from each of k fields, and the same for b other values; and a few tuples across,
    whose last member is of the other kind than the rest."""

    def whole(n: int, name: str) -> DataFrame:
        return spark.range(n**k).select(*[F.concat(F.lit(name), (F.floor(F.col("id") / n**i) % n).cast("string")).alias(f"f{i}") for i in range(k)])

    across = [F.concat(F.lit("B" if i == k - 1 else "A"), F.pmod("id", F.lit(b if i == k - 1 else a)).cast("string")).alias(f"f{i}") for i in range(k)]
    return whole(a, "A").unionByName(whole(b, "B")).unionByName(spark.range(crossings).select(*across))


def truth(spark, groups: dict[str, range], fields: int = 3) -> DataFrame:
    """field, value, grp of the planted nodes."""
    rows = [(f, str(v), g) for g, values in groups.items() for f in range(fields) for v in values]
    return spark.createDataFrame(rows, "field int, value string, grp string")


# ---------------------------------------------------------------- the same in SQL

def background_sql(redundant: int = 0) -> str:
    more = "".join(f", {x} AS f{3 + i}" for i, x in enumerate(IRRELEVANT[:redundant]))
    return f"SELECT f0, f1, f2{more}, '' AS grp FROM ({BACKGROUND.replace('{lineitem}', 'lineitem')})"


def planted_rows_sql(extra: int, base: int, grp: str, fields: int = 3, width: int = 10, redundant: int = 0) -> str:
    own = [f"{hash_bucket_sql('i', s + base, width)} + {base} AS f{s - 1}" for s in range(1, fields + 1)]
    more = [f"{hash_bucket_sql('i', 50 + s + base, 40)} AS f{fields + s}" for s in range(redundant)]
    return f"SELECT {', '.join(own + more)}, '{grp}' AS grp FROM (SELECT range AS i FROM range(1, {extra + 1}))"


def planted_one_sql(extra: int = 200, redundant: int = 0) -> str:
    return f"SELECT * FROM ({background_sql(redundant)}) UNION ALL SELECT * FROM ({planted_rows_sql(extra, 0, 'A', redundant=redundant)})"


def planted_random_sql(extra: int = 200, columns: int = 3) -> str:
    more = lambda x, s: "".join(f", {hash_bucket_sql(x, s + i, WIDTH)} AS f{3 + i}" for i in range(columns))
    inner = BACKGROUND.replace("{lineitem}", "lineitem").replace(" AS f2,", " AS f2, l_orderkey * 7919 + l_partkey * 31 + l_linenumber AS row,")
    own = ", ".join(f"{hash_bucket_sql('i', s, 10)} AS f{s - 1}" for s in (1, 2, 3))
    return f"SELECT f0, f1, f2{more('row', 60)}, '' AS grp FROM ({inner}) UNION ALL SELECT {own}{more('i', 50)}, 'A' AS grp FROM (SELECT range AS i FROM range(1, {extra + 1}))"


def planted_two_sql(extra: int = 200) -> str:
    return f"{planted_one_sql(extra)} UNION ALL SELECT * FROM ({planted_rows_sql(extra, 10, 'B')})"


def two_sets_sql(n_a: int = 1000, n_b: int = 1100, width: int = 40) -> str:
    return f"SELECT * FROM ({planted_rows_sql(n_a, 0, 'A', width=width)}) UNION ALL SELECT * FROM ({planted_rows_sql(n_b, width, 'B', width=width)})"


def drawn_sets_sql(table: str, key: str, width: int = 40) -> str:
    draw = lambda base: ", ".join(f"{hash_bucket_sql(key, s + base, width)} + {base} AS f{s - 1}" for s in (1, 2, 3))
    return f"SELECT {draw(0)}, 'A' AS grp FROM {table} WHERE {key} % 21 < 10 UNION ALL SELECT {draw(width)}, 'B' AS grp FROM {table} WHERE {key} % 21 >= 10"


def complete_union_of_sql(table: str, value: str, a: int, b: int, k: int = 3) -> str:
    whole = lambda side: f"SELECT {', '.join(f's{i}.v AS f{i}' for i in range(k))} FROM {', '.join(f'{side} s{i}' for i in range(k))}"
    return f"""WITH r AS (SELECT CAST({value} AS VARCHAR) AS v, row_number() OVER (ORDER BY count(*) DESC, CAST({value} AS VARCHAR)) AS r FROM {table} WHERE {value} IS NOT NULL GROUP BY 1),
 a AS (SELECT v FROM r WHERE r <= {a}), b AS (SELECT v FROM r WHERE r > {a} AND r <= {a + b}) {whole('a')} UNION ALL {whole('b')}"""


def complete_union_sql(a: int, b: int, k: int = 3, crossings: int = 0) -> str:
    part = lambda n, name: "SELECT " + ", ".join(f"'{name}' || CAST((range // {n**i}) % {n} AS VARCHAR) AS f{i}" for i in range(k)) + f" FROM range({n**k})"
    last = lambda i: ("B", b) if i == k - 1 else ("A", a)
    across = ", ".join(f"'{last(i)[0]}' || CAST(range % {last(i)[1]} AS VARCHAR) AS f{i}" for i in range(k))
    return f"{part(a, 'A')} UNION ALL {part(b, 'B')}" + (f" UNION ALL SELECT {across} FROM range({crossings})" if crossings else "")


