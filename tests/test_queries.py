"""Queries beside their SQL twins on another engine, and plans that reach the scan."""

from __future__ import annotations

import duckdb
import numpy as np
import pandas as pd
import pytest

from tests.conftest import SMALL

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _all():
    from catflow import methods, relational
    from catflow.streaming import events

    return {n: (f, m.SQL.get(n)) for m in (methods, relational, events) for n, f in m.QUERIES.items()}


QUERIES = _all()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    return con


def cells(df):
    df = df[sorted(df.columns)]
    out = []
    for row in df.itertuples(index=False):
        out.append(tuple("null" if pd.isna(v) else repr(float(v) + 0.0) if isinstance(v, (int, float, np.number)) and not isinstance(v, bool) else str(v) for v in row))
    return sorted(out)


#: Cheap ones of each kind; the driver compares all of them.
CHOSEN = [n for n, (_, text) in QUERIES.items() if text and not n.startswith("stream")]


@pytest.mark.parametrize("name", CHOSEN)
def test_twin(spark, duck, name):
    f, text = QUERIES[name]
    a, b = f(spark, SMALL).toPandas(), duck.sql(text).df()
    assert sorted(a.columns) == sorted(b.columns)
    assert cells(a) == cells(b)


def test_streams(spark, duck):
    for name in ("stream_windows", "stream_counts"):
        f, text = QUERIES[name]
        assert cells(f(spark, SMALL).toPandas()) == cells(duck.sql(text).df())


def test_plans(spark):
    from catflow import relational as r

    plan = r.QUERIES["scan_pushdown"](spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_totalprice), IsNotNull(o_orderstatus)" in plan
    plan = r.QUERIES["scan_parquet_pruned"](spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_quantity:double,l_returnflag:string,l_linestatus:string>" in plan or "l_extendedprice" not in plan


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
