"""Queries that once made their rows up read a given table, all of it."""

from __future__ import annotations

import os

import pytest

from tests.conftest import SMALL
from tests.test_queries import QUERIES, cells, duck  # noqa: F401

MOVED = {
    "brute_bisection": "lineitem",
    "complete_union": "lineitem",
    "signed_root": "orders",
    "source_range": "orders",
    "starts_needed": "lineitem",
    "triangle_average": "lineitem",
    "two_sets": "orders",
    "udf_scalar_pandas": "orders",
}


@pytest.mark.parametrize("name", MOVED)
def test_rows_of_the_table_count(spark, duck, tmp_path, name):  # noqa: F811
    """Equal to SQL on the whole table and on a part of it, and missing without it."""
    f, text = QUERIES[name]
    assert cells(f(spark, SMALL).toPandas()) == cells(duck.sql(text).df())
    import duckdb

    con = duckdb.connect()
    for file in os.listdir(SMALL):
        t = file.removesuffix(".parquet")
        if t == MOVED[name]:
            con.sql(f"copy (select * from '{SMALL}/{file}' limit 700) to '{tmp_path}/{file}' (format parquet)")
        else:
            os.symlink(f"{SMALL}/{file}", tmp_path / file)
        con.sql(f"create view {t} as select * from '{tmp_path}/{file}'")
    part = cells(con.sql(text).df())
    assert cells(f(spark, str(tmp_path)).toPandas()) == part != []
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        f(spark, str(tmp_path / "none")).count()
