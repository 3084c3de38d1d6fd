"""Queries that used to make their rows up read a given table."""

import pytest

import __spark_entry__ as entry_module
from tests.test_queries import con, plain  # noqa: F401


@pytest.mark.parametrize("name, table", [("cost_expand", "lineitem"), ("udf_table_function", "part"), ("src_generator", "orders")])
def test_rows_come_from_a_table(spark, small, con, name, table):  # noqa: F811
    sql = entry_module.oracle_sql()[name]
    assert table in sql
    df = entry_module.queries()[name](spark, small)
    cur = con.execute(sql)
    cols = [c[0] for c in cur.description]
    assert sorted(cols) == sorted(df.columns)
    assert sorted(tuple(plain(r[c]) for c in cols) for r in df.collect()) == sorted(tuple(map(plain, r)) for r in cur.fetchall())
