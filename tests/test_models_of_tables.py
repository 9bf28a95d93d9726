"""Queries on models that take their size, nodes or rows from a given table."""

import os

import duckdb
import pytest

import __spark_entry__ as entry_point
from test_queries import plain

QUERIES, SQL = entry_point.queries(), entry_point.oracle_sql()
#: finding, query.
MOVED = [
    ("F22", "alpha_pmf"),
    ("F23", "co_copy"),
    ("F24", "evolving"),
    ("F25", "expected_c33"),
    ("F26", "exponents"),
    ("F29", "naive_cost"),
    ("F30", "poisson"),
    ("F31", "random_hist"),
    ("F32", "sql_binom"),
    ("F33", "sql_cte"),
]


def from_sql(name, path):
    con = duckdb.connect()
    for f in os.listdir(path):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{path}/{f}'")
    want = con.sql(SQL[name])
    return plain(want.select(*[duckdb.ColumnExpression(c) for c in sorted(want.columns)]).fetchall())


@pytest.mark.parametrize("finding, name", MOVED)
def test_follows_the_given_table(spark, finding, name):
    found = []
    for path in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        got = QUERIES[name](spark, path)
        found.append(plain(got.select(*sorted(got.columns)).collect()))
        if name in SQL:
            assert found[-1] == from_sql(name, path)
    assert found[0] != found[1]
