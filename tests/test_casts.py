"""Where the two engines' SQL means different things."""

import duckdb

import __spark_entry__ as entry_point

QUERIES, SQL = entry_point.queries(), entry_point.oracle_sql()


def test_f21_a_cast_to_int_rounds(spark, tmp_path):
    prices = [1000.0, 1000.2, 1000.5, 1000.500001, 1000.7, 1001.5, 999.9, 200000.0, 200000.1]
    spark.createDataFrame([(k, p, "F", "1-URGENT") for k, p in enumerate(prices)], "o_orderkey long, o_totalprice double, o_orderstatus string, o_orderpriority string").write.parquet(f"{tmp_path}/orders.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW orders AS SELECT * FROM '{tmp_path}/orders.parquet/*.parquet'")
    got = sorted(tuple(r) for r in QUERIES["proj_filter"](spark, str(tmp_path)).collect())
    assert got == sorted(con.sql(SQL["proj_filter"]).fetchall())
    assert [big for _, big, _ in got] == [False, False, False, True, True, True, True]
