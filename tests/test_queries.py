"""Registered queries against their SQL twins on the smallest tables, and known counts."""

import math
import os

import duckdb
import pytest

import __spark_entry__ as entry_point
from corekb.plans import inspect as plans
from corekb.queries import QUERIES, SQL

SF = "/root/testdata/sf0.001"
SOME = ["links", "edges_g1", "edges_g6", "edges_g9", "url_parts", "mirrors_exact", "in_hist_g2", "fit_ccdf", "elim_clique", "core_fixpoint_g4_4_4", "gen_fans", "core_list", "cliques_4", "chains_4", "alpha_edges", "copy_edges", "alpha_pmf", "root_set", "hits_k3", "survival", "overlap", "search", "j_asof", "agg_cube", "sql_binom", "st_session", "st_crossings", "naive_c22", "fn_array", "cores_emitted", "elim_tailoff", "core_grid_whole", "co_cite", "gen_clique4", "startup", "co_copy", "merged", "top_pages", "anchor_terms", "topic_mixture", "random_hist", "mirror_effect"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return con


def plain(rows):
    return sorted(tuple("null" if v is None or (isinstance(v, float) and math.isnan(v)) else f"{v:.6g}" if isinstance(v, float) else str(v) for v in r) for r in rows)


@pytest.mark.parametrize("name", SOME)
def test_same_as_sql(spark, duck, name):
    got = QUERIES[name](spark, SF)
    want = duck.sql(SQL[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    assert plain(got.select(*[got[c] for c in cols]).collect()) == plain(want.select(*[duckdb.ColumnExpression(c) for c in cols]).fetchall())


def test_entry_has_the_two_cores_of_orders_and_parts(spark):
    assert entry_point.entry(spark).count() == 2


def test_every_sql_twin_has_a_query():
    assert set(SQL) <= set(QUERIES)


def test_plans(spark):
    links = QUERIES["links"](spark, SF)
    assert all("url" not in c for c in plans.read_columns(links))
    hist = QUERIES["in_hist_g3"](spark, SF)
    assert not plans.has_cross_join(hist)
    returned = QUERIES["edges_g4"](spark, SF)
    assert any("EqualTo(l_returnflag,R)" in f for f in plans.pushed_filters(returned))
