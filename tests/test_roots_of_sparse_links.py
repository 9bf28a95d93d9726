"""Which lists hold a set and who cites two centres, against plain Python; lists on both sides of the length that is met by pairs."""

import os
import random

import duckdb
import pytest
from test_queries import plain

from corekb.operators import community as K
from corekb.queries import QUERIES, SQL


@pytest.mark.parametrize("most", [64, 4])
def test_holding_is_containment(spark, monkeypatch, most):
    monkeypatch.setattr(K, "MOST_PAIRED", most)
    draw = random.Random(5)
    lists = {f"l{k}": set(draw.sample(range(12), draw.randint(1, 9))) for k in range(60)}
    sets = {f"s{k}": set(draw.sample(range(13), draw.randint(1, 4))) for k in range(40)}
    frame = lambda x: spark.createDataFrame([(k, v) for k, vs in x.items() for v in vs], "name string, dst long")
    got = K.holding(frame(sets), frame(lists)).collect()
    assert sorted(map(tuple, got)) == sorted((a, b) for a, x in sets.items() for b, y in lists.items() if x <= y)


@pytest.mark.parametrize("most", [64, 4])
def test_root_of_links_between_two_kinds(spark, monkeypatch, most):
    monkeypatch.setattr(K, "MOST_PAIRED", most)
    draw = random.Random(7)
    edges = {(a, b) for a in range(40) for b in draw.sample(range(30), draw.randint(1, 8))}
    cores = [(f"k{k}", sorted(draw.sample(range(40), 2)), sorted(draw.sample(range(30), draw.randint(1, 7)))) for k in range(25)]
    want = set()
    for name, fans, centers in cores:
        rows = {f"c{f}": "fan" for f in fans} | {f"s{c}": "center" for c in centers}
        for a, b in edges:
            if a in fans:
                rows.setdefault(f"s{b}", "cited")
        for a in range(40):
            if sum((a, c) in edges for c in centers) >= 2:
                rows.setdefault(f"c{a}", "citing")
        want |= {(name, node, why) for node, why in rows.items()}
    got = K.core_root_apart(spark.createDataFrame(sorted(edges), "src long, dst long"), spark.createDataFrame(cores, "core_id string, fans array<long>, centers array<long>"), ("c", "s"))
    assert sorted(map(tuple, got.collect())) == sorted(want)


def test_one_common_centre_makes_no_rows(spark):
    """2,000 lists and 2,000 cores that meet in one centre alone: nothing is left to count."""
    edges = spark.createDataFrame([(a, b) for a in range(2000) for b in (0, 1 + a)], "src long, dst long")
    centers = spark.createDataFrame([(k, c) for k in range(2000) for c in (0, 5000 + k)], "core long, dst long")
    assert K.citing_two(edges, centers).count() == 0


def test_root_set_later_as_its_sql(spark):
    sf, con = "/root/testdata/sf0.001", duckdb.connect()
    for f in os.listdir(sf):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{sf}/{f}'")
    got = QUERIES["root_set_later"](spark, sf)
    cols = sorted(got.columns)
    assert plain(got.select(*cols).collect()) == plain(con.sql(SQL["root_set_later"]).select(*[duckdb.ColumnExpression(c) for c in cols]).fetchall())
