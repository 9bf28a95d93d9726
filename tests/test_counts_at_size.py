"""Queries on cores at 1 GB: pages are searched once for links, and a number of cores may pass 63 bits."""

import contextlib
import io
from math import comb

from pyspark.sql import functions as F

from corekb.operators import cores as E
from corekb.queries import _total
from corekb.sources.graphs import page_href


def test_f5_pages_are_searched_once(spark, tmp_path):
    html = '<a x href="/a">A</a> <a href="/b">B <b>c</b></a> <a href="/a">D</a> <a href="">E</a>'
    spark.createDataFrame([(1, html), (2, "no link"), (3, None), (4, "")], "page_id long, html string").write.parquet(f"{tmp_path}/pages.parquet")
    plan = io.StringIO()
    with contextlib.redirect_stdout(plan):
        page_href(spark, str(tmp_path)).explain()
    assert sorted(map(tuple, page_href(spark, str(tmp_path)).collect())) == [(1, ""), (1, "/a"), (1, "/b")]
    assert plan.getvalue().count("regexp_extract_all(") == 1


def test_f5_more_cores_than_a_long_holds(spark):
    n = 100_000
    edges = spark.range(n).selectExpr("id AS src", "explode(sequence(0L, 4L)) AS dst")
    want = 5 * comb(n, 4)
    assert want > 2**63
    assert [int(r["n_cores"]) for r in _total(spark, edges, 4, 4).collect()] == [want]


def test_f7_no_candidate_is_looked_for_where_no_node_barely_qualifies(spark, monkeypatch):
    met = []
    verify = E.verify_candidates
    monkeypatch.setattr(E, "verify_candidates", lambda *a: met.append(a) or verify(*a))
    edges = spark.range(6).selectExpr("id AS src", "explode(sequence(0L, 4L)) AS dst")
    assert E.enumerate_cores(edges, 3, 3).total() == comb(6, 3) * comb(5, 3) and not met
    assert E.enumerate_cores(edges, 3, 5).total() == comb(6, 3) and len(met) == 1


def test_f10_cores_are_written_out_by_many_tasks(spark):
    edges = spark.range(60).selectExpr("id AS src", "explode(sequence(0L, 5L)) AS dst")
    tasks = E.enumerate_cores(edges, 3, 3, emit="cores").cores.groupBy(F.spark_partition_id().alias("task")).count().collect()
    assert sum(r["count"] for r in tasks) == comb(60, 3) * comb(6, 3) and len(tasks) > 1
