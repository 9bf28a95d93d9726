"""Hand-made graphs with known answers."""

import math

import pytest
from pyspark.sql import functions as F

from corekb.operators import community as K
from corekb.operators import cores as E
from corekb.operators import models as M
from corekb.operators import pruning as P
from corekb.operators import shapes as H
from corekb.operators.components import components
from corekb.operators.measure import degree_hist


def graph(spark, pairs):
    return spark.createDataFrame(sorted(set(pairs)), "src long, dst long")


def full(fans, centers):
    return [(a, b) for a in fans for b in centers]


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def test_one_core_is_found_by_generation(spark):
    edges = graph(spark, full((1, 2, 3), (11, 12, 13)))
    found = E.enumerate_cores(edges, 3, 3)
    assert found.total() == 1 and found.residual_cores == 0
    assert int(E.enumerate_residual(edges, 2, 3).first()[0]) == 3
    assert E.enumerate_cores(edges, 2, 3).total() == 3


def test_i_counts_fans_and_j_centers(spark):
    edges = graph(spark, full((1, 2), (11, 12, 13)))
    assert E.enumerate_cores(edges, 2, 3).total() == 1
    assert E.enumerate_cores(edges, 3, 2).total() == 0


def test_edges_are_pruned_by_role(spark):
    edges = graph(spark, full((1, 2, 31), (21, 22, 23)) + [(5, 31)])
    left = P.eliminate(edges, 3, 3)
    assert left.outcome == "fixpoint"
    assert rows(left.edges, "src", "dst") == sorted(full((1, 2, 31), (21, 22, 23)))
    assert [(r.fans, r.centers) for r in E.list_cores(edges, 3, 3).collect()] == [([1, 2, 31], [21, 22, 23])]


def test_overlapping_sides(spark):
    edges = graph(spark, [(1, 2), (1, 3), (1, 4), (2, 1), (2, 3), (2, 4)])
    assert [(r.fans, r.centers) for r in E.list_cores(edges, 2, 2).collect()] == [([1, 2], [3, 4])]
    waived = edges.union(spark.createDataFrame([(1, 1), (2, 2)], "src long, dst long"))
    assert sum(r.fans == [1, 2] for r in E.list_cores(waived, 2, 2).collect()) == 6


def test_generation_on_or_off_and_chunks_agree(spark):
    pairs = full((1, 2, 3, 4), (11, 12, 13)) + full((3, 4, 5, 6), (12, 13, 14, 15)) + [(7, 11), (8, 15)]
    edges = graph(spark, pairs)
    brute = int(M.naive_cores(edges, 2, 3).first()[0])
    assert E.enumerate_cores(edges, 2, 3).total() == brute
    assert E.enumerate_cores(edges, 2, 3, generate=False).total() == brute
    assert E.enumerate_cores(edges, 2, 3, chunks=3).total() == brute
    assert E.list_cores(edges, 2, 3).count() == brute


def test_clique_thresholds(spark):
    pairs = [(a, b) for a in range(1, 5) for b in range(1, 5) if a != b] + [(5, 1)]
    edges = graph(spark, pairs)
    assert rows(H.enumerate_cliques(edges, 4), "members") == [([1, 2, 3, 4],)]
    assert rows(H.grow_cliques(edges, 3), "members") == [([1, 2, 3],), ([1, 2, 4],), ([1, 3, 4],), ([2, 3, 4],)]
    assert 5 not in {r.src for r in P.prune_clique(edges, 4).collect()}


def test_collapse_takes_rounds(spark):
    chain = full((1, 2), (11, 12)) + [(3, 12), (3, 13), (4, 13), (4, 14), (5, 14)]
    out = P.eliminate(graph(spark, chain), 3, 2)
    assert out.outcome == "empty" and out.edges.count() == 0
    assert all(a >= b for a, b in zip(out.counts[:-1], out.counts[1:], strict=True))


def test_star_chain_tree(spark):
    star = [(0, x) for x in (1, 2, 3, 4)] + [(x, 0) for x in (1, 2, 3, 4)]
    chain = [(11, 12), (12, 13), (13, 14)]
    both = star + chain + [(b, a) for a, b in chain]
    edges = graph(spark, both)
    assert rows(H.enumerate_stars(edges, 4), "center", "n_spokes") == [(0, 4)]
    four = graph(spark, chain + [(b, a) for a, b in chain])
    assert rows(H.enumerate_chains(four, 4), "nodes") == [([11, 12, 13, 14],)]
    assert len(rows(H.enumerate_chains(four, 3), "nodes")) == 2
    tree = graph(spark, [(20, 21), (20, 22), (21, 23), (21, 24), (22, 25), (22, 26)])
    assert rows(H.enumerate_trees(tree, 2, 2), "root", "n_children") == [(20, 2)]


def test_root_set_needs_two_distinct_centers(spark):
    edges = graph(spark, full((1, 2, 3), (11, 12, 13)) + [(9, 11), (8, 11), (8, 12)])
    cores = K.seed_groups(edges, 3, 3)
    root = K.core_root(edges, cores)
    nodes = {r.node: r.why for r in root.collect()}
    assert nodes == {1: "fan", 2: "fan", 3: "fan", 8: "citing", 11: "center", 12: "center", 13: "center"}


def test_unnormalised_scores_are_powers(spark):
    edges = graph(spark, full((1, 2, 3), (11, 12, 13)))
    root = K.core_root(edges, K.seed_groups(edges, 3, 3))
    induced = K.induced_by_core(edges, root)
    scores = K.hits_joins(induced, root, 2, norm=None).collect()
    assert {r.auth for r in scores if r.node > 10} == {27.0}
    assert {r.hub for r in scores if r.node < 10} == {81.0}
    normed = {r.node: (round(r.hub, 6), round(r.auth, 6)) for r in K.hits_joins(induced, root, 5).collect()}
    grouped = {r.node: (round(r.hub, 6), round(r.auth, 6)) for r in K.hits_grouped(induced, root, 5).collect()}
    assert normed == grouped


def test_components(spark):
    edges = spark.createDataFrame([(x, x + 1) for x in range(30)] + [(100, 101), (7, 7)], "a long, b long")
    found = {r.node: r.component for r in components(edges).collect()}
    assert all(found[x] == 0 for x in range(31)) and found[101] == 100


def test_alpha_model_follows_the_exact_recurrence(spark):
    n = 20_000
    hist = {r.degree: r.pages / n for r in degree_hist(M.alpha_graph(spark, n, 0.5), "in").collect()}
    exact = {r.i: r.p for r in M.alpha_pmf(spark, 0.5, 8).collect()}
    for i in (1, 2, 3, 4):
        assert math.isclose(hist[i], exact[i], rel_tol=0.12)
    assert M.printed_exponent(0.5) == 2 and M.exact_exponent(0.5) == 3


def test_random_graph_is_poisson_and_has_no_cores(spark):
    edges = M.random_graph(spark, 2000, 0.003)
    n = edges.count()
    assert abs(n - 2000 * 1999 * 0.003) < 600
    copying = M.copying_graph(spark, 600, 7, 0.5, coin="link").where("src <> dst").select("src", "dst").distinct()
    assert int(E.enumerate_residual(edges, 3, 3).first()[0]) == 0
    assert int(E.enumerate_residual(copying, 3, 3).first()[0]) > 100


def test_naive_search_refuses_large_graphs(spark):
    with pytest.raises(ValueError):
        M.naive_cores(graph(spark, [(x, x + 1000) for x in range(100)]), 2, 2)


def test_empty_graph(spark):
    empty = spark.createDataFrame([], "src long, dst long")
    assert P.eliminate(empty, 3, 3).outcome == "empty"
    assert E.enumerate_cores(empty, 3, 3).total() == 0
    assert K.core_root(empty, K.seed_groups(empty, 3, 3)).count() == 0


def test_copying_once_fills_up(spark):
    edges = graph(spark, full((1,), range(10, 20)) + [(2, 10)])
    got = M.copying_once(edges, spark.createDataFrame([(50,), (51,)], "src long"), 4)
    assert {r.src: r["count"] for r in got.groupBy("src").count().collect()} == {50: 4, 51: 4}
    assert got.groupBy("src", "slot").count().where(F.col("count") > 1).isEmpty()
