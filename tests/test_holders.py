"""Cores written out: sets are never shuffled with their nodes, and only large ones are dealt in pieces."""

import random
import re
from itertools import combinations

import pytest

from corekb.operators import cores as E


@pytest.fixture(scope="module")
def links():
    random.seed(3)
    return sorted({(random.randrange(14), random.randrange(10)) for _ in range(80)})


def lists(links):
    out = {}
    for a, b in links:
        out.setdefault(a, set()).add(b)
    return out


@pytest.mark.parametrize("k", [1, 2, 3, 4])
def test_holders_as_by_brute_force(spark, links, k):
    held = lists(links)
    want = {t: [a for a in sorted(held) if held[a].issuperset(t)] for t in combinations(range(10), k)}
    got = {tuple(r["targets"]): list(r["nodes"]) for r in E._holders(spark.createDataFrame(links, "src long, dst long"), k, 2).collect()}
    assert got == {t: nodes for t, nodes in want.items() if len(nodes) >= 2} and got


def test_sets_are_not_shuffled_with_their_nodes(spark, links):
    plan = E._holders(spark.createDataFrame(links, "src long, dst long"), 3, 2)._jdf.queryExecution().executedPlan().toString()
    assert re.findall(r"Exchange hashpartitioning\((\w+)#", plan) == ["begun", "list", "src"]


@pytest.mark.parametrize("most", [5, E.CORES_PER_PIECE])
def test_cores_in_pieces_and_whole(spark, links, monkeypatch, most):
    monkeypatch.setattr(E, "CORES_PER_PIECE", most)
    held = lists(links)
    want = sorted((fans, t) for t in combinations(range(10), 2) for fans in combinations([a for a in sorted(held) if held[a].issuperset(t)], 3))
    got = sorted((tuple(r["fans"]), tuple(r["centers"])) for r in E.list_cores(spark.createDataFrame(links, "src long, dst long"), 3, 2).collect())
    assert got == want and want


def test_a_set_of_a_million_cores_is_one_piece(spark):
    """188 users share three keys: C(188, 3) = 1,089,836 cores, and their nodes are shuffled once."""
    cores = E.list_cores(spark.createDataFrame([(s, d) for s in range(188) for d in range(3)], "src long, dst long"), 3, 3, pruned=True)
    assert cores.count() == 1_089_836
    assert E.CORES_PER_PIECE > 1_089_836
