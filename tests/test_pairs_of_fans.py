"""Pairs of fans: by blocks and by targets, as by brute force, and dealt to many tasks."""

import random
from itertools import combinations

import pytest

from corekb.streaming import streams as T


def brute(links, j):
    held = {}
    for a, b in links:
        held.setdefault(a, set()).add(b)
    return sorted((a, b, len(held[a] & held[b])) for a, b in combinations(sorted(held), 2) if len(held[a] & held[b]) >= j)


def drawn(fans, targets, n, copies):
    """Fans of drawn targets, and `copies` fans of one list among them."""
    random.seed(5)
    return sorted({(a, random.randrange(targets)) for a in range(fans) for _ in range(n)} | {(1000 + a, b) for a in range(copies) for b in range(6)})


LINKS = drawn(60, 12, 5, 9)


@pytest.mark.parametrize("way", ["blocks", "many blocks", "targets"])
@pytest.mark.parametrize("j", [1, 2, 4])
def test_as_by_brute_force(spark, monkeypatch, way, j):
    monkeypatch.setattr(T, "FANS", 4)
    monkeypatch.setattr(T, "PAIRS_AT_ONCE", 7)
    if way != "blocks":
        monkeypatch.setattr(T, "UNITS", 2)
        monkeypatch.setattr(T, "ROWS_PER_MEETING", 1e-6 if way == "many blocks" else 1e9)
    if way == "targets":
        monkeypatch.setattr(T, "tasks", lambda spark: 1)
    got = T.pairs_window(spark.createDataFrame(LINKS, "src long, dst long"), j)
    assert ("MapInArrow" in got._jdf.queryExecution().executedPlan().toString()) == (way != "targets")
    assert sorted(map(tuple, got.collect())) == brute(LINKS, j)


def test_fans_and_targets_of_text(spark):
    links = [(f"f{a}", f"t{b}") for a, b in LINKS]
    assert sorted(map(tuple, T.pairs_window(spark.createDataFrame(links, "src string, dst string"), 3).collect())) == brute(links, 3)


def test_no_links(spark):
    assert T.pairs_window(spark.createDataFrame([], "src long, dst long"), 2).count() == 0


@pytest.mark.parametrize("rows", [100_000, 1e9])
def test_pairs_of_few_lists_come_from_many_tasks(spark, monkeypatch, rows):
    """600 fans of six lists: few bytes, but 179,700 pairs."""
    monkeypatch.setattr(T, "ROWS_PER_MEETING", rows)
    if rows == 1e9:
        monkeypatch.setattr(T, "UNITS", 0.01)
    pairs = T.pairs_window(spark.createDataFrame([(a, b) for a in range(600) for b in [*range(4), 4 + a % 6]], "src long, dst long"), 4)
    per_task = pairs.rdd.mapPartitions(lambda rows: [sum(1 for _ in rows)]).collect()
    assert sum(per_task) == 600 * 599 // 2
    assert max(per_task) < sum(per_task) / 2
