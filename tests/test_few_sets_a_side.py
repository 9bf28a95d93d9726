"""Queries on cores where one side has few sets and the other more than can be grown: 20,000 fans of two common targets,
in groups of five that share three more, so that all pairs of fans meet."""

from math import comb

import pytest

from corekb.operators import cores as E
from corekb.operators.community import diff_cores
from corekb.queries import QUERIES

N, GROUP = 20_000, 5


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("hubs"))
    ids = spark.range(N).selectExpr("id", f"concat(array(0L, 1L), transform(sequence(0, 2), x -> 2 + 3 * (id div {GROUP}) + x)) AS links")
    ids.selectExpr("id AS page_id", "concat('https://a.com/', id) AS url", "concat(array_join(transform(sequence(1, 8), x -> concat('w', id, 'x', x)), ' '), ' ', array_join(transform(links, x -> concat('<a href=\"/', x, '\">w', id, '</a>')), ' ')) AS html").write.parquet(f"{path}/pages.parquet")
    ids.selectExpr("id AS user_id", "explode(links) AS k").selectExpr("user_id * 10 AS event_id", "TIMESTAMP '2024-01-01' AS ts", "user_id", "'purchase' AS event_type", "1.0D AS value", "concat('{\"k\": ', k, '}') AS props").write.parquet(f"{path}/events.parquet")
    return path


def many(i, j):
    """A set of j >= 3 targets is held by one group."""
    return N // GROUP * comb(5, j) * comb(GROUP, i)


#: finding, query, what its one number should be.
NUMBERS = [
    ("F1", "cores_2_3_g5", "n_cores", many(2, 3)),
    ("F5", "cores_3_3_g1", "n_cores", many(3, 3)),
    ("F7", "cores_3_4_g1", "n_cores", many(3, 4)),
    ("F8", "cores_3_3_g5", "n_cores", many(3, 3)),
    ("F9", "cores_4_4_g1", "n_cores", many(4, 4)),
    ("F11", "cores_elimination_only", "n_cores", many(4, 4)),
    ("F13", "dense", "n", sum(many(i, j) for i in range(2, 5) for j in range(3, 7) if i + j >= 6)),
    ("F14", "fit_i", "n_points", 3),
    ("F16", "fit_j", "n_points", 3),
    ("F17", "residual_cores", "n_cores", many(3, 3)),
]


@pytest.mark.parametrize("finding, name, column, want", NUMBERS)
def test_numbers(spark, tables, finding, name, column, want):
    assert [int(r[column]) for r in QUERIES[name](spark, tables).collect()] == [want]


def test_f3_core_diff(spark, tables):
    assert [tuple(r) for r in QUERIES["core_diff"](spark, tables).collect()] == [(0, 0)]


def test_f3_differences_as_when_written_out(spark):
    a = spark.createDataFrame([(s, d) for s in range(8) for d in range(6) if (s * 7 + d * 3) % 5], "src long, dst long")
    b = spark.createDataFrame([(s, d) for s in range(9) for d in range(5) if (s * 3 + d * 7) % 6], "src long, dst long")
    want = tuple(diff_cores(E.list_cores(a, 3, 2), E.list_cores(b, 3, 2)).first())
    assert min(want) > 0
    assert tuple(E.diff_core_sets(a, b, 3, 2).first()) == want


def test_f4_core_grid(spark, tables):
    got = {(r["i"], r["j"]): int(r["n"]) for r in QUERIES["core_grid"](spark, tables).collect()}
    assert got == {(i, j): many(i, j) for i in range(2, 5) for j in range(3, 7)}


@pytest.mark.parametrize("name", ["core_list", "cores_emitted", "cores_emitted_g5"])
def test_written_out(spark, tables, name):
    cores = QUERIES[name](spark, tables)
    assert cores.count() == cores.select("core_id").distinct().count() == many(3, 3)


def test_f15_mirror_effect(spark, tables):
    assert {r["pages"]: int(r["n_cores"]) for r in QUERIES["mirror_effect"](spark, tables).collect()} == {"before": many(3, 3), "after": many(3, 3)}


def test_f18_long_equal_lists(spark):
    """Four fans of the same 40 targets hold 2**40 sets, and a fifth shares four of them."""
    edges = spark.createDataFrame([(s, d) for s in range(4) for d in range(40)] + [(9, d) for d in range(4)], "src long, dst long")
    got = {(r["i"], r["j"]): int(r["n"]) for r in E.count_whole_grid(edges, range(2, 8), range(3, 21)).collect()}
    assert got == {(i, j): comb(4, i) * (comb(40, j) - comb(4, j)) + comb(5, i) * comb(4, j) for i in range(2, 8) for j in range(3, 21)}
