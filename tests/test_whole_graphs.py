"""Small graphs on which a shortcut would lose pages or cores."""

import hashlib
import random
from itertools import combinations

from corekb.operators import community, cores, mirrors


def digests(text):
    w = text.split()
    return {hashlib.md5(" ".join(w[k : k + 5]).encode()).hexdigest() for k in range(len(w) - 4)}


def test_mirrors_are_confirmed(spark):
    rng = random.Random(2)
    for _ in range(2000):
        words = [f"w{rng.randrange(10**6)}" for _ in range(240)]
        one, two = " ".join(words[:200]), " ".join(words[:160] + words[200:])
        a, b = digests(one), digests(two)
        if sorted(a)[:8] == sorted(b)[:8] and len(a & b) < 0.75 * len(a | b):
            break
    else:
        raise AssertionError("no pair found")
    pages = spark.createDataFrame([(1, one), (2, two), (3, f"<p>{one}</p>"), (4, f"{two} end")], "page_id long, html string")
    assert {r.page_id: r.keeper for r in mirrors.mirror_groups(pages, "jaccard").collect()} == {1: 1, 2: 2, 3: 1, 4: 2}


def lists(spark, links):
    return spark.createDataFrame([(a, b) for a, bs in links.items() for b in bs], "src long, dst long")


def shared(links, i, j):
    """Closed sets of j centres or more that are all that some i fans have in common, with all fans that hold them."""
    met = {frozenset.intersection(*(frozenset(links[f]) for f in some)) for some in combinations(links, i)}
    return {(tuple(f for f in sorted(links) if c <= set(links[f])), tuple(sorted(c))) for c in met if len(c) >= j}


def test_seeds_of_different_and_long_lists(spark):
    rng = random.Random(4)
    links = {k: rng.sample(range(100, 112), rng.randint(2, 7)) for k in range(14)}
    links[20] = links[21] = links[22] = links[3]
    links |= {k: list(range(1000, 2200)) + [k * 10000] for k in range(30, 33)}
    for i in (2, 3):
        got = {(tuple(r.fans), tuple(r.centers)) for r in community.seed_groups(lists(spark, links), i, 3).collect()}
        assert got == shared(links, i, 3)


def test_whole_grid_and_dense(spark):
    rng = random.Random(8)
    links = {k: rng.sample(range(100, 109), rng.randint(1, 6)) for k in range(9)}
    links |= {k: [200, 201, 202, 203] for k in range(20, 32)}
    count = {}
    for group in (range(9), range(20, 32)):
        for i in range(2, len(group) + 1):
            for some in combinations(group, i):
                n = len(set.intersection(*(set(links[f]) for f in some)))
                for j in range(2, n + 1):
                    count[i, j] = count.get((i, j), 0) + len(list(combinations(range(n), j)))
    edges = lists(spark, links)
    got = {(r.i, r.j): int(r.n) for r in cores.count_whole_grid(edges, range(2, 8), range(3, 21)).collect()}
    assert got == {(i, j): count.get((i, j), 0) for i in range(2, 8) for j in range(3, 21)}
    assert got[7, 4] >= 792
    assert cores.count_dense(edges).first().n == str(sum(n for (i, j), n in count.items() if i + j >= 6))
