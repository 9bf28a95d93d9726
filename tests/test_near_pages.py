"""Near copies of pages: the pairs of brute force, found without a lambda a shingle."""

import contextlib
import io
import random

from corekb.operators import mirrors


def texts():
    draw = random.Random(7)
    words = [f"w{k}" for k in range(60)]
    out = []
    for _ in range(25):
        base = [draw.choice(words) for _ in range(draw.choice([3, 5, 40, 120]))]
        out.append(" ".join(base))
        for changes in (0, 1, 2, 4):
            copy = list(base)
            for _ in range(changes):
                copy[draw.randrange(len(copy))] = draw.choice(words)
            out.append("<p>" + "\t ".join(copy) + "</p>\n")
    return [*out, None, "", " ", "<b></b>", "ä é", "ä é"]


def shingles(text):
    bare = (text or "").replace("<p>", " ").replace("</p>", " ").replace("<b></b>", " ").split()
    return {tuple(bare[k : k + 5]) for k in range(max(len(bare) - 4, 1))} if bare else set()


def test_f15_near_pairs(spark):
    rows = list(enumerate(texts()))
    pages = spark.createDataFrame(rows, "page_id long, html string")
    sets = [(k, s) for k, t in rows if (s := shingles(t))]
    want = {(a, b): round(len(x & y) / len(x | y), 6) for a, x in sets for b, y in sets if a < b and round(len(x & y) / len(x | y), 6) >= 0.8}
    plan = io.StringIO()
    with contextlib.redirect_stdout(plan):
        mirrors.near_pairs(pages, 0.8).explain()
    assert "MapInArrow" in plan.getvalue() and "lambda" not in plan.getvalue()
    assert {(r["a"], r["b"]): r["resemblance"] for r in mirrors.near_pairs(pages, 0.8).collect()} == want and len(want) >= 50
    keeper = {k: k for k, _ in rows}
    for _ in rows:
        for a, b in want:
            keeper[a] = keeper[b] = min(keeper[a], keeper[b])
    assert {r["page_id"]: r["keeper"] for r in mirrors.mirror_groups(pages, "jaccard", 0.8).collect()} == keeper


def test_f15_no_page_at_all(spark):
    pages = spark.createDataFrame([], "page_id long, html string")
    assert not mirrors.near_pairs(pages, 0.8).collect() and not mirrors.mirror_groups(pages, "jaccard", 0.8).collect()
