"""Thousands of rows without a doc_id: different texts stay apart."""

import random
from collections import Counter

import pytest

from corekb.llm import fm_dedup, minhash, suffix_dedup

SCHEMA = "doc_id long, text string"


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(5)
    prose = lambda n: [f"w{rng.randrange(10**6)}" for _ in range(n)]
    shared = prose(12)
    return [" ".join(prose(rng.randint(1, 9)) + shared * (k % 2) + prose(rng.randint(9, 15))) for k in range(4000)]


def test_suffix_dedup(spark, texts):
    length = 60
    got = Counter((r.n_bytes, r.n_removed, r.kept) for r in suffix_dedup.dedup(spark.createDataFrame([(None, t) for t in texts], SCHEMA), length, 8, 8).collect())
    data = [t.encode() for t in texts]
    seen, want = Counter(b[p : p + length] for b in data for p in range(len(b) - length + 1)), Counter()
    for b in data:
        gone = bytearray(len(b))
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                gone[p : p + length] = b"\1" * length
        want[len(b), sum(gone), bytes(x for x, g in zip(b, gone, strict=True) if not g)] += 1
    assert got == want


@pytest.mark.parametrize("hot", [4000, 1])
def test_substring_dedup(spark, texts, hot, monkeypatch):
    monkeypatch.setattr(fm_dedup, "HOT", hot)
    length = 10
    docs = spark.createDataFrame([(None, t) for t in texts], SCHEMA)
    tags = {r[0]: r[1] for r in docs.selectExpr("text", "xxhash64(text)").collect()}
    got = Counter((r.n_words, r.n_removed, r.kept) for r in fm_dedup.dedup(docs, length, 5).collect())
    first, want = {}, Counter()
    for t in texts:
        w = t.split()
        for p in range(len(w) - length + 1):
            key = tuple(w[p : p + length])
            first[key] = min(first.get(key, (p, tags[t])), (p, tags[t]))
    for t in texts:
        w = t.split()
        gone = [False] * len(w)
        for p in range(len(w) - length + 1):
            if first[tuple(w[p : p + length])] != (p, tags[t]):
                gone[p : p + length] = [True] * length
        want[len(w), sum(gone), " ".join(x for x, g in zip(w, gone, strict=True) if not g).encode()] += 1
    assert got == want


def test_near_duplicates(spark):
    rng = random.Random(6)
    texts = [" ".join(f"w{rng.randrange(10**6)}" for _ in range(40)) for _ in range(4000)]
    rows = [(None, t) for t in texts] + [(k, f"{t} {k}") for k, t in enumerate(texts)]
    got = Counter(r.component_id for r in minhash.near_duplicates(spark.createDataFrame(rows, SCHEMA)).collect())
    assert got == Counter({k: 2 for k in range(len(texts))})
    kept = minhash.keep_one(spark.createDataFrame(rows[: len(texts)], SCHEMA))
    assert sorted(r.text for r in kept.collect()) == sorted(texts)
