"""op1_suffix_dedup samples many texts at once and compares the windows of a rank in one task, with the results that each alone would give."""

import random

import numpy as np
import pyarrow as pa
import pytest

from corekb.llm import suffix_dedup as S
from corekb.llm.anchors import pack, unpack


def bounds_of(texts):
    return np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)


@pytest.mark.parametrize("length, spread, gram", [(60, 8, 8), (400, 96, 16)])
def test_texts_together_are_sampled_as_each_alone(length, spread, gram):
    rng = random.Random(5)
    prose = lambda n: bytes(rng.choice(b"abcdefgh ") for _ in range(n))
    sizes = [0, 3, length - 1, length, length + 1, 0, 0, 5 * length, 2, 3 * length, *(rng.randint(0, 9 * length) for _ in range(40)), 0]
    texts = [prose(n) for n in sizes] + [b"x" * (3 * length), b"x" * (2 * length), b"ab" * (2 * length), b""]
    together = S.sampled(np.frombuffer(b"".join(texts), dtype=np.uint8), bounds_of(texts), length, spread, gram)
    alone = [S.sampled(np.frombuffer(t, dtype=np.uint8), bounds_of([t]), length, spread, gram) for t in texts]
    rows = np.repeat(np.arange(len(texts)), [len(x[0]) for x in alone])
    assert together[0].tolist() == rows.tolist() and len(rows) > 100
    for got, each in zip(together[1:], zip(*[x[1:] for x in alone], strict=True), strict=True):
        assert got.tolist() == np.concatenate(each).tolist()


def stretches(seed):
    """Rows of _windows() in order of their rank, of which some share windows, and the windows of each."""
    draw = np.random.default_rng(seed)
    rows = []
    for inner in sorted(draw.integers(-(2**62), 2**62, 40).tolist()):
        pool = draw.integers(0, 2**63, 30).astype(np.uint64)
        for k in range(int(draw.integers(2, 9))):
            low, high = sorted(draw.integers(0, 8, 2).tolist())
            names = np.array([pool[2 * d + int(draw.integers(0, 2))] for d in range(high, low - 1, -1)], dtype=np.uint64)
            at = int(pack(np.int64(1000 + k), np.int64(low), np.int64(high)))
            rows.append((inner, int(draw.integers(1, 3)) if k else 1, 9, len(rows), -len(rows), at, names.tobytes()))
    names = ["inner", "n", "kinds", "doc", "tag", "at", "names"]
    kinds = [pa.int64()] * 6 + [pa.binary()]
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def test_windows_of_a_rank_meet_in_one_task():
    table, length = stretches(2), 60
    single = [r for b in S._single(iter(table.to_batches(max_chunksize=11))) for r in b.to_pylist()]
    assert len(single) == sum((h - lo + 1) for _, lo, h in (unpack(np.int64(a)) for a in table.column("at").to_pylist()))
    total: dict = {}
    for r in single:
        total[r["inner"], r["name"]] = total.get((r["inner"], r["name"]), 0) + r["n"]
    want = {(r["doc"], r["tag"], p) for r in single if r["n"] == 1 and total[r["inner"], r["name"]] > 1 for p in range(r["start"], r["start"] + length)}
    assert want
    for rows in (1, 7, 10_000):
        spans = [r for b in S._compared(length)(iter(table.to_batches(max_chunksize=rows))) for r in b.to_pylist()]
        assert {(r["doc"], r["tag"], p) for r in spans for p in range(r["start"], r["end"])} == want
        # Windows one after the other are one span, not a row each.
        assert len(spans) < sum(r["n"] == 1 and total[r["inner"], r["name"]] > 1 for r in single)


@pytest.mark.parametrize("kinds", [4000, 3, 0])
def test_hot_ranks_go_window_by_window(spark, kinds, monkeypatch):
    """Passages between texts of their own, with few and many kinds of surroundings, and copies, against brute force."""
    monkeypatch.setattr(S, "KINDS", kinds)
    rng, length = random.Random(3), 60
    prose = lambda n: "".join(rng.choice("abcdefgh ") for _ in range(n))
    p, q = prose(400), prose(300)
    texts = [prose(rng.randint(0, 90)) + p[k : k + 150] + prose(70) for k in range(0, 200, 20)] + [prose(40) + q + prose(40), q, q + prose(9), prose(200)]
    texts += [texts[3], texts[3], "", "short"]
    data = [t.encode() for t in texts]
    rows = [(k, t) for k, t in enumerate(texts)]
    seen: dict = {}
    for b in data:
        for s in range(len(b) - length + 1):
            seen[b[s : s + length]] = seen.get(b[s : s + length], 0) + 1
    got = {r.doc_id: r for r in S.dedup(spark.createDataFrame(rows, "doc_id long, text string"), length, 8, 8).collect()}
    for k, b in enumerate(data):
        gone = bytearray(len(b))
        for s in range(len(b) - length + 1):
            if seen[b[s : s + length]] > 1:
                gone[s : s + length] = b"\1" * length
        assert (got[k].n_removed, got[k].kept) == (sum(gone), bytes(x for x, g in zip(b, gone, strict=True) if not g)), k
