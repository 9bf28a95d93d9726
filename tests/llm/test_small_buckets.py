"""Small buckets of op6_minhash are compared many at once, with the pairs that each alone would give."""

import numpy as np
import pyarrow as pa
import pytest

from corekb.llm import minhash as M


def members(seed: int) -> pa.Table:
    """Buckets of 2 to 9 near copies, and one of 80."""
    draw, rows = np.random.default_rng(seed), []
    for bucket, size in enumerate([*draw.integers(2, 10, 60), 80]):
        base = draw.integers(0, 2**63, 300).astype(np.uint64)
        for k in range(size):
            own = draw.integers(0, 2**63, int(draw.integers(0, 60))).astype(np.uint64)
            names = np.unique(np.concatenate([base[: 300 - len(own)], own]))
            row = np.zeros(len(names), dtype=np.int64)
            rows.append((bucket, 0, 0, 0, bucket * 1000 + k, bucket * 1000 + k // 2, len(names), M.registers(row, names, 1)[0].tobytes(), M.parities(row, names, 1)[0].tobytes()))
    kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()]
    names = ["bucket", "one", "two", "block", "node", "component", "n", "sketch", "parity"]
    return pa.Table.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


@pytest.mark.parametrize("best", [True, False])
def test_the_same_pairs_one_by_one_and_together(monkeypatch, best):
    table = members(3)
    got = lambda rows: {tuple(r.values()) for b in M._blocks(80, best)(iter(table.to_batches(max_chunksize=rows))) for r in b.to_pylist()}
    together = got(10_000)
    assert together == got(7) and len(together) > 100
    monkeypatch.setattr(M, "FEW_MEMBERS", 0)
    assert together == got(10_000)


def test_tables_hold_whole_groups():
    table = members(4)
    parts = list(M._whole(iter(table.to_batches(max_chunksize=5)), ["bucket"]))
    held = [set(p.column("bucket").to_pylist()) for p in parts]
    assert sum(map(len, held)) == len(set().union(*held)) == 61 and sum(p.num_rows for p in parts) == table.num_rows
