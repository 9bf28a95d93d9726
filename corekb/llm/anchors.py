"""Sampled suffix positions: the places of a sequence from which all repeats of a given length can be named.

A window of `length` symbols is owned by the leftmost position of least hash among its first `spread`
symbols. Equal windows are owned at the same offset, so only owners need to meet across documents, about
2/(spread+1) of all positions. For an owner `a` the windows it owns start at a-high .. a-low; the stretch
a .. a+length-spread+1 lies in all of them, and a-high .. a-low+length holds them all.

A document is known by `doc` (its doc_id, the least long for null) and `tag`, a 64-bit hash of its text, so rows
that share a doc_id with different texts stay apart, and rows equal in both are one document.
A position is packed into one long: its place, then high and low.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corekb.llm import scan
from corekb.scratch import release, staged

_PLACE = np.uint64((1 << 24) - 1)


def owners(hashes: np.ndarray, n_windows: int, spread: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(position, low, high) of the owners of windows 0 .. n_windows-1, given a hash of what starts at each position.

    low and high are the least and the greatest offset between an owner and the start of a window it owns.
    """
    if n_windows <= 0:
        return (np.zeros(0, dtype=np.int64),) * 3
    firsts, lasts, places = [], [], []
    step = 1 << 22
    for base in range(0, n_windows, step):
        count = min(step, n_windows - base)
        part = hashes[base : base + count + spread - 1]
        least = (part & ~_PLACE) | np.arange(len(part), dtype=np.uint64)
        done, half = 1, len(part)
        while done < spread:
            more = min(done, spread - done)
            half = len(least) - more
            least = np.minimum(least[:half], least[more:])
            done += more
        change = np.flatnonzero(least[1:count] != least[: count - 1]) + 1
        first = np.concatenate([[0], change])
        places.append((least[first] & _PLACE).astype(np.int64) + base)
        firsts.append(first + base)
        lasts.append(np.concatenate([change, [count]]) - 1 + base)
    place, first, last = (np.concatenate(x) for x in (places, firsts, lasts))
    # An owner on both sides of a step is one owner.
    new = np.concatenate([[True], place[1:] != place[:-1]])
    place, first = place[new], first[new]
    last = last[np.concatenate([new[1:], [True]])]
    return place, place - last, place - first


def key_columns() -> tuple[Column, Column]:
    """doc and tag of a row with doc_id and text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))), F.xxhash64(text)


def keyed(docs: DataFrame) -> DataFrame:
    """(doc_id, text, doc, tag)"""
    doc, tag = key_columns()
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), doc.alias("doc"), tag.alias("tag"))


def pack(place: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    return (place << 14) | (high << 7) | low


def unpack(at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place, low, high)"""
    return at >> 14, at & 127, (at >> 7) & 127


#: Python twins of unpack() for columns.
PLACE, LOW, HIGH = "shiftright(at, 14)", "at & 127", "shiftright(at, 7) & 127"

Symbols = Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray, np.ndarray]]


def positions(docs: DataFrame, symbols: Symbols, length: int, spread: int, gram: int) -> DataFrame:
    """(doc, tag, at, inner, outer) of the owners in each text of keyed(docs).

    `symbols` turns a group of texts into (values, hashes of symbols, bounds of rows in symbols). inner
    names the stretch in all windows of the owner, outer the stretch that holds them all, and how they lie.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, bounds = scan.texts(batch)
            docs, tags = batch.column(1).to_numpy(), batch.column(2).to_numpy()
            for a, b in scan.groups(bounds):
                values, _, rows = symbols(data[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a])
                sums = scan.Sums(values)
                out: list[tuple[np.ndarray, ...]] = []
                for k in range(b - a):
                    first, end = int(rows[k]), int(rows[k + 1])
                    n = end - first - length + 1
                    if n <= 0:
                        continue
                    starts = np.arange(first, min(first + n + spread - 1, end - gram + 1))
                    place, low, high = owners(sums.of(starts, starts + gram), n, spread)
                    here = place + first
                    inner = sums.of(here, here + length - spread + 1)
                    outer = scan.mix(sums.of(here - high, here - low + length) ^ (high * 128 + low).astype(np.uint64))
                    out.append((np.full(len(place), docs[a + k]), np.full(len(place), tags[a + k]), pack(place, low, high), inner.view(np.int64), outer.view(np.int64)))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], names=["doc", "tag", "at", "inner", "outer"])

    return docs.select("text", "doc", "tag").mapInArrow(run, "doc long, tag long, at long, inner long, outer long")


def repeated(found: DataFrame, *key: str, keys: DataFrame | None = None) -> DataFrame:
    """The rows of `found` whose `key` some other row shares, as a staged table; `keys` are the keys alone, where they come cheaper.

    Counts meet before the shuffle. The join builds on the repeated keys, each there once, and reads them from
    a table, so that Spark can split the rows of a hot key.
    """
    shared = staged((found if keys is None else keys).groupBy(*key).count().where("count > 1").drop("count"), free=True)
    kept = staged(found.join(shared.hint("shuffle_hash"), list(key)), free=True)
    release(shared)
    return kept
