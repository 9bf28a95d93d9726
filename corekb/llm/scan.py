"""Vectorised scans of whole texts in Arrow batches: word bounds, word hashes, fingerprints of spans.

Rows are handled in groups of about `GROUP` bytes (one longer text makes a group of its own), so memory
follows the longest text and not the batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

GROUP = 1 << 21
_U = np.uint64


def _table(seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(1, 1 << 64, 256, dtype=_U)


#: Random values of the 256 bytes, and odd bases of the two rolling sums.
BYTE_VALUES = (_table(11), _table(12))
BASES = (_U(0x9E3779B97F4A7C15), _U(0xD6E8FEB86659FD93))
_powers: dict[int, np.ndarray] = {}


def powers(which: int, n: int) -> np.ndarray:
    """BASES[which] ** 0 .. n-1, modulo 2**64; which + 2: of the inverse."""
    have = _powers.get(which)
    if have is None or len(have) < n:
        base = int(BASES[which % 2])
        if which >= 2:
            base = pow(base, -1, 1 << 64)
        steps = np.full(max(n, 1 << 12), base, dtype=_U)
        steps[0] = 1
        _powers[which] = have = np.multiply.accumulate(steps)
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit sums."""
    x = x ^ (x >> _U(33))
    x = x * _U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> _U(29))
    x = x * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(32))


class Sums:
    """Fingerprints of spans of a sequence of 64-bit values, from one pass of prefix sums."""

    def __init__(self, values: np.ndarray, which: int = 0) -> None:
        self.which, n = which, len(values)
        self.upto = np.zeros(n + 1, dtype=_U)
        np.cumsum(values * powers(which, n), out=self.upto[1:])
        self.back = powers(which + 2, n + 1)

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.upto[end] - self.upto[start]) * self.back[start])

    def draws(self, size: int) -> np.ndarray:
        """A draw for each run of `size` values, from the first to the last, equal for equal runs; leading bits are the random ones."""
        x = (self.upto[size:] - self.upto[:-size]) * self.back[: len(self.upto) - size]
        x ^= x >> _U(33)
        x *= _U(0xFF51AFD7ED558CCD)
        return x


def texts(batch: pa.RecordBatch, name: str = "text") -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column, one after the other, and the bounds of its rows; a null row is empty."""
    col = batch.column(batch.schema.get_field_index(name))
    if col.null_count:
        col = col.fill_null("" if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else b"")
    col = col.cast(pa.large_binary())
    bounds = np.frombuffer(col.buffers()[1], dtype=np.int64, count=len(col) + 1, offset=8 * col.offset) if len(col) else np.zeros(1, dtype=np.int64)
    data = np.frombuffer(col.buffers()[2], dtype=np.uint8) if col.buffers()[2] is not None and bounds[-1] else np.zeros(0, dtype=np.uint8)
    return data, bounds


def groups(bounds: np.ndarray, most: int = GROUP) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about `most` bytes."""
    at, n = 0, len(bounds) - 1
    while at < n:
        to = max(at + 1, int(np.searchsorted(bounds, bounds[at] + most, side="right")) - 1)
        yield at, min(to, n)
        at = min(to, n)


def word_bounds(data: np.ndarray, bounds: np.ndarray, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words of a group, and for each row the number of words before it.

    `is_word` has 256 flags; no word crosses a row's bounds.
    """
    inside = is_word[data]
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[bounds] = True
    before = np.empty_like(inside)
    if len(inside):
        before[0], before[1:] = False, inside[:-1]
    starts = np.flatnonzero(inside & (~before | edge[:-1]))
    after = np.empty_like(inside)
    if len(inside):
        after[-1], after[:-1] = False, inside[1:]
    ends = np.flatnonzero(inside & (~after | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, bounds)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, which: int = 0) -> np.ndarray:
    if not len(starts):
        return np.zeros(0, dtype=_U)
    lens = ends - starts
    first = np.cumsum(lens) - lens
    place = np.arange(int(lens.sum())) - np.repeat(first, lens)
    values = BYTE_VALUES[which][data[place + np.repeat(starts, lens)]] * powers(which, int(lens.max()))[place]
    return mix(np.add.reduceat(values, first) + lens.astype(_U))


def flags(*ranges: tuple[int, int]) -> np.ndarray:
    out = np.zeros(256, dtype=bool)
    for a, b in ranges:
        out[a : b + 1] = True
    return out


#: Bytes of words that blanks separate, and of words of letters, digits and all beyond ASCII.
NOT_BLANK = ~flags((0x20, 0x20), (0x09, 0x0D))
ALNUM = flags((0x30, 0x39), (0x41, 0x5A), (0x61, 0x7A), (0x80, 0xFF))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32
