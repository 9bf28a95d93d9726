"""Exact substring removal by distributed prefix doubling over sampled suffixes.

Suffixes are sampled where a window of grams has its least hash (see anchors), so that equal windows of text hold the
same samples at the same places. A suffix is first ranked by its bytes up to the second sample after it. Then come the
doubling rounds: at offsets of 2, 4, 8 ... samples each suffix looks up the rank of the one so many samples on, and the
pair of both ranks is its next rank. In each round suffixes meet by rank; those of a unique rank drop out, and those
whose next prefix would leave the bytes that all windows they own are sure to hold have their rank. Two more rounds
pair that rank with the bytes up to the end of what all these windows share, and then with the whole stretch that holds
them, past the threshold: pairs equal there repeat in full. Only where stretches of one rank go different ways (the ends
of passages) are windows ranked one by one.

A rank is the 64-bit fingerprint of the prefix it stands for, so ranks need no global numbering and no text moves in the
rounds. Each round ends in tables in the shared folder: a lost executor repeats one round at most, and the join
that keeps repeated ranks reads finished counts, so Spark can split it where one rank is hot.
A window counts as repeated on 128 bits of fingerprints.

Every byte covered by a repeated window goes, first occurrences included. Texts are UTF-8 bytes. What repeats without
reaching the threshold stays, but is reported: n_shared counts a text's sampled suffixes whose whole rank (the bytes up to the
sample `last` places on) another document has too.

Defined cases: null and empty texts have no bytes and lose none; texts under the threshold lose none; rows equal in doc_id and
text are one document for naming places, but their windows occur once per row, and so repeat;
an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from hashlib import sha256

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corekb.llm import scan
from corekb.llm.anchors import HIGH, LOW, PLACE, keyed, owners, pack, repeated, unpack
from corekb.scratch import release, staged

LENGTH = 400
SPREAD = 96
GRAM = 16
#: Bytes of text sampled at once, so that their sums stay in a core's cache.
AT_ONCE = 1 << 16
#: Stretches of one rank that go different ways, up to which they are compared in one task.
KINDS = 4000
_SUFFIX = "doc long, tag long, line int, k int, last int, at long, rank long, tail long, outer long"
_NAMES = [c.split()[0] for c in _SUFFIX.split(", ")]


def sampled(data: np.ndarray, bounds: np.ndarray, length: int, spread: int, gram: int) -> tuple[np.ndarray, ...]:
    """(row, k, last, at, rank, tail, outer) of the sampled suffixes of texts that lie one after the other, in order of place.

    k numbers the samples of a text; `last` is the greatest power of two so that this many samples on is still inside every
    window that the suffix owns. Samples behind the last window own none (`at` is -1) and are there to be looked up.
    Texts are taken together since most are short; what crosses a bound is no window, and texts under `length` bytes have none.
    """
    if len(data) < length:
        return tuple(np.zeros(0, dtype=np.int64) for _ in range(7))
    sums = scan.Sums(scan.BYTE_VALUES[0][data])
    drawn = sums.draws(gram)
    place, low, high = owners(drawn, len(drawn) - spread + 1, spread)
    row = np.searchsorted(bounds, place, side="right") - 1
    end = bounds[row + 1]
    first, final = np.maximum(place - high, bounds[row]), np.minimum(place - low, end - gram - spread + 1)
    use = np.flatnonzero((first <= final) & (end - bounds[row] >= length))
    place, row, end, first, final = (x[use] for x in (place, row, end, first, final))
    own = first <= end - length
    low = place - np.minimum(final, end - length)
    # All samples up to here are inside each window that the suffix owns.
    edges = np.searchsorted(row, np.arange(len(bounds)))
    steps = np.minimum(np.searchsorted(place, place + length - gram - 2 * spread + 2, side="right"), edges[row + 1]) - 1 - np.arange(len(place))
    k = np.flatnonzero(steps >= 2)
    own, low, high, row = own[k], low[k], (place - first)[k], row[k]
    last = 1 << (np.frexp(steps[k])[1] - 1).astype(np.int64)
    here = place[k]
    rank = sums.of(here, place[k + 2])
    mine = np.flatnonzero(own)
    tail, outer = (np.zeros(len(k), dtype=np.uint64) for _ in range(2))
    a, lo, hi = here[mine], low[mine], high[mine]
    tail[mine] = sums.of(place[k[mine] + last[mine]], a + length - spread + 1)
    outer[mine] = scan.mix(sums.of(a - hi, a - lo + length) ^ (hi * 128 + lo).astype(np.uint64))
    at = np.full(len(k), -1, dtype=np.int64)
    at[mine] = pack(a - bounds[row[mine]], lo, hi)
    return row, k - edges[row], last, at, rank.view(np.int64), tail.view(np.int64), outer.view(np.int64)


def suffixes(texts: DataFrame, length: int, spread: int, gram: int, ranks_only: bool = False) -> DataFrame:
    """sampled() of each row of keyed(), with doc, tag and `line`, which tells equal rows of one task apart; or doc and first rank alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        line = 0
        for batch in batches:
            data, bounds = scan.texts(batch)
            docs, tags = batch.column(1).to_numpy(), batch.column(2).to_numpy()
            for a, b in scan.groups(bounds):
                out: list[tuple[np.ndarray, ...]] = []
                for c, d in scan.groups(bounds[a : b + 1], AT_ONCE):
                    c, d = a + c, a + d
                    row, k, last, *found = sampled(data[bounds[c] : bounds[d]], bounds[c : d + 1] - bounds[c], length, spread, gram)
                    if ranks_only:
                        out.append((docs[c + row], found[1]))
                        continue
                    out.append((docs[c + row], tags[c + row], ((line + c + row) & 0x7FFFFFFF).astype(np.int32), k.astype(np.int32), last.astype(np.int32), *found))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], names=["doc", "rank"] if ranks_only else _NAMES)
            line += batch.num_rows

    return texts.select("text", "doc", "tag").mapInArrow(run, "doc long, rank long" if ranks_only else _SUFFIX)


def shared_ranks(found: DataFrame, keys: DataFrame) -> DataFrame:
    """The suffixes of `found` whose rank is there again, and whether in another document (`abroad`); `keys` has their doc and rank."""
    counted = keys.groupBy("rank").agg(F.count(F.lit(1)).alias("n"), (F.min("doc") < F.max("doc")).alias("abroad"))
    shared = staged(counted.where("n > 1").drop("n"), free=True)
    kept = staged(found.join(shared.hint("shuffle_hash"), "rank"), free=True)
    release(shared)
    return kept


def doubled(texts: DataFrame, length: int, spread: int, gram: int) -> list[DataFrame]:
    """The doubling rounds over the suffixes of keyed() texts: staged tables (doc, tag, line, at, rank, last, tail, outer, abroad)
    of those that still share their rank when it is whole, one table a round.

    The first round names the samples of each text twice, since that is cheaper than a table of all of them.
    """
    alive = shared_ranks(suffixes(texts, length, spread, gram), suffixes(texts, length, spread, gram, ranks_only=True))
    done, offset = [], 2
    while True:
        done.append(alive.where((F.col("last") == offset) & (F.col("at") >= 0)).drop("k"))
        # What `offset` samples on starts has a rank that repeats, or else this suffix is unique.
        there = Window.partitionBy("doc", "tag", "line").orderBy("k").rangeBetween(offset, offset)
        ahead = alive.drop("abroad").withColumn("ahead", F.first("rank").over(there)).where((F.col("last") > offset) & F.col("ahead").isNotNull())
        found = staged(ahead.withColumn("rank", F.xxhash64("rank", "ahead")).drop("ahead"), free=True)
        if found.isEmpty():
            release(found)
            return done
        alive, offset = shared_ranks(found, found), offset * 2
        release(found)


def _windows(length: int):
    """(inner, n, kinds, doc, tag, at, names) of each stretch that the given positions of a text own: the names of its windows, in order of start."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, bounds = scan.texts(batch)
            docs, tags, lists = batch.column(1).to_numpy(), batch.column(2).to_numpy(), batch.column(3)
            for r, q in scan.groups(bounds):
                out: list[tuple[np.ndarray, ...]] = []
                for k in range(r, q):
                    # Another table of values and another base than those of the ranks so far.
                    sums = scan.Sums(scan.BYTE_VALUES[1][data[bounds[k] : bounds[k + 1]]], 1)
                    owned = lists[k].values
                    at, *rest = (owned.field(x).to_numpy() for x in ("at", "inner", "n", "kinds"))
                    start, size = _starts(at)
                    out.append((*rest, np.full(len(at), docs[k]), np.full(len(at), tags[k]), at, size, sums.of(start, start + length)))
                *columns, size, names = (np.concatenate(x) for x in zip(*out, strict=True))
                ends = np.concatenate([[0], np.cumsum(size * 8)])
                for c, d in scan.groups(ends):
                    packed = pa.BinaryArray.from_buffers(pa.binary(), d - c, [None, pa.py_buffer((ends[c : d + 1] - ends[c]).astype(np.int32)), pa.py_buffer(names[ends[c] // 8 : ends[d] // 8])])
                    yield pa.RecordBatch.from_arrays([*(pa.array(x[c:d]) for x in columns), packed], names=["inner", "n", "kinds", "doc", "tag", "at", "names"])

    return run


def _starts(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The starts of the windows that positions own, one position after the other, and their number for each."""
    place, low, high = unpack(at)
    size = high - low + 1
    return np.repeat(place - high - (np.cumsum(size) - size), size) + np.arange(int(size.sum())), size


def _names(packed: pa.Array) -> np.ndarray:
    """The names of the windows of all rows, one after the other."""
    bounds = np.frombuffer(packed.buffers()[1], dtype=np.int32, count=len(packed) + 1, offset=4 * packed.offset)
    return np.frombuffer(packed.buffers()[2], dtype=np.uint8)[bounds[0] : bounds[-1]].copy().view(np.uint64)


def _single(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(inner, name, n, doc, tag, start): the rows of _windows(), one for each window."""
    for batch in batches:
        if batch.num_rows:
            start, size = _starts(batch.column(5).to_numpy())
            inner, n, doc, tag = (np.repeat(batch.column(c).to_numpy(), size) for c in (0, 1, 3, 4))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (inner, _names(batch.column(6)).view(np.int64), n, doc, tag, start)], names=["inner", "name", "n", "doc", "tag", "start"])


def _compared(length: int):
    """(doc, tag, start, end): what the windows of lone stretches cover that another stretch of their rank has too.

    The rows of _windows() come in order of `inner`; those of one rank may go on in the next batch.
    """

    def alike(inner: np.ndarray, n: np.ndarray, doc: np.ndarray, tag: np.ndarray, at: np.ndarray, names: np.ndarray) -> pa.RecordBatch:
        start, size = _starts(at)
        which = np.repeat(np.arange(len(at)), size)
        group = np.cumsum(np.diff(inner, prepend=inner[0]) != 0)[which]
        order = np.lexsort((names, group))
        new = np.flatnonzero(np.concatenate([[True], (np.diff(names[order]) != 0) | (np.diff(group[order]) != 0)]))
        total = np.add.reduceat(n[which][order], new)
        common = np.zeros(len(order), dtype=bool)
        common[order] = np.repeat(total > 1, np.diff(new, append=len(order)))
        hit = np.flatnonzero(common & (n == 1)[which])
        # Windows that start one after the other in one stretch are one span.
        apart = (np.diff(hit) != 1) | (np.diff(which[hit]) != 0)
        a, b = hit[np.concatenate([[True], apart])[: len(hit)]], hit[np.concatenate([apart, [True]])[: len(hit)]]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in (doc[which[a]], tag[which[a]], start[a], start[b] + length)], names=["doc", "tag", "start", "end"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            rows = (*(batch.column(c).to_numpy() for c in (0, 1, 3, 4, 5)), _names(batch.column(6)))
            if held:
                rows = tuple(np.concatenate(x) for x in zip(*held, rows, strict=True))
            inner, size = rows[0], _starts(rows[4])[1]
            cut = int(np.searchsorted(inner, inner[-1]))
            if cut:
                yield alike(*(x[:cut] for x in rows[:-1]), rows[-1][: int(size[:cut].sum())])
            held = [(*(x[cut:] for x in rows[:-1]), rows[-1][int(size[:cut].sum()) :])]
        if held:
            yield alike(*held[0])

    return run


def repeated_spans(docs: DataFrame, length: int = LENGTH, spread: int = SPREAD, gram: int = GRAM) -> DataFrame:
    """(doc, tag, spans, n_shared): stretches (start, end) that windows which occur more than once cover; they may overlap."""
    if length - gram + 2 < 4 * spread:
        raise ValueError("a window must hold two samples beyond the one that owns it: length - gram + 2 >= 4 * spread")
    texts = keyed(docs)
    done = doubled(texts, length, spread, gram)
    whole = staged(reduce(DataFrame.unionByName, done).select("doc", "tag", "line", "at", F.xxhash64("rank", "last", "tail").alias("inner"), "outer", "abroad"), free=True)
    release(*done)
    alive = repeated(whole.drop("line", "abroad"), "inner")
    # Equal rows are one document: any of them has the count.
    lines = whole.where("abroad").groupBy("doc", "tag", "line").agg(F.count(F.lit(1)).alias("n"))
    near = staged(lines.groupBy("doc", "tag").agg(F.max("n").alias("n_shared")), free=True)
    release(whole)
    pairs = staged(alive.groupBy("inner", "outer").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("doc", "tag", "at")).alias("first")), free=True)
    # Whole stretches that repeat.
    full = alive.join(pairs.where("n > 1").select("inner", "outer"), ["inner", "outer"]).select("doc", "tag", F.expr(f"{PLACE} - ({HIGH})").alias("start"), F.expr(f"{PLACE} - ({LOW}) + {length}").alias("end"))
    # Stretches of one rank that go different ways: one of each kind stands for it, window by window.
    kinds = staged(pairs.groupBy("inner").agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1"), free=True)
    parting = pairs.join(kinds.hint("shuffle_hash"), "inner").select("inner", "n", "kinds", "first.doc", "first.tag", "first.at")
    owned = parting.groupBy("doc", "tag").agg(F.collect_list(F.struct("at", "inner", "n", "kinds")).alias("owned"))
    held = texts.join(owned.hint("shuffle_hash"), ["doc", "tag"]).select("text", "doc", "tag", "owned")
    named = staged(held.mapInArrow(_windows(length), "inner long, n long, kinds long, doc long, tag long, at long, names binary"), free=True)
    release(kinds)
    # The kinds of most ranks are few and meet in one task; others are dealt window by window.
    few = named.where(F.col("kinds") <= KINDS).repartition("inner").sortWithinPartitions("inner").mapInArrow(_compared(length), "doc long, tag long, start long, end long")
    windows = named.where(F.col("kinds") > KINDS).mapInArrow(_single, "inner long, name long, n long, doc long, tag long, start long")
    common = windows.groupBy("inner", "name").agg(F.sum("n").alias("total")).where("total > 1").select("inner", "name")
    ends = few.unionByName(windows.where("n = 1").join(common, ["inner", "name"]).select("doc", "tag", "start", (F.col("start") + length).alias("end")))
    gathered = full.unionByName(ends).groupBy("doc", "tag").agg(F.collect_set(F.struct("start", "end")).alias("spans"))
    spans = staged(near.join(gathered, ["doc", "tag"], "full_outer"), free=True)
    release(alive, pairs, near, named)
    return spans


def cover(n: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Flags of n places, set where a span covers one."""
    change = np.zeros(n + 1, dtype=np.int64)
    np.add.at(change, starts, 1)
    np.add.at(change, ends, -1)
    return np.cumsum(change[:n]) > 0


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, bounds = scan.texts(batch)
        spans, out = batch.column(2), [[], [], [], [], []]
        for k in range(batch.num_rows):
            text = data[bounds[k] : bounds[k + 1]]
            removed, kept = (), text.tobytes()
            if spans[k].is_valid:
                gone = cover(len(text), spans[k].values.field("start").to_numpy(), spans[k].values.field("end").to_numpy())
                removed, kept = np.flatnonzero(np.diff(gone, prepend=False, append=False)), text[~gone].tobytes()
            for o, x in zip(out, (len(text), len(text) - len(kept), len(removed) // 2, sha256(kept).hexdigest(), kept), strict=True):
                o.append(x)
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(o, t) for o, t in zip(out, kinds, strict=True)], batch.column(3)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", "n_shared"])


def dedup(docs: DataFrame, length: int = LENGTH, spread: int = SPREAD, gram: int = GRAM) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept, n_shared): each text without its repeated bytes."""
    texts = keyed(docs)
    spans = repeated_spans(docs, length, spread, gram)
    joined = texts.join(spans.hint("shuffle_hash"), ["doc", "tag"], "left").select("doc_id", "text", "spans", F.coalesce("n_shared", F.lit(0).cast("long")).alias("n_shared"))
    kind = docs.schema["doc_id"].dataType.simpleString()
    return joined.mapInArrow(_cut, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary, n_shared long")


def op1_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    return dedup(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("kept")
