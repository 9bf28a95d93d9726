"""Substring removal with FM-indexes over shards of the places where texts may repeat.

Texts are words. Sampled word positions (see anchors) that share the stretch in all their windows meet by
rank, as in the suffix operator, since nothing else can repeat; of those with equal surroundings only
the earliest can keep its windows. The earliest ones of each kind, where the surroundings differ, are
dealt to shards by rank. A shard holds an FM-index of its stretches: a Burrows-Wheeler transform of
word ids in a wavelet tree whose levels are bit vectors with counts per 64 bits. The stretches are streamed
against it: backward search from each place gives the matching statistic, cut off at the window's length;
where it reaches that length, all occurrences of the window share one range of rows, and all but the
earliest of them go.

A rank that very many stretches share (over `HOT`) is not dealt to one shard: its stretches are dealt
window by window, by the window's own name, equal ones meeting in a smallest place before the shuffle.

A window goes if its words also start earlier: at a smaller doc_id, or earlier in the same document. Every word that a
window which goes covers, goes.

Defined cases: null and blank texts have no words; texts under the threshold lose none; a null doc_id comes before all others; rows equal in doc_id and
text are one document; rows that share only the doc_id are ordered by place, then by a tag of the text; an empty
table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import sha256

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corekb.llm import scan
from corekb.llm.anchors import HIGH, LOW, PLACE, keyed, pack, positions, repeated, unpack
from corekb.llm.suffix_dedup import cover
from corekb.scratch import release, staged

LENGTH = 20
SPREAD = 10
#: Stretches of one rank beyond which they are dealt window by window, and stretches in a shard, on average.
HOT = 4000
SHARD = 8000


def _words(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    starts, ends, rows = scan.word_bounds(data, bounds, scan.NOT_BLANK)
    hashes = scan.word_hashes(data, starts, ends)
    return hashes, hashes, rows


class Bits:
    """A bit vector with the number of ones before each place."""

    def __init__(self, bits: np.ndarray) -> None:
        padded = np.zeros((len(bits) // 64 + 1) * 64, dtype=np.uint8)
        padded[: len(bits)] = bits
        self.words = np.packbits(padded, bitorder="little").view(np.uint64)
        self.before = np.concatenate([[0], np.cumsum(np.bitwise_count(self.words))]).astype(np.int64)

    def ones(self, at: np.ndarray) -> np.ndarray:
        word, bit = at >> 6, (at & 63).astype(np.uint64)
        return self.before[word] + np.bitwise_count(self.words[word] & ((np.uint64(1) << bit) - np.uint64(1)))


class WaveletTree:
    """Ranks of symbols in a sequence over 0 .. 2**levels - 1; one bit vector a level, most significant first."""

    def __init__(self, symbols: np.ndarray) -> None:
        self.levels = max(1, int(symbols.max(initial=0)).bit_length())
        self.bits: list[Bits] = []
        for k in range(self.levels - 1, -1, -1):
            bit = (symbols >> k & 1).astype(np.uint8)
            self.bits.append(Bits(bit))
            symbols = np.concatenate([symbols[bit == 0], symbols[bit == 1]])
        self.n = len(symbols)
        self.zeros = [self.n - int(b.before[-1]) for b in self.bits]

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often each symbol stands before its place `at`."""
        low = np.zeros_like(at)
        for k, (bits, zeros) in enumerate(zip(self.bits, self.zeros, strict=True)):
            one = (symbol >> (self.levels - 1 - k) & 1) == 1
            ones_low, ones_at = bits.ones(low), bits.ones(at)
            low = np.where(one, zeros + ones_low, low - ones_low)
            at = np.where(one, zeros + ones_at, at - ones_at)
        return at - low


def suffix_order(symbols: np.ndarray, longest: int) -> np.ndarray:
    """Suffixes in order, told apart by their first `longest` symbols at least."""
    rank, step = symbols.astype(np.int64), 1
    order = np.argsort(rank, kind="stable")
    while True:
        second = np.zeros_like(rank)
        second[:-step] = rank[step:] + 1
        key = rank * (int(rank.max(initial=0)) + 2) + second
        order = np.argsort(key, kind="stable")
        new = np.concatenate([[0], np.cumsum(np.diff(key[order]) != 0)])
        rank[order] = new
        step *= 2
        if step > longest or new[-1] == len(rank) - 1:
            return order


class FMIndex:
    """Stretches of word hashes, each ended by a mark (symbol 0)."""

    def __init__(self, hashes: np.ndarray, sizes: np.ndarray) -> None:
        self.alphabet, ids = np.unique(hashes, return_inverse=True)
        ends = np.cumsum(sizes) + np.arange(len(sizes))
        text = np.zeros(len(hashes) + len(sizes), dtype=np.int64)
        inside = np.ones(len(text), dtype=bool)
        inside[ends] = False
        text[inside] = ids + 1
        self.text, self.starts = text, np.concatenate([[0], ends[:-1] + 1])
        order = suffix_order(text, int(sizes.max(initial=1)) + 1)
        self.tree = WaveletTree(text[order - 1])
        self.less = np.concatenate([[0], np.cumsum(np.bincount(text, minlength=len(self.alphabet) + 1))])

    def back(self, symbol: np.ndarray, first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The rows of all suffixes that put `symbol` before those of rows first .. last (end exclusive)."""
        return self.less[symbol] + self.tree.rank(symbol, first), self.less[symbol] + self.tree.rank(symbol, last)

    def statistics(self, ends: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
        """For each place that ends a stretch of text: how many symbols back from it occur elsewhere too, `most` at
        most, and the first row of the range that the backward search ends in."""
        n = len(self.text)
        first, last = np.zeros(len(ends), dtype=np.int64), np.full(len(ends), n, dtype=np.int64)
        size = np.zeros(len(ends), dtype=np.int64)
        live = np.arange(len(ends))
        for k in range(most):
            symbol = self.text[ends[live] - 1 - k]
            a, b = self.back(symbol, first[live], last[live])
            good = (b - a >= 2) & (symbol > 0)
            live = live[good]
            first[live], last[live] = a[good], b[good]
            size[live] = k + 1
        return size, first


def later_windows(hashes: np.ndarray, sizes: np.ndarray, docs: np.ndarray, tags: np.ndarray, at: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(stretch, start in the text) of each window of the stretches that also starts earlier in another one."""
    index = FMIndex(hashes, sizes)
    place, low, high = unpack(at)
    count = high - low + 1
    which = np.repeat(np.arange(len(at)), count)
    step = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
    start = (place - high)[which] + step
    size, row = index.statistics(index.starts[which] + step + length, length)
    whole = np.flatnonzero(size == length)
    which, start, row = which[whole], start[whole], row[whole]
    order = np.lexsort((tags[which], start, docs[which], row))
    later = order[1:][row[order[1:]] == row[order[:-1]]]
    return which[later], start[later]


def _stretches(length: int, single: bool):
    """(key, doc, tag, at, words) of each given position of a text: the words that all its windows are made of, or those of each window."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, bounds = scan.texts(batch)
            for k in range(batch.num_rows):
                hashes, _, _ = _words(data[bounds[k] : bounds[k + 1]], np.array([0, bounds[k + 1] - bounds[k]]))
                owned = batch.column(1)[k].values
                at, key = owned.field("at").to_numpy(), owned.field("inner").to_numpy()
                place, low, high = unpack(at)
                if single:
                    size = high - low + 1
                    offset = np.repeat(high, size) - np.arange(int(size.sum())) + np.repeat(np.cumsum(size) - size, size)
                    place = np.repeat(place, size)
                    at, low, high = pack(place, offset, offset), offset, offset
                    key = scan.Sums(hashes).of(place - offset, place - offset + length).view(np.int64)
                words = [hashes[a:b].tobytes() for a, b in zip((place - high).tolist(), (place - low + length).tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(key), *[batch.column(c).take(pa.array([k] * len(at))) for c in (2, 3)], pa.array(at), pa.array(words, pa.binary())], names=["key", "doc", "tag", "at", "words"])

    return run


def _search(length: int):
    def run(table: pa.Table) -> pa.Table:
        words = table.column("words").combine_chunks().to_pylist()
        hashes = np.frombuffer(b"".join(words), dtype=np.uint64)
        sizes = np.array([len(w) // 8 for w in words], dtype=np.int64)
        docs, tags, at = (table.column(x).to_numpy() for x in ("doc", "tag", "at"))
        which, start = later_windows(hashes, sizes, docs, tags, at, length)
        return pa.table({"doc": docs[which], "tag": tags[which], "start": start, "end": start + length})

    return run


def later_spans(docs: DataFrame, length: int = LENGTH, spread: int = SPREAD) -> DataFrame:
    """(doc, tag, spans): stretches (start, end), in words, of windows whose words also start earlier; they may overlap."""
    texts = keyed(docs)
    alive = repeated(positions(texts, _words, length, spread, 1), "inner")
    pairs = staged(alive.groupBy("inner", "outer").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("doc", "at", "tag")).alias("first")), free=True)
    place = ["tag", F.expr(f"{PLACE} - ({HIGH})").alias("start"), F.expr(f"{PLACE} - ({LOW}) + {length}").alias("end")]
    met = alive.join(pairs.where("n > 1").select("inner", "outer", "first"), ["inner", "outer"])
    full = met.where((F.col("doc") != F.col("first.doc")) | (F.col("at") != F.col("first.at")) | (F.col("tag") != F.col("first.tag"))).select("doc", *place)
    kinds = pairs.groupBy("inner").count().where("count > 1").select("inner", (F.col("count") > HOT).alias("hot"))
    parting = staged(pairs.join(kinds, "inner").select("inner", "hot", "first.doc", "first.tag", "first.at"), free=True)

    def stretches(chosen: DataFrame, single: bool) -> DataFrame:
        owned = chosen.groupBy("doc", "tag").agg(F.collect_list(F.struct("at", "inner")).alias("owned"))
        held = texts.join(owned.hint("shuffle_hash"), ["doc", "tag"]).select("text", "owned", "doc", "tag")
        return held.mapInArrow(_stretches(length, single), "key long, doc long, tag long, at long, words binary")

    counts = {r[0]: r[1] for r in parting.groupBy("hot").count().collect()}
    shards = max(1, -(-counts.get(False, 0) // SHARD))
    dealt = stretches(parting.where("not hot"), False).withColumn("shard", F.pmod(F.xxhash64("key"), F.lit(shards)))
    later = full.unionByName(dealt.groupBy("shard").applyInArrow(_search(length), "doc long, tag long, start long, end long"))
    if counts.get(True):
        windows = stretches(parting.where("hot"), True).select("key", "words", "doc", "tag", F.expr(f"{PLACE} - ({LOW})").alias("start"))
        earliest = windows.groupBy("key", "words").agg(F.min(F.struct("doc", "start", "tag")).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
        again = windows.join(earliest, ["key", "words"]).where(F.struct("doc", "start", "tag") != F.col("first"))
        later = later.unionByName(again.select("doc", "tag", "start", (F.col("start") + length).alias("end")))
    spans = staged(later.groupBy("doc", "tag").agg(F.collect_set(F.struct("start", "end")).alias("spans")), free=True)
    release(alive, pairs, parting)
    return spans


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        spans, out = batch.column(2), [[], [], [], []]
        data, bounds = scan.texts(batch)
        for k in range(batch.num_rows):
            words = data[bounds[k] : bounds[k + 1]].tobytes().split()
            if spans[k].is_valid:
                gone = cover(len(words), spans[k].values.field("start").to_numpy(), spans[k].values.field("end").to_numpy())
                kept = b" ".join(w for w, g in zip(words, gone.tolist(), strict=True) if not g)
                n = int(gone.sum())
            else:
                kept, n = b" ".join(words), 0
            for o, x in zip(out, (len(words), n, sha256(kept).hexdigest(), kept), strict=True):
                o.append(x)
        yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(o, t) for o, t in zip(out, (pa.int64(), pa.int64(), pa.string(), pa.binary()), strict=True)]], names=["doc_id", "n_words", "n_removed", "kept_sha256", "kept"])


def dedup(docs: DataFrame, length: int = LENGTH, spread: int = SPREAD) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256, kept): each text without the words that repeat earlier ones."""
    texts = keyed(docs)
    spans = later_spans(docs, length, spread)
    joined = texts.join(spans.hint("shuffle_hash"), ["doc", "tag"], "left").select("doc_id", "text", "spans")
    kind = docs.schema["doc_id"].dataType.simpleString()
    return joined.mapInArrow(_cut, f"doc_id {kind}, n_words long, n_removed long, kept_sha256 string, kept binary")


def op2_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return dedup(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("kept")


OP2_SQL = r"""
WITH doc AS (SELECT row_number() OVER (ORDER BY doc_id) AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT r, k, md5(array_to_string(w[k : k + 19], ' ')) AS g FROM (SELECT r, w, unnest(range(1, len(w) - 18)) AS k FROM doc WHERE len(w) >= 20)),
later AS (SELECT r, k FROM (SELECT r, k, row_number() OVER (PARTITION BY g ORDER BY r, k) AS place FROM win) WHERE place > 1),
gone AS (SELECT DISTINCT r, unnest(range(k, k + 20)) AS p FROM later),
word AS (SELECT r, unnest(range(1, len(w) + 1)) AS p, unnest(w) AS x FROM doc),
told AS (SELECT r, count(*) FILTER (g.p IS NOT NULL) AS n_removed, string_agg(x, ' ' ORDER BY p) FILTER (g.p IS NULL) AS kept
         FROM word LEFT JOIN gone g USING (r, p) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM doc LEFT JOIN told USING (r)
"""
