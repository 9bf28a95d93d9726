"""Benchmark decontamination with a generalised suffix automaton.

Test items are normalised to words and put into one suffix automaton over word ids. Training texts are
streamed: a vectorised pass finds runs of words whose short n-grams all occur in some item (nothing else
can hold a window), and only those runs walk the automaton, which keeps the longest matching length at
each word. A window is 13 consecutive item words, or a whole shorter item; words inside any window that
occurs are hit.

The automaton is broadcast. Its items are gathered only up to `BLOCK_WORDS` words at a time: a larger
test set is dealt into blocks by item, each block streams the texts once, and the hits are joined per row before anything is judged.

Defined cases: null texts have no words, and so have no hits; items without words give no window; repeated
items and rows are kept apart by row, equal item_ids count once; an empty benchmark hits nothing; an empty table gives
no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import sha256
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corekb.llm import scan
from corekb.scratch import staged

WINDOW = 13
#: Words of test items in one automaton, at most, unless one item has more: some 150 MB in each Python worker, as measured.
BLOCK_WORDS = 200_000
#: Words of a hit span that a document may keep when it is not contaminated as a whole.
LONGEST = 50
#: What rows are known by where several blocks meet.
ROW = "__row"


class ItemAutomaton:
    """Suffix automaton of several word sequences, with the items of each window at the state that holds it."""

    def __init__(self, items: list[tuple[str, list[int]]], window: int) -> None:
        self.window = window
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        for _, ids in items:
            last = 0
            for w in ids:
                last = self._extend(last, w)
        self.full: dict[int, set[str]] = {}
        self.short: dict[int, dict[int, set[str]]] = {}
        for name, ids in items:
            if not ids:
                continue
            v = 0
            for k, w in enumerate(ids):
                v = self.next[v][w]
                if k + 1 >= window:
                    self.full.setdefault(self._holding(v, window), set()).add(name)
            if len(ids) < window:
                self.short.setdefault(self._holding(v, len(ids)), {}).setdefault(len(ids), set()).add(name)
        order = sorted(range(len(self.link)), key=self.length.__getitem__)
        #: The next state towards the root, itself included, that ends a short item; -1: none.
        self.ends = [-1] * len(order)
        for v in order:
            self.ends[v] = v if v in self.short else self.ends[self.link[v]] if v else -1

    def _extend(self, last: int, w: int) -> int:
        nxt, link, length = self.next, self.link, self.length
        if (q := nxt[last].get(w)) is not None and length[q] == length[last] + 1:
            return q
        if q is not None:
            return self._clone(last, w, q)
        cur = len(nxt)
        nxt.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and w not in nxt[p]:
            nxt[p][w] = cur
            p = link[p]
        if p >= 0:
            q = nxt[p][w]
            link[cur] = q if length[q] == length[p] + 1 else self._clone(p, w, q)
        return cur

    def _clone(self, p: int, w: int, q: int) -> int:
        copy = len(self.next)
        self.next.append(dict(self.next[q]))
        self.link.append(self.link[q])
        self.length.append(self.length[p] + 1)
        self.link[q] = copy
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = copy
            p = self.link[p]
        return copy

    def _holding(self, v: int, n: int) -> int:
        while self.length[self.link[v]] >= n:
            v = self.link[v]
        return v

    def walk(self, ids: list[int]) -> Iterator[tuple[int, int, set[str]]]:
        """(start, end, items) of each window that ends somewhere in `ids`."""
        v = n = 0
        for k, w in enumerate(ids):
            while v and w not in self.next[v]:
                v = self.link[v]
                n = self.length[v]
            if w in self.next[v]:
                v, n = self.next[v][w], n + 1
            if n >= self.window:
                v = self._holding(v, self.window)
                n = self.window
                yield k + 1 - n, k + 1, self.full.get(v, set())
            s = self.ends[v]
            while s > 0:
                for size, names in self.short[s].items():
                    if size <= n:
                        yield k + 1 - size, k + 1, names
                s = self.ends[self.link[s]]


class ItemIndex:
    """The automaton with the vocabulary and the n-grams that let most words pass without it."""

    def __init__(self, items: list[tuple[str, bytes]], window: int = WINDOW) -> None:
        self.data = [(name, _hashes(text)) for name, text in items]
        self.words = np.unique(np.concatenate([h for _, h in self.data] or [np.zeros(0, dtype=np.uint64)]))
        named = [(name, np.searchsorted(self.words, h)) for name, h in self.data]
        sizes = [min(window, len(h)) for _, h in named if len(h)]
        self.gram = min([3, *sizes])
        grams = [self._grams(h) for _, h in named if len(h) >= self.gram]
        self.grams = np.unique(np.concatenate(grams or [np.zeros(0, dtype=np.int64)]))
        self.least = min(sizes, default=window)
        self.automaton = ItemAutomaton([(name, h.tolist()) for name, h in named], window)
        del self.data

    def _grams(self, ids: np.ndarray) -> np.ndarray:
        n, base = len(ids) - self.gram + 1, len(self.words) + 1
        code = np.zeros(max(n, 0), dtype=np.int64)
        for k in range(self.gram):
            code = code * base + ids[k : k + n]
        return code

    def hits(self, hashes: np.ndarray) -> tuple[np.ndarray, set[str]]:
        """Intervals (start, end) of the windows in a text, given its words' hashes, and the items they are of."""
        none = np.zeros((0, 2), dtype=np.int64)
        if not len(self.grams) or len(hashes) < self.least:
            return none, set()
        at = np.searchsorted(self.words, hashes)
        at[at == len(self.words)] = 0
        known = self.words[at] == hashes
        n = len(hashes) - self.gram + 1
        maybe = known[:n].copy()
        for k in range(1, self.gram):
            maybe &= known[k : k + n]
        where = np.flatnonzero(maybe)
        if not len(where):
            return none, set()
        base = len(self.words) + 1
        code = np.zeros(len(where), dtype=np.int64)
        for k in range(self.gram):
            code = code * base + at[where + k]
        found = np.searchsorted(self.grams, code)
        found[found == len(self.grams)] = 0
        where = where[self.grams[found] == code]
        spans, names = [], set()
        if len(where):
            cut = np.flatnonzero(np.diff(where) > 1) + 1
            for run in np.split(where, cut):
                if len(run) + self.gram - 1 >= self.least:
                    first, end = int(run[0]), int(run[-1]) + self.gram
                    for a, b, items in self.automaton.walk(at[first:end].tolist()):
                        spans.append((first + a, first + b))
                        names |= items
        return (np.array(spans, dtype=np.int64) if spans else none), names


def _hashes(text: bytes) -> np.ndarray:
    data = scan.LOWER[np.frombuffer(text, dtype=np.uint8)]
    starts, ends, _ = scan.word_bounds(data, np.array([0, len(data)]), scan.ALNUM)
    return scan.word_hashes(data, starts, ends)


def _blocks(items: DataFrame) -> Iterator[list[tuple[str, bytes]]]:
    """The test items in lists of at most BLOCK_WORDS words; only one list is in memory."""
    block, size = [], 0
    for r in items.select(F.col("item_id").cast("string"), "text").toLocalIterator():
        text = (r[1] or "").encode()
        if block and size + len(text) // 4 > BLOCK_WORDS:
            yield block
            block, size = [], 0
        block.append((r[0] if r[0] is not None else "", text))
        size += len(text) // 4
    yield block


def _covered(n: int, spans: np.ndarray) -> np.ndarray:
    """Flags of n words, set where a span (start, end) covers one."""
    hit = np.zeros(n + 1, dtype=np.int64)
    np.add.at(hit, spans[:, 0], 1)
    np.add.at(hit, spans[:, 1], -1)
    return np.cumsum(hit[:n]) > 0


def _spans(covered: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the stretches of set flags."""
    edge = np.flatnonzero(np.diff(covered.astype(np.int8), prepend=0, append=0))
    return edge[0::2], edge[1::2]


def _scan(docs: DataFrame, index: ItemIndex) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = shared.value
        for batch in batches:
            data, bounds = scan.texts(batch)
            out: list[list] = [[], [], [], [], []]
            for a, b in scan.groups(bounds):
                part = scan.LOWER[data[bounds[a] : bounds[b]]]
                starts, ends, rows = scan.word_bounds(part, bounds[a : b + 1] - bounds[a], scan.ALNUM)
                hashes = scan.word_hashes(part, starts, ends)
                for k in range(b - a):
                    spans, names = index.hits(hashes[rows[k] : rows[k + 1]])
                    n = int(rows[k + 1] - rows[k])
                    covered = _covered(n, spans)
                    first, last = _spans(covered)
                    out[0].append(n)
                    out[1].append(int(covered.sum()))
                    out[2].append(sorted(names))
                    out[3].append(first.tolist())
                    out[4].append(last.tolist())
            kinds = [pa.int64(), pa.int64(), pa.list_(pa.string()), pa.list_(pa.int64()), pa.list_(pa.int64())]
            yield pa.RecordBatch.from_arrays([*[c for c, f in zip(batch.columns, batch.schema, strict=True) if f.name != "text"], *[pa.array(o, t) for o, t in zip(out, kinds, strict=True)]], names=[*[f.name for f in batch.schema if f.name != "text"], "n_words", "n_hit", "items", "span_starts", "span_ends"])

    keys = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name != "text")
    return docs.mapInArrow(run, f"{keys}, n_words long, n_hit long, items array<string>, span_starts array<long>, span_ends array<long>")


def _by_block(docs: DataFrame, blocks: Iterator[list[tuple[str, bytes]]], window: int) -> DataFrame:
    """(ROW, n_words, items, span_starts, span_ends) of the rows of `docs` (ROW, text) that some block hits: the spans of all blocks as one."""
    every = None
    for block in blocks:
        part = _scan(docs, ItemIndex(block, window)).where("n_hit > 0")
        every = part if every is None else every.unionByName(part)
    lists = [F.flatten(F.collect_list(c)).alias(c) for c in ("span_starts", "span_ends")]
    names = F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items")
    met = every.groupBy(ROW).agg(F.max("n_words").alias("n_words"), names, *lists)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = batch.column(1).to_pylist()
            spans = [_spans(_covered(n, np.array([a, b]).T)) for n, a, b in zip(sizes, batch.column(3).to_pylist(), batch.column(4).to_pylist(), strict=True)]
            ends = [pa.array([x[k].tolist() for x in spans], pa.list_(pa.int64())) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], *ends], schema=batch.schema)

    return met.mapInArrow(run, met.schema)


def matches(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_id, n_words, n_hit, items, span_starts, span_ends): hit words per row, in words, and the items found."""
    keyed = docs.select("doc_id", "text")
    blocks = _blocks(items)
    first, second = next(blocks), next(blocks, None)
    if second is None:
        return _scan(keyed, ItemIndex(first, window))
    rows = staged(keyed.withColumn(ROW, F.monotonically_increasing_id()))
    met = _by_block(rows.select(ROW, "text"), chain([first, second], blocks), window).drop("n_words")
    # No item: only the words are counted.
    joined = _scan(rows, ItemIndex([], window)).select(ROW, "doc_id", "n_words").join(met, ROW, "left")
    none = F.array().cast("array<long>")
    spans = joined.select("doc_id", "n_words", F.coalesce("items", F.array().cast("array<string>")).alias("items"), *[F.coalesce(c, none).alias(c) for c in ("span_starts", "span_ends")])
    total = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + x)
    return spans.select("doc_id", "n_words", (total("span_ends") - total("span_starts")).alias("n_hit"), "items", "span_starts", "span_ends")


def contaminated(words: str = "n_words", hit: str = "n_hit", coverage: int = 20):
    """Hit at all, and at least one word in `coverage`."""
    return (F.col(hit) > 0) & (coverage * F.col(hit) >= F.col(words))


def judge(docs: DataFrame, items: DataFrame) -> DataFrame:
    found = matches(docs, items)
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", F.array_sort("items")), 256).alias("items_sha256"), contaminated().alias("contaminated"))


def strip(docs: DataFrame, items: DataFrame, coverage: int = 20, longest: int | None = LONGEST) -> DataFrame:
    """`docs` without contaminated documents, and without single hit spans of more than `longest` words in the others (None: no such limit).

    What stands before and after a span that is cut out stays as it is, blanks included; other columns keep their values.

    Works in one pass over the texts while the test items fit one automaton; else the spans of all blocks are joined per
    row first, so that both limits judge them together.
    """
    blocks = _blocks(items)
    first, second = next(blocks), next(blocks, None)
    if second is None:
        shared = docs.sparkSession.sparkContext.broadcast(ItemIndex(first))
        return docs.mapInArrow(_strip(len(docs.columns), coverage, longest, shared), docs.schema)
    # Rows travel as one struct, so that no column of `docs` meets one of the same name here.
    rows = staged(docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), F.monotonically_increasing_id().alias(ROW)))
    met = _by_block(rows.select(ROW, F.col("row.text").alias("text")), chain([first, second], blocks), WINDOW)
    own = [_unused(docs, c) for c in ("span_starts", "span_ends")]
    joined = rows.join(met, ROW, "left").select(*[F.col("row")[c].alias(c) for c in docs.columns], *[F.col(c).alias(x) for c, x in zip(("span_starts", "span_ends"), own, strict=True)])
    return joined.mapInArrow(_strip(len(docs.columns), coverage, longest), docs.schema)


def _unused(docs: DataFrame, name: str) -> str:
    """`name`, behind as many underscores as it takes to be no column of `docs`."""
    taken = {c.lower() for c in docs.columns}
    while name in taken:
        name = "_" + name
    return name


def _strip(width: int, coverage: int, longest: int | None, shared=None):
    """Judges rows of `width` columns by the shared index, or, without one, by the spans in the two columns after those."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = shared.value if shared is not None else None
        for batch in batches:
            data, bounds = scan.texts(batch)
            given = None if index is not None else [batch.column(c).to_pylist() for c in (width, width + 1)]
            batch = batch.select(list(range(width)))
            keep, cut = [], {}
            for a, b in scan.groups(bounds):
                part = scan.LOWER[data[bounds[a] : bounds[b]]]
                starts, ends, rows = scan.word_bounds(part, bounds[a : b + 1] - bounds[a], scan.ALNUM)
                hashes = scan.word_hashes(part, starts, ends) if index is not None else None
                for k in range(b - a):
                    if index is not None:
                        spans, _ = index.hits(hashes[rows[k] : rows[k + 1]])
                    else:
                        spans = np.array([given[0][a + k] or [], given[1][a + k] or []], dtype=np.int64).T
                    n = int(rows[k + 1] - rows[k])
                    covered = _covered(n, spans)
                    hit = int(covered.sum())
                    keep.append(not (hit and coverage * hit >= n))
                    if longest is not None and hit and keep[-1]:
                        long = [(s, e) for s, e in zip(*(x.tolist() for x in _spans(covered)), strict=True) if e - s > longest]
                        if long:
                            at, raw, kept = 0, data[bounds[a + k] : bounds[a + k + 1]].tobytes(), []
                            off = bounds[a + k] - bounds[a]
                            for s, e in long:
                                kept.append(raw[at : starts[rows[k] + s] - off])
                                at = ends[rows[k] + e - 1] - off
                            cut[a + k] = b"".join([*kept, raw[at:]]).decode("utf-8", "replace")
            if cut:
                at = batch.schema.get_field_index("text")
                text = batch.column(at).to_pylist()
                for k, t in cut.items():
                    text[k] = t
                batch = batch.set_column(at, batch.schema.field(at), pa.array(text, batch.schema.field(at).type))
            yield batch.filter(pa.array(keep, pa.bool_()))

    return run


def op7_decontamination(spark, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


OP7_SQL = r"""
WITH item AS (
  SELECT CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(13, len(w)) AS n, array_to_string(w[k : k + least(13, len(w)) - 1], ' ') AS g
        FROM (SELECT item_id, w, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS k FROM item WHERE len(w) > 0)),
doc AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
sizes AS (SELECT DISTINCT n FROM win),
spot AS (SELECT doc_id, n, k, array_to_string(w[k : k + n - 1], ' ') AS g
         FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS k FROM doc, sizes WHERE len(w) >= n)),
met AS (SELECT s.doc_id, s.n, s.k, i.item_id FROM spot s JOIN win i ON s.n = i.n AND s.g = i.g),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + n)) AS p FROM met) GROUP BY doc_id),
found AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM met) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(h.n_hit, 0) AS n_hit, coalesce(f.n_items, 0) AS n_items,
       sha256(coalesce(f.ids, '')) AS items_sha256, coalesce(h.n_hit, 0) > 0 AND 20 * coalesce(h.n_hit, 0) >= len(d.w) AS contaminated
FROM doc d LEFT JOIN hit h ON h.doc_id = d.doc_id LEFT JOIN found f ON f.doc_id = d.doc_id
"""
