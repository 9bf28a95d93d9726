"""Stupid-backoff language-model scores from the corpus's own n-gram counts.

Documents are dealt to blocks of bounded size. Each block explodes its texts to n-grams and sends each
distinct one once, with its count in the block, to the part of the count tables that its hash names. A
part adds up the counts of all blocks and answers each block with the corpus counts of what it asked for,
which is the join of the tables with the n-grams; the block then sums log-scores per document. N-grams travel as
packed arrays of hashes, once per block and not once per word.

score(w | h) = c(hw) / c(h) if c(hw) >= `cutoff` (for single words always), else backoff * score(w | h without its first word), with
c(w) / N for a single word; at the start of a text h is what precedes. Counts cover all documents.

Defined cases: null, empty and blank texts have no words, a sum of 0 and a null mean; repeated rows count
each time and get equal scores; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corekb.llm import scan
from corekb.llm.common import n_words

ORDER, BACKOFF, CUTOFF = 2, 0.4, 2
#: Bytes of text in a block, and bytes of texts whose n-grams one part of the tables counts, on average.
BLOCK_BYTES, PART_BYTES = 1 << 23, 1 << 23


class Grams:
    """The n-grams of a block: of each order the hash at each word where one ends, and the distinct ones by part."""

    def __init__(self, texts: pa.ChunkedArray, order: int, parts: int) -> None:
        batch = pa.RecordBatch.from_arrays([pa.concat_arrays([c.cast(pa.large_string()) for c in texts.chunks]) if texts.num_chunks else pa.array([], pa.large_string())], names=["text"])
        data, bounds = scan.texts(batch)
        first, data = int(bounds[0]), scan.LOWER[data[bounds[0] : bounds[-1]]]
        starts, ends, self.rows = scan.word_bounds(data, bounds - first, scan.NOT_BLANK)
        words = scan.word_hashes(data, starts, ends)
        sums = scan.Sums(words)
        n = len(words)
        #: Words before this one in its text.
        self.place = np.arange(n) - np.repeat(self.rows[:-1], np.diff(self.rows))
        self.at: list[np.ndarray] = []
        every = []
        for k in range(1, order + 1):
            where = np.flatnonzero(self.place >= k - 1)
            every.append(words if k == 1 else scan.mix(sums.of(where - k + 1, where + 1) + np.uint64(k)))
            self.at.append(where)
        hashes = np.concatenate(every)
        distinct, inverse, counts = np.unique(hashes, return_inverse=True, return_counts=True)
        part = (distinct % np.uint64(parts)).astype(np.int64)
        by_part = np.argsort(part, kind="stable")
        self.distinct, self.counts, self.part = distinct[by_part], counts[by_part], part[by_part]
        back = np.empty(len(by_part), dtype=np.int64)
        back[by_part] = np.arange(len(by_part))
        self.index = np.split(back[inverse], np.cumsum([len(x) for x in every])[:-1])

    def parts(self) -> list[tuple[int, int, int]]:
        """(part, first, end) of the stretches of `distinct` that go to one part."""
        cut = np.flatnonzero(np.diff(self.part)) + 1
        edges = [0, *cut.tolist(), len(self.part)] if len(self.part) else []
        return [(int(self.part[a]), a, b) for a, b in zip(edges[:-1], edges[1:], strict=True)]


def _ask(order: int, parts: int):
    def run(table: pa.Table) -> pa.Table:
        grams = Grams(table.column("text"), order, parts)
        block = table.column("block")[0].as_py()
        found = grams.parts()
        words = len(grams.place)
        return pa.table({
            "part": pa.array([p for p, _, _ in found], pa.int32()),
            "block": pa.array([block] * len(found), pa.int32()),
            "words": pa.array([words if k == 0 else 0 for k in range(len(found))], pa.int64()),
            "hashes": pa.array([grams.distinct[a:b].tobytes() for _, a, b in found], pa.binary()),
            "counts": pa.array([grams.counts[a:b].astype(np.int32).tobytes() for _, a, b in found], pa.binary()),
        })

    return run


def _answer(table: pa.Table) -> pa.Table:
    asked = [np.frombuffer(x, dtype=np.uint64) for x in table.column("hashes").to_pylist()]
    counts = np.concatenate([np.frombuffer(x, dtype=np.int32) for x in table.column("counts").to_pylist()])
    _, inverse = np.unique(np.concatenate(asked), return_inverse=True)
    total = np.bincount(inverse, weights=counts).astype(np.int64)[inverse]
    cuts = np.cumsum([len(x) for x in asked])[:-1]
    return pa.table({"block": table.column("block"), "part": table.column("part"), "totals": pa.array([x.tobytes() for x in np.split(total, cuts)], pa.binary())})


def _score(order: int, parts: int, backoff: float, cutoff: int, total: int):
    def run(texts: pa.Table, answers: pa.Table) -> pa.Table:
        grams = Grams(texts.column("text"), order, parts)
        have = dict(zip(answers.column("part").to_pylist(), answers.column("totals").to_pylist(), strict=True))
        counts = np.concatenate([np.frombuffer(have[p], dtype=np.int64) for p, _, _ in grams.parts()] or [np.zeros(0, dtype=np.int64)])
        n = len(grams.place)
        of = [counts[index] for index in grams.index]
        scores = np.log(of[0] / max(total, 1)) if n else np.zeros(0)
        for k in range(2, order + 1):
            where = grams.at[k - 1]
            context = np.zeros(n)
            context[grams.at[k - 2]] = of[k - 2]
            known = of[k - 1] >= cutoff
            scores[where] = np.where(known, np.log(of[k - 1] / np.maximum(context[where - 1], 1)), np.log(backoff) + scores[where])
        sums = np.add.reduceat(np.append(scores, 0.0), np.minimum(grams.rows[:-1], n)) if len(grams.rows) > 1 else np.zeros(0)
        size = np.diff(grams.rows)
        sums = np.where(size > 0, sums, 0.0)
        mean = pa.array(sums / np.maximum(size, 1), mask=size == 0)
        return pa.table({"doc_id": texts.column("doc_id"), "n_tokens": pa.array(size.astype(np.int64)), "log_score": pa.array(sums), "mean_log_score": mean})

    return run


def score(docs: DataFrame, order: int = ORDER, backoff: float = BACKOFF, cutoff: int = CUTOFF) -> DataFrame:
    """(doc_id, n_tokens, log_score, mean_log_score): natural logarithms, six digits."""
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    size = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks, parts = 1 + size // BLOCK_BYTES, 1 + size // PART_BYTES
    # A partition for each block and each part, told by number: hashed numbers would put several of them into one task.
    dealt = texts.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int")).repartitionById(blocks, "block")
    asked = dealt.groupBy("block").applyInArrow(_ask(order, parts), "part int, block int, words long, hashes binary, counts binary")
    # N from the words themselves: the scores need it as a number.
    total = texts.agg(F.sum(n_words(F.col("text")))).first()[0] or 0
    answers = asked.repartitionById(parts, "part").groupBy("part").applyInArrow(_answer, "block int, part int, totals binary").repartitionById(blocks, "block")
    kind = docs.schema["doc_id"].dataType.simpleString()
    scored = dealt.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(_score(order, parts, backoff, cutoff, total), f"doc_id {kind}, n_tokens long, log_score double, mean_log_score double")
    return scored.select("doc_id", "n_tokens", F.round("log_score", 6).alias("log_score"), F.round("mean_log_score", 6).alias("mean_log_score"))


def op4_lm_scoring(spark, sf_dir: str) -> DataFrame:
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP4_SQL = r"""
WITH doc AS (
  SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
tok AS (SELECT r, k, w[k] AS x, CASE WHEN k > 1 THEN w[k - 1] END AS h FROM (SELECT r, w, unnest(range(1, len(w) + 1)) AS k FROM doc)),
uni AS (SELECT x, count(*) AS c FROM tok GROUP BY x),
bi AS (SELECT h, x, count(*) AS c FROM tok WHERE h IS NOT NULL GROUP BY h, x HAVING count(*) >= 2),
total AS (SELECT count(*) AS n FROM tok),
each AS (
  SELECT t.r, CASE WHEN t.h IS NULL THEN ln(u.c / total.n) WHEN b.c IS NOT NULL THEN ln(b.c / v.c) ELSE ln(0.4) + ln(u.c / total.n) END AS s
  FROM tok t JOIN uni u ON u.x = t.x CROSS JOIN total LEFT JOIN bi b ON b.h = t.h AND b.x = t.x LEFT JOIN uni v ON v.x = t.h),
summed AS (SELECT r, sum(s) AS s FROM each GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_tokens, round(coalesce(s, 0.0), 6) AS log_score, round(s / len(w), 6) AS mean_log_score
FROM doc LEFT JOIN summed USING (r)
"""
