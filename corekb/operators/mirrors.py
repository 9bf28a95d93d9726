"""Mirror removal by shingling: pages of equal sketch, or of a resemblance of at least theta, keep the smallest id."""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b, md5

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corekb.operators.components import components
from corekb.scratch import spread, staged

BANDS, ROWS = 24, 3
#: One odd factor and one added value for each least hash of a page; fixed, so that reruns agree.
_DRAWS = np.random.default_rng(3).integers(1, 2**63, (2, BANDS * ROWS, 1), dtype=np.uint64) | np.uint64(1)


def bare_text(text: str) -> Column:
    """A page's text without tags, its blanks single."""
    return F.trim(F.regexp_replace(F.regexp_replace(F.coalesce(text, F.lit("")), "<[^>]*>", " "), r"\s+", " "))


def _runs(text: str, width: int) -> set[str]:
    """The distinct runs of `width` words of a bare text; a shorter text is one run."""
    words = [w for w in text.split(" ") if w]
    return {" ".join(words[k : k + width]) for k in range(max(len(words) - width + 1, 1))} if words else set()


def _digest(runs: set[str], size: int | None) -> str | None:
    # No run holds a line break, so all of them joined by it name their set.
    named = [md5(x.encode()).hexdigest() for x in runs] if size else runs
    return md5(("" if size else "\n").join(sorted(named)[:size]).encode()).hexdigest() if runs else None


def _band_keys(runs: set[str]) -> list[int]:
    """A key for each band: its rows are the least of the runs' hashes under ROWS of the BANDS * ROWS hash functions."""
    h = np.frombuffer(b"".join(blake2b(x.encode(), digest_size=8).digest() for x in runs), dtype="<u8")
    x = h * _DRAWS[0] + _DRAWS[1]
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    least = (x ^ (x >> np.uint64(32))).min(axis=1).reshape(BANDS, ROWS)
    return [int.from_bytes(blake2b(b.tobytes(), digest_size=8).digest(), "little", signed=True) for b in least]


def sketches(pages: DataFrame, width: int = 5, size: int | None = 8, text: str = "html", bands: bool = False) -> DataFrame:
    """(page_id, sketch): a digest of the `size` smallest digests of a page's shingles, or of all of them for None; null without words.

    bands: with the keys of near_pairs(), null without words. Arrow batches, a page at a time: as expressions each shingle
    would pass through five interpreted lambdas, and through 72 for its hashes.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, keys = [], []
            for t in batch.column(1).to_pylist():
                runs = _runs(t, width)
                out.append(_digest(runs, size))
                if bands:
                    keys.append(_band_keys(runs) if runs else None)
            more = [pa.array(keys, pa.list_(pa.int64()))] if bands else []
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string()), *more], names=["page_id", "sketch", "keys"][: 2 + bands])

    kind = pages.schema["page_id"].dataType.simpleString()
    return spread(pages.select("page_id", text)).select("page_id", bare_text(text).alias("bare")).mapInArrow(run, f"page_id {kind}, sketch string" + ", keys array<bigint>" * bands)


def _same(named: DataFrame) -> DataFrame:
    keepers = named.where("sketch IS NOT NULL").groupBy("sketch").agg(F.min("page_id").alias("keeper"))
    return named.join(keepers, "sketch", "left").select("page_id", F.coalesce("keeper", "page_id").alias("keeper"))


def same_sketch(pages: DataFrame, width: int = 5, size: int | None = 8) -> DataFrame:
    """(page_id, keeper): pages whose `size` smallest shingle digests agree, or all of them for None, are copies of the smallest page_id.

    Pages without words are no copies of each other.
    """
    return _same(staged(sketches(pages, width, size)))


def near_pairs(pages: DataFrame, theta: float = 0.8, width: int = 5, named: DataFrame | None = None) -> DataFrame:
    """(a, b, resemblance) of pages found in a common band of least hashes, confirmed on all shingles.

    Meant for pages after same_sketch(): copies do not meet in pairs. named: their sketches with bands, where there are any.
    Both texts of a pair meet, not their shingles, which are five times as long.
    """
    named = staged(sketches(pages, width, None, bands=True)) if named is None else named
    banded = named.select("page_id", F.posexplode("keys").alias("band", "key"))
    pairs = staged(banded.alias("x").join(banded.alias("y"), (F.col("x.band") == F.col("y.band")) & (F.col("x.key") == F.col("y.key")) & (F.col("x.page_id") < F.col("y.page_id"))).select(F.col("x.page_id").alias("a"), F.col("y.page_id").alias("b")).distinct())
    met = pairs.select(F.col("a").alias("page_id")).union(pairs.select("b")).distinct()
    texts = staged(pages.join(met, "page_id", "left_semi").select("page_id", bare_text("html").alias("bare")))
    both = pairs.join(texts.select(F.col("page_id").alias("a"), F.col("bare").alias("ta")), "a").join(texts.select(F.col("page_id").alias("b"), F.col("bare").alias("tb")), "b")

    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            common, every, last, sa = [], [], None, set()
            for ta, tb in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                last, sa = (last, sa) if ta == last else (ta, _runs(ta, width))
                sb = _runs(tb, width)
                common.append(len(sa & sb))
                every.append(len(sa) + len(sb) - common[-1])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(common, pa.int64()), pa.array(every, pa.int64())], names=["a", "b", "common", "n"])

    kind = pages.schema["page_id"].dataType.simpleString()
    counted = spread(both.select("a", "b", "ta", "tb")).mapInArrow(confirm, f"a {kind}, b {kind}, common bigint, n bigint")
    return counted.select("a", "b", F.round(F.col("common") / F.col("n"), 6).alias("resemblance")).where(F.col("resemblance") >= theta)


def mirror_groups(pages: DataFrame, mode: str = "same", theta: float = 0.8, width: int = 5) -> DataFrame:
    """(page_id, keeper) of all pages; mode same (equal sketches) or jaccard (equal sets and confirmed pairs alone)."""
    if mode == "same":
        return same_sketch(pages, width)
    named = staged(sketches(pages, width, None, bands=True))
    same = _same(named)
    kept = same.where("page_id = keeper").select("page_id")
    label = components(near_pairs(pages, theta, width, named.join(kept, "page_id", "left_semi")).select("a", "b")).select(F.col("node").alias("keeper"), "component")
    return same.join(label, "keeper", "left").select("page_id", F.coalesce("component", "keeper").alias("keeper"))


def without_mirrors(pages: DataFrame, mode: str = "same", theta: float = 0.8) -> DataFrame:
    return pages.join(mirror_groups(pages, mode, theta).where("page_id = keeper").select("page_id"), "page_id", "left_semi")


def fan_candidates(links: DataFrame, min_out: int) -> DataFrame:
    """(page_id, n_links): pages with at least so many distinct links."""
    return links.groupBy("page_id").agg(F.count_distinct("href").alias("n_links")).where(F.col("n_links") >= min_out)


def reference_topics(documents: DataFrame) -> DataFrame:
    """(source, lang, n): a directory of topics to compare sizes with."""
    return documents.groupBy("source", "lang").agg(F.count(F.lit(1)).alias("n"))
