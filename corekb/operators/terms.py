"""Index terms of communities: title terms without stop words, ranked by frequency; anchors, phrases, index and search."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corekb.sources.graphs import TITLE

#: Words that say nothing about a topic, of page titles and of four languages.
STOP_WORDS = sorted(
    {
        *("html", "home", "page", "pages", "web", "www", "index", "site", "welcome", "amp"),
        *("the", "a", "an", "and", "of", "to", "in", "is", "it", "that", "was", "for", "on", "are", "as", "with", "his", "they", "at", "be", "this", "from", "or", "had", "by", "not", "but", "what", "all", "were", "we", "when"),
        *("der", "die", "das", "und", "ist", "in", "zu", "den", "von", "mit", "sich", "des", "auf", "für", "im", "dem", "nicht", "ein", "eine", "als", "auch", "es", "an"),
        *("le", "la", "les", "de", "des", "du", "et", "un", "une", "est", "en", "que", "qui", "dans", "pour", "au", "pas", "sur", "avec", "il"),
        *("el", "los", "las", "y", "del", "se", "su", "por", "con", "para", "como", "más", "lo", "al", "mi", "una", "no", "ta", "os", "sin"),
    }
)
WORD = r"[a-zà-öø-ÿß]+"


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))


def titles(pages: DataFrame) -> DataFrame:
    return pages.select(F.col("page_id").alias("node"), F.regexp_extract("html", TITLE, 1).alias("title"))


def title_terms(titles_: DataFrame, community: DataFrame) -> DataFrame:
    """(core_id, node, term), a row for each occurrence in the title of a member."""
    return community.select("core_id", "node").distinct().join(titles_, "node").select("core_id", "node", F.explode(tokens(F.col("title"))).alias("term"))


def drop_stop(terms: DataFrame, stop: list[str] | None = None) -> DataFrame:
    """Without stop words and single letters; the list is a constant of a few hundred bytes."""
    return terms.where(~F.col("term").isin(stop or STOP_WORDS) & (F.length("term") > 1))


def index_terms(terms: DataFrame, k: int = 10, count_mode: str = "occurrences") -> DataFrame:
    """(core_id, term, freq, rnk): the k commonest terms of each community; ties by term."""
    n = F.count(F.lit(1)) if count_mode == "occurrences" else F.count_distinct("node")
    counted = terms.groupBy("core_id", "term").agg(n.alias("freq"))
    order = Window.partitionBy("core_id").orderBy(F.col("freq").desc(), "term")
    return counted.withColumn("rnk", F.row_number().over(order)).where(F.col("rnk") <= k)


def anchor_terms(links: DataFrame, hubs: DataFrame, authorities: DataFrame) -> DataFrame:
    """(core_id, node, term): terms of anchors of links(src, dst, anchor) from a community's hubs to its authorities; node is what is linked to."""
    starts = hubs.select("core_id", F.col("node").alias("src")).distinct().join(links, "src")
    inside = starts.join(authorities.select("core_id", F.col("node").alias("dst")).distinct(), ["core_id", "dst"], "left_semi")
    return inside.select("core_id", F.col("dst").alias("node"), F.explode(tokens(F.col("anchor"))).alias("term"))


def phrase_terms(titles_: DataFrame, community: DataFrame, n: int = 2) -> DataFrame:
    """(core_id, node, term): runs of n title words."""
    words = community.select("core_id", "node").distinct().join(titles_, "node").withColumn("w", tokens(F.col("title"))).where(F.size("w") >= n)
    return words.select("core_id", "node", F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - (n - 1)), lambda k: F.concat_ws(" ", F.slice("w", k, n)))).alias("term"))


def build_index(terms: DataFrame) -> DataFrame:
    """(term, core_id, freq): postings."""
    return terms.select("term", "core_id", "freq")


def write_index(postings: DataFrame, path: str, parts: int = 64) -> None:
    """Postings dealt by a hash of the term and sorted, so a lookup reads one part and few row groups."""
    postings.withColumn("part", F.pmod(F.xxhash64("term"), F.lit(parts))).repartition(parts, "part").sortWithinPartitions("term").write.mode("overwrite").partitionBy("part").parquet(path)


def read_postings(spark, path: str, words: list[str], parts: int = 64) -> DataFrame:
    """Postings of the given terms; only their parts are read."""
    asked = spark.createDataFrame([(w,) for w in words], "term string").select(F.pmod(F.xxhash64("term"), F.lit(parts)).alias("part"))
    of = sorted({r[0] for r in asked.collect()})
    return spark.read.parquet(path).where(F.col("part").isin(of) & F.col("term").isin(words)).drop("part")


def search(postings: DataFrame, query: str, k: int = 10) -> DataFrame:
    """(core_id, score, matched): communities by the summed frequency of the query's terms."""
    words = query.lower().split()
    return postings.where(F.col("term").isin(words)).groupBy("core_id").agg(F.sum("freq").alias("score"), F.count(F.lit(1)).alias("matched")).orderBy(F.col("score").desc(), "core_id").limit(k)
