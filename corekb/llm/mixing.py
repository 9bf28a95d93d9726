"""Mixing sources to target weights with hash-threshold histograms.

Every document gets a fixed 52-bit draw from its doc_id and text. A source that is to give `target` words takes the documents
whose draw lies at or under a threshold, and the threshold is found without sorting documents: words are
summed by (source, leading bits of the draw), the bucket in which the running sum passes the target is
looked up, and only the documents of that one bucket are summed again by the next bits. The last level
sums by the whole draw. Histograms are bounded by 4096 rows per source and level.

Defined cases: a null text has size 0; a null source is a source of its own, ordered last; rows equal in doc_id and
text share a draw and so share their fate, rows that share only one of them do not; an empty table gives no
rows; further columns are ignored, but mixed() replaces columns named size and taken.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corekb.llm.common import n_words, staged, text_of, unit_draw

#: Bits of the draw that each level looks at; they add up to the 52 bits of the draw.
LEVELS = (12, 12, 28)


def source_targets(sizes: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size, target) from (source, size) rows.

    Targets are `least(cap * source_size, level * weight)`: the one level at which they add up to
    `share` of all words is what resharing the excess by weight ends in. With the sources in the order
    of cap/weight, each prefix of capped sources gives a level, and the first level that stays under
    the next cap is the one.
    """
    by_source = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    ordered = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(ordered) - 1) % len(weights)
    weighted = by_source.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (turn + 1).cast("int")))
    whole = Window.partitionBy()
    before = Window.orderBy("ratio", F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    level = (
        weighted.withColumn("most", F.col("source_size") * F.lit(cap))
        .withColumn("ratio", F.col("most") / F.col("weight"))
        .withColumn("budget", F.sum("source_size").over(whole) * F.lit(share))
        .withColumn("capped", F.coalesce(F.sum("most").over(before), F.lit(0.0)))
        .withColumn("open", F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("level", (F.col("budget") - F.col("capped")) / F.col("open"))
        .withColumn("settled", F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "level"))).over(whole)["level"])
    )
    return level.select("source", "source_size", F.least(F.col("most"), F.coalesce(F.col("settled") * F.col("weight"), F.col("most"))).alias("target"))


def _thresholds(drawn: DataFrame, wanted: DataFrame) -> DataFrame:
    """(source, cut): the largest draw at which the source's running sum of sizes stays within `want`, -1 if none does."""
    total = sum(LEVELS)
    state = wanted.select("source", F.lit(0).cast("long").alias("prefix"), F.col("want").alias("left"))
    seen = 0
    for bits in LEVELS:
        seen += bits
        shift = total - seen
        of = state.withColumnRenamed("source", "of_source")
        met = F.col("source").eqNullSafe(F.col("of_source")) & (F.shiftright("draw", shift + bits) == F.col("prefix"))
        inside = drawn.join(of, met).select("source", F.shiftright("draw", shift).alias("slot"), "size", "left")
        hist = inside.groupBy("source", "slot").agg(F.sum("size").alias("n"), F.first("left").alias("left"))
        run = Window.partitionBy("source").orderBy("slot")
        summed = hist.withColumn("upto", F.sum("n").over(run))
        # The first slot that overshoots is the only one looked at again; nothing overshoots when all fits.
        state = summed.groupBy("source").agg(
            F.min(F.when(F.col("upto") > F.col("left"), F.col("slot"))).alias("over"),
            F.max("slot").alias("last"),
            F.max(F.when(F.col("upto") <= F.col("left"), F.col("slot"))).alias("fits"),
            F.max(F.when(F.col("upto") <= F.col("left"), F.col("upto"))).alias("spent"),
            F.first("left").alias("left"),
        )
        if shift:
            state = state.select("source", F.coalesce("over", F.col("last")).alias("prefix"), F.when(F.col("over").isNull(), F.lit(float("inf"))).otherwise(F.col("left") - F.coalesce("spent", F.lit(0))).alias("left"))
        else:
            state = state.select("source", F.coalesce(F.col("over") - 1, F.lit((1 << total) - 1)).alias("cut"))
    return state


def _draw():
    return unit_draw(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), text_of()))


def _drawn(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "source", n_words(text_of()).alias("size"), _draw().alias("draw"))


def plan(drawn: DataFrame, weights: Sequence[int], share: float, cap: float) -> DataFrame:
    """(of_source, source_size, target, rounds, cut): what each source gives; a source is taken `rounds` times and once more up to `cut`."""
    targets = staged(source_targets(drawn.select("source", "size"), weights, share, cap))
    rounds = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    wanted = targets.withColumn("rounds", rounds).withColumn("want", F.col("target") - F.col("rounds") * F.col("source_size"))
    cuts = _thresholds(drawn, wanted).withColumnRenamed("source", "cut_source")
    return staged(wanted.join(cuts, F.col("source").eqNullSafe(F.col("cut_source")), "left").select(F.col("source").alias("of_source"), "source_size", "target", "rounds", F.coalesce("cut", F.lit(-1)).alias("cut")))


def _taken(cap: float):
    return F.col("size") * F.least(F.col("rounds") + (F.col("draw") <= F.col("cut")).cast("long"), F.lit(int(cap)))


def mix(docs: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(doc_id, size, source_size, target, taken): how many words of each document the mix takes.

    A source whose target exceeds its size is taken whole and the rest of the target by threshold, so
    a document is taken once, twice (cap 2) or not at all.
    """
    drawn = staged(_drawn(docs))
    found = plan(drawn, weights, share, cap)
    return drawn.join(found, F.col("source").eqNullSafe(F.col("of_source"))).select("doc_id", "size", "source_size", "target", _taken(cap).alias("taken"))


def mixed(docs: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """The rows of `docs` that the mix takes, with their size and the words taken; no text is moved."""
    found = plan(staged(_drawn(docs)), weights, share, cap)
    row = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), "doc_id", "source", "text")
    sized = row.select("row", "source", n_words(text_of()).alias("size"), _draw().alias("draw"))
    chosen = sized.join(found, F.col("source").eqNullSafe(F.col("of_source"))).withColumn("taken", _taken(cap)).where("taken > 0")
    own = [c for c in docs.columns if c not in ("size", "taken")]
    return chosen.select(*[F.col("row")[c].alias(c) for c in own], "size", "taken")


def op9_mix(spark, sf_dir: str) -> DataFrame:
    return mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP9_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         ('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || ':' || coalesce(text, '')), 1, 13))::BIGINT AS draw
  FROM documents),
src AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
weighted AS (
  SELECT source, source_size, 2.0 * source_size AS most,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 3.0 WHEN 1 THEN 1.0 ELSE 2.0 END AS weight
  FROM src),
filled AS (
  SELECT *, (1.5 * sum(source_size) OVER () - coalesce(sum(most) OVER w, 0))
            / (sum(weight) OVER () - coalesce(sum(weight) OVER w, 0)) AS level
  FROM weighted
  WINDOW w AS (ORDER BY most / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
settled AS (SELECT arg_min(level, most / weight) AS level FROM filled WHERE level <= most / weight),
targets AS (SELECT source, source_size, least(most, coalesce(settled.level * weight, most)) AS target FROM filled, settled),
cum AS (
  SELECT s.*, t.source_size, t.target,
         CASE WHEN t.source_size > 0 THEN floor(t.target / t.source_size) ELSE 0 END AS rounds,
         sum(s.size) OVER (PARTITION BY s.source ORDER BY s.draw RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, CAST(target AS DOUBLE) AS target,
       CAST(size * least(rounds + CASE WHEN upto <= target - rounds * source_size THEN 1 ELSE 0 END, 2) AS BIGINT) AS taken
FROM cum
"""
