"""Chat formatting with cumulative-snapshot collapse.

Chat logs often store a conversation again after each turn. A rolling hash over the turns of each
conversation (the running XOR of position-tagged hashes, two of them, 128 bits) names every prefix. A
conversation is a snapshot when its whole-hash equals the hash of a proper prefix of a longer one, and
an anti-join removes it; of equal conversations the smallest conv_id stays. What is left is rendered.

Defined cases: turns are ordered by (turn, role, text), nulls first, so ties and repeated rows have one
order; a null role or text renders as the empty string; a row with a null conv_id is a conversation of its own, so no
number of them meets in one task; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: The marks around a rendered turn.
TURN_OPEN, TURN_BREAK, TURN_CLOSE = "<|im_start|>", "\n", "<|im_end|>\n"


def prefixes(turns: DataFrame) -> DataFrame:
    """Each turn with its place and the two rolling hashes of its conversation up to it."""
    alone = F.when(F.col("conv_id").isNull(), F.monotonically_increasing_id()).alias("alone")
    clean = turns.select("conv_id", alone, "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    order = Window.partitionBy("conv_id", "alone").orderBy("turn", "role", "text")
    running = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = clean.withColumn("place", F.row_number().over(order).cast("long"))
    return placed.withColumn("hash_a", F.bit_xor(F.xxhash64("place", "role", "text")).over(running)).withColumn("hash_b", F.bit_xor(F.xxhash64(F.lit(29), "text", "role", "place")).over(running))


def collapse(turns: DataFrame) -> DataFrame:
    """(conv_id, n_turns, n_copies, rendered) of the maximal conversations."""
    marked = prefixes(turns)
    whole = marked.groupBy("conv_id", "alone").agg(
        F.max("place").alias("n_turns"),
        F.max_by(F.struct("hash_a", "hash_b"), "place").alias("h"),
        F.sort_array(F.collect_list(F.struct("place", "role", "text"))).alias("turns"),
    )
    text = F.concat_ws("", F.transform("turns", lambda t: F.concat(F.lit(TURN_OPEN), t["role"], F.lit(TURN_BREAK), t["text"], F.lit(TURN_CLOSE))))
    # Copies meet in a count and a smallest id, so a conversation that a third of the log repeats stays one row per task.
    keyed = whole.select("conv_id", "n_turns", F.col("h.hash_a"), F.col("h.hash_b"), text.alias("rendered"))
    distinct = keyed.groupBy("n_turns", "hash_a", "hash_b").agg(F.min(F.struct(F.col("conv_id").isNull().alias("is_null"), "conv_id", "rendered")).alias("first"), F.count(F.lit(1)).alias("n_copies"))
    last = Window.partitionBy("conv_id", "alone")
    proper = marked.withColumn("of", F.max("place").over(last)).where(F.col("place") < F.col("of")).select(F.col("place").alias("n_turns"), "hash_a", "hash_b").distinct()
    return distinct.join(proper, ["n_turns", "hash_a", "hash_b"], "left_anti").select(F.col("first.conv_id").alias("conv_id"), "n_turns", "n_copies", F.col("first.rendered").alias("rendered"))


def op8_chat(spark, sf_dir: str) -> DataFrame:
    return collapse(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


OP8_SQL = r"""
WITH rows AS (SELECT *, CASE WHEN conv_id IS NULL THEN row_number() OVER () END AS alone FROM conversations),
turns AS (
  SELECT conv_id, alone, coalesce(role, '') AS role, coalesce(text, '') AS text,
         row_number() OVER (PARTITION BY conv_id, alone ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS place
  FROM rows),
pre AS (
  SELECT conv_id, place, string_agg(md5(role || chr(1) || text), '' ORDER BY place) OVER (PARTITION BY conv_id, alone ORDER BY place) AS chain,
         max(place) OVER (PARTITION BY conv_id, alone) AS n
  FROM turns),
whole AS (
  SELECT conv_id, count(*) AS n_turns,
         string_agg(md5(role || chr(1) || text), '' ORDER BY place) AS chain,
         string_agg('<|im_start|>' || role || chr(10) || text || '<|im_end|>' || chr(10), '' ORDER BY place) AS rendered
  FROM turns GROUP BY conv_id, alone)
SELECT min(conv_id) AS conv_id, n_turns, count(*) AS n_copies, any_value(rendered) AS rendered
FROM whole w
WHERE NOT EXISTS (SELECT 1 FROM pre p WHERE p.place < p.n AND p.place = w.n_turns AND p.chain = w.chain)
GROUP BY n_turns, chain
"""
