"""What the training-data operators share: word patterns and draws."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from corekb.scratch import staged

#: The ASCII blanks that separate words.
BLANKS = " \t\n\x0b\x0c\r"
BLANK_RUN = r"[\x20\x09-\x0D]+"

__all__ = ["BLANKS", "BLANK_RUN", "n_words", "staged", "table", "text_of", "trimmed", "unit_draw", "words_array"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(col: str = "text") -> Column:
    return F.coalesce(F.col(col), F.lit(""))


def trimmed(text: Column) -> Column:
    return F.trim(text, F.lit(BLANKS))


def words_array(text: Column) -> Column:
    """Words of a text as an array; a text without words gives an empty array."""
    bare = trimmed(text)
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, BLANK_RUN))


def n_words(text: Column) -> Column:
    bare = trimmed(text)
    return F.when(bare == "", F.lit(0)).otherwise(F.size(F.split(bare, BLANK_RUN))).cast("long")


def unit_draw(key: Column) -> Column:
    """A 52-bit integer drawn from a key, the same in every SQL engine that has md5."""
    return F.conv(F.substring(F.md5(key.cast("string")), 1, 13), 16, 10).cast("long")
