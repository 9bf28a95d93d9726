"""SQL surface: functions and views for a session."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="members string")
class Subsets:
    """subsets('1,2,3', 2): the k-subsets of a comma-separated list, in order."""

    def eval(self, items: str, k: int) -> Iterator[tuple[str]]:
        for s in combinations((items or "").split(","), k):
            yield (",".join(s),)


def register(spark: SparkSession) -> None:
    """binom(n, k), jaccard(a, b), draw01(seed, key) and the table function subsets(list, k)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION binom(n BIGINT, k INT) RETURNS BIGINT RETURN CAST(CASE WHEN n < k THEN 0 ELSE aggregate(sequence(1, greatest(k, 1)), CAST(1 AS DECIMAL(38,0)), (a, x) -> CAST(floor(a * (n - x + 1) / x) AS DECIMAL(38,0))) END AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION jaccard(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE RETURN size(array_intersect(a, b)) / greatest(size(array_union(a, b)), 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION draw01(seed INT, k STRING) RETURNS DOUBLE RETURN CAST(conv(substr(md5(concat_ws('|', seed, k)), 1, 13), 16, 10) AS BIGINT) / 4503599627370496.0")
    spark.udtf.register("subsets", Subsets)
