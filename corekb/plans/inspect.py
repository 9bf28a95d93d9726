"""What a plan shows: the text of the physical plan, and what tests look for in it."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"^\(\d+\) Exchange$", physical(df), re.M))


def has_cross_join(df: DataFrame) -> bool:
    return bool(re.search(r"CartesianProduct|BroadcastNestedLoopJoin", physical(df)))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", physical(df))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df))


def shuffled_bytes(spark) -> int:
    """Bytes that all stages of the application so far have written to shuffles, as the status store knows them."""
    sc = spark.sparkContext
    store, gateway = sc._jsc.sc().statusStore(), sc._gateway
    none = gateway.new_array(gateway.jvm.double, 0)
    stages = store.stageList(None, False, False, none, gateway.jvm.java.util.ArrayList())
    return sum(stages.apply(k).shuffleWriteBytes() for k in range(stages.size()))
