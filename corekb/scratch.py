"""Tables in the folder that driver and executors share, to end lineage between rounds."""

from __future__ import annotations

import atexit
import gc
import re
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession

_written: list[tuple[SparkSession, str]] = []


def scratch_root(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; a local folder only where the session names none and all runs on one machine, as in tests."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = tempfile.mkdtemp(prefix="corekb-")
        spark.conf.set("spark.checkpoint.dir", root)
    return root


def staged(df: DataFrame, free: bool = False) -> DataFrame:
    """Write `df` to the shared folder and read it back: lineage ends there, so a lost executor costs no recompute.

    free=True, for large steps: the shuffle files of this step and those before go now.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/corekb-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if not _written:
        atexit.register(_sweep)
    _written.append((spark, path))
    schema = df.schema
    del df
    if free:
        _free(spark)
    return spark.read.schema(schema).parquet(path)


def spread(df: DataFrame) -> DataFrame:
    """A table of fewer splits than cores, dealt out to all of them; others as they are. What moves is at most a split per core."""
    n = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(n) if df.rdd.getNumPartitions() < n else df


def _free(spark: SparkSession) -> None:
    """Have the driver notice that nothing refers to finished shuffles, so that their files go now and not at some later collection."""
    gc.collect()
    for _ in range(2):
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.2)


def release(*tables: DataFrame) -> None:
    """Remove staged tables that nothing will read again."""
    for df in tables:
        for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            for k, (spark, mine) in enumerate(_written):
                if path.endswith(mine.rsplit("/", 1)[-1]):
                    _delete(spark, mine)
                    del _written[k]
                    break


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _sweep() -> None:
    for spark, path in _written:
        try:
            _delete(spark, path)
        except Exception:  # the JVM may be gone at exit
            return
