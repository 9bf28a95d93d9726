"""The session stream's result goes to files by task, not through the driver's memory."""

from corekb.plans.inspect import shuffled_bytes
from corekb.queries import QUERIES
from corekb.streaming.streams import pairs_window
from corekb.surround import STORED


def test_f20_sessions_are_stored(spark):
    before = {k: spark.conf.get(k, None) for k in STORED}
    found = QUERIES["st_session"](spark, "/root/testdata/sf0.001")
    assert found.inputFiles() and all(f.endswith(".parquet") for f in found.inputFiles())
    assert {k: spark.conf.get(k, None) for k in STORED} == before
    assert found.agg({"events": "sum"}).first()[0] == spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()


def test_f19_pairs_of_equal_fans_are_not_shuffled(spark):
    edges = spark.range(3000).selectExpr("id AS src", "explode(sequence(0L, 29L)) AS dst").union(spark.createDataFrame([(5000, k) for k in range(4)] + [(5001, k) for k in range(3)], "src long, dst long"))
    before = shuffled_bytes(spark)
    row = pairs_window(edges, 4).selectExpr("count(*) AS n", "count(DISTINCT struct(a, b)) AS pairs", "sum(int(a >= b)) AS turned", "sum(int(common = 4)) AS fours")
    counted = pairs_window(edges, 4)
    assert counted.count() == 3000 * 2999 // 2 + 3000
    assert shuffled_bytes(spark) - before < 5_000_000
    assert tuple(row.first()) == (3000 * 2999 // 2 + 3000, 3000 * 2999 // 2 + 3000, 0, 3000)
