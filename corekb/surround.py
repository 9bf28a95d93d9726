"""Relational operators around the methods, as queries with SQL twins: joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from corekb.functions import sqlfuncs
from corekb.queries import G5, SQL, query
from corekb.scratch import scratch_root
from corekb.sources import graphs as G
from corekb.streaming import streams as T


def _t(s, d, name):
    return G.read(s, d, name)


def both(name: str, text: str, spark_text: str | None = None) -> None:
    """A query whose Spark form is SQL that both engines take, or close to it where they mean different things."""

    def run(s, d):
        for t in ("orders", "lineitem", "customer", "supplier", "part", "nation", "region", "events", "documents"):
            if t in text:
                _t(s, d, t).createOrReplaceTempView(t)
        return s.sql(spark_text or text)

    query(name, text)(run)


both("proj_filter", "SELECT o_orderkey AS k, CAST(o_totalprice AS INT) > 1000 AS big, CASE WHEN o_orderstatus IN ('F', 'O') THEN 'done' ELSE 'open' END AS state FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority LIKE '1%'", "SELECT o_orderkey AS k, CAST(rint(o_totalprice) AS INT) > 1000 AS big, CASE WHEN o_orderstatus IN ('F', 'O') THEN 'done' ELSE 'open' END AS state FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority LIKE '1%'")  # a cast to INT rounds there, halves to even, and cuts here
both("pred_mix", "SELECT p_partkey FROM part WHERE (p_size > 10 AND NOT p_brand LIKE '%1') OR p_type IS NULL OR p_size IS NOT DISTINCT FROM 3")
both("j_inner", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
both("j_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000)")
both("j_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
both("j_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY c_nationkey) a FULL OUTER JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY s_nationkey) b ON a.k = b.k")
both("j_left", "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
both("j_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b")
both("j_theta", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
both("agg_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
both("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
both("agg_gsets", "SELECT source, lang, count(*) AS n FROM documents GROUP BY GROUPING SETS ((source), (lang), ())")
both("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(*) AS events FROM events GROUP BY event_type")
both("w_rank", "SELECT c_custkey, rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC) AS r, dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS dr, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS q FROM customer")
both("w_lead", "SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events")
both("w_rows", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n, first_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS f FROM events")
both("w_range", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part")
both("w_ccdf", "SELECT degree, sum(pages) OVER (ORDER BY degree DESC) AS at_least FROM (SELECT degree, count(*) AS pages FROM (SELECT count(*) AS degree FROM lineitem GROUP BY l_partkey) x GROUP BY degree) y")
both("topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
both("set_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
both("set_intersect", "SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R' INTERSECT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'N'")
both("set_except", "SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R'")
both("fn_string", "SELECT p_partkey, lower(p_name) AS l, concat_ws('-', p_brand, p_type) AS c, translate(p_name, 'aeiou', 'AEIOU') AS t, md5(p_name) AS h, levenshtein(p_brand, p_type) AS d FROM part")
both("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS first FROM orders")
both("fn_math", "SELECT p_partkey, round(ln(p_size + 1.0), 6) AS l, round(power(CAST(p_size AS DOUBLE), 2), 3) AS p, p_size % 7 AS r, CAST(floor(p_retailprice) AS BIGINT) AS f FROM part")
SQL["w_ccdf"] = SQL["w_ccdf"].replace("sum(pages) OVER (ORDER BY degree DESC)", "CAST(sum(pages) OVER (ORDER BY degree DESC) AS BIGINT)")
both("sql_cte", "WITH RECURSIVE m AS (SELECT max(event_id) AS top FROM events), up(n, v) AS (SELECT 1, CAST(1 AS BIGINT) UNION ALL SELECT n + 1, v * 2 FROM up CROSS JOIN m WHERE v < top) SELECT n, v FROM up")


@query("j_range", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey AND l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 30 DAY GROUP BY o_orderkey")
def _(s, d):
    o, li = _t(s, d, "orders"), _t(s, d, "lineitem")
    return o.join(li, (F.col("l_orderkey") == F.col("o_orderkey")) & (F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") < F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS"))).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@query("j_asof", "SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, event_id FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def _(s, d):
    """The last view before each purchase of the same user: a running last value, no join."""
    e = _t(s, d, "events").where("event_type IN ('view', 'purchase')")
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(before)).where("event_type = 'purchase'").select("event_id", "view_id")


@query("fn_array", "SELECT o_orderkey, array_to_string(list_sort(list(DISTINCT l_partkey)), ',') AS parts, len(list(DISTINCT l_suppkey)) AS suppliers FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def _(s, d):
    o = _t(s, d, "orders").join(_t(s, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"))
    return o.groupBy("o_orderkey").agg(F.concat_ws(",", F.array_sort(F.collect_set("l_partkey")).cast("array<string>")).alias("parts"), F.size(F.collect_set("l_suppkey")).cast("long").alias("suppliers"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(s, d):
    return _t(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("fn_map", "SELECT user_id, count(*) FILTER (event_type = 'view') AS views, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def _(s, d):
    per = _t(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return per.select("user_id", F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0)).alias("views"), F.size("m").cast("long").alias("kinds"))


@query("sql_binom", "SELECT user_id, n, CAST(n * (n - 1) * (n - 2) // 6 AS BIGINT) AS b FROM (SELECT user_id, count(*) AS n FROM events GROUP BY user_id)")
def _(s, d):
    """Triples of events of each user."""
    sqlfuncs.register(s)
    return _t(s, d, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).selectExpr("user_id", "n", "binom(n, 3) AS b")


@query("udtf_subsets", "SELECT a.i || ',' || b.i AS members FROM range(1, 6) a(i), range(1, 6) b(i) WHERE a.i < b.i")
def _(s, d):
    sqlfuncs.register(s)
    return s.sql("SELECT members FROM subsets('1,2,3,4,5', 2)")


@query("sketches")
def _(s, d):
    """Distinct users by HyperLogLog and theta sketches beside the exact count, and users of both views and purchases by theta intersection."""
    e = _t(s, d, "events")
    per = e.groupBy("event_type").agg(F.count_distinct("user_id").alias("exact"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id", F.lit(14))).alias("hll"), F.approx_count_distinct("user_id", 0.02).alias("approx"), F.theta_sketch_estimate(F.theta_sketch_agg("user_id")).alias("theta"))
    both = e.where("event_type IN ('view', 'purchase')").groupBy("event_type").agg(F.theta_sketch_agg("user_id").alias("t")).agg(F.theta_sketch_estimate(F.theta_intersection_agg("t")).alias("users_of_both"))
    return per.join(F.broadcast(both))


# Streams: run to the end of the given files, and compared with the batch form.
def _streamed(s, build, d, mode="append"):
    name = f"stream_{uuid.uuid4().hex}"
    events = s.readStream.schema(T.EVENTS).parquet(f"{d}/events.parquet*")
    build(events).writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{scratch_root(s)}/corekb-{name}").start().awaitTermination()
    return s.table(name)


#: State in local files within a bound of memory, and no empty batch after the last: in complete mode it would only write the same again.
STORED = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "400",
    "spark.sql.streaming.noDataMicroBatches.enabled": "false",
}


def _stored(s, build, d):
    """As _streamed() in complete mode, for results of a row per user and session: each batch writes the whole result, none of it passes the driver."""
    name = f"{scratch_root(s)}/corekb-stream_{uuid.uuid4().hex}"

    def put(batch, number):
        batch.write.mode("overwrite").parquet(f"{name}/result")

    before = {k: s.conf.get(k, None) for k in STORED}
    try:
        for k, v in STORED.items():
            s.conf.set(k, v)
        result = build(s.readStream.schema(T.EVENTS).parquet(f"{d}/events.parquet*"))
        result.writeStream.foreachBatch(put).outputMode("complete").trigger(availableNow=True).option("checkpointLocation", f"{name}/state").start().awaitTermination()
    finally:
        for k, v in before.items():
            s.conf.unset(k) if v is None else s.conf.set(k, v)
    return s.read.schema(result.schema).parquet(f"{name}/result")


query("st_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst, count(*) AS links FROM events GROUP BY 1, 2")(lambda s, d: _streamed(s, lambda e: T.degree_tumbling(T.edge_stream(e)), d, "complete"))
query("st_session", """SELECT user_id, min(ts) AS start, count(*) AS events FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM (
  SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g""")(lambda s, d: _stored(s, lambda e: T.sessions(e), d))
query("st_sliding", """SELECT w AS start, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst, count(*) AS links FROM (SELECT *, unnest([time_bucket(INTERVAL 1 DAY, ts), time_bucket(INTERVAL 1 DAY, ts) - INTERVAL 1 DAY]) AS w FROM events) GROUP BY 1, 2""")(lambda s, d: _streamed(s, lambda e: T.degree_sliding(T.edge_stream(e)), d, "complete"))
query("st_interval", "SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(lambda s, d: _streamed(s, lambda e: T.interval_pairs(e), d))
query("st_crossings", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst, CAST(50 AS BIGINT) AS degree FROM events GROUP BY 1 HAVING count(*) >= 50")(lambda s, d: _streamed(s, lambda e: T.degree_crossings(T.edge_stream(e), 50), d))
query("st_pairs", f"WITH e AS (SELECT * FROM {G5}) SELECT a.src AS a, b.src AS b, count(*) AS common FROM e a JOIN e b ON a.dst = b.dst AND a.src < b.src GROUP BY 1, 2 HAVING count(*) >= 4")(lambda s, d: T.pairs_window(G.user_key(s, d), 4))
