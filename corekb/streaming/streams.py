"""Edges and events as streams: arrivals, duplicates, windows, interval joins, degree crossings, births and deaths."""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil, sqrt

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from corekb.operators.cores import tasks
from corekb.scratch import staged

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
#: Fans of equal targets that are counted as one unit; units, and links of units, of a block of pairs_window().
FANS, UNITS, LINKS = 64, 2048, 250_000
#: Rows of a join that two blocks are taken to cost when they meet, and pairs of fans that are written at once.
ROWS_PER_MEETING, PAIRS_AT_ONCE = 100_000, 500_000


def event_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Events from a folder of Parquet files, so many a batch."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)


def edge_stream(events: DataFrame) -> DataFrame:
    """(ts, src, dst): user to the key of the event."""
    return events.select("ts", F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst")).where("dst IS NOT NULL")


def dedup_edges(edges: DataFrame, delay: str = "1 day") -> DataFrame:
    """The first of equal links while the watermark holds them."""
    return edges.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["src", "dst"])


def degree_tumbling(edges: DataFrame, width: str = "1 day", delay: str = "1 day") -> DataFrame:
    """(start, dst, links) per window; links later than the watermark are dropped."""
    return edges.withWatermark("ts", delay).groupBy(F.window("ts", width), "dst").agg(F.count(F.lit(1)).alias("links")).select(F.col("window.start").alias("start"), "dst", "links")


def degree_sliding(edges: DataFrame, width: str = "2 days", slide: str = "1 day", delay: str = "1 day") -> DataFrame:
    return edges.withWatermark("ts", delay).groupBy(F.window("ts", width, slide), "dst").agg(F.count(F.lit(1)).alias("links")).select(F.col("window.start").alias("start"), "dst", "links")


def sessions(events: DataFrame, gap: str = "6 hours", delay: str = "1 day") -> DataFrame:
    """(user_id, start, events) of runs of events of a user without a gap."""
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("session_window.start").alias("start"), "events")


def interval_pairs(events: DataFrame, first: str = "view", then: str = "purchase", span: str = "1 hour", delay: str = "1 day") -> DataFrame:
    """(view_id, purchase_id) of the same user, the second at most `span` after the first; both sides are held until the watermark."""
    a = events.where(F.col("event_type") == first).select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u"), F.col("ts").alias("t1")).withWatermark("t1", delay)
    b = events.where(F.col("event_type") == then).select(F.col("event_id").alias("then_id"), "user_id", F.col("ts").alias("t2")).withWatermark("t2", delay)
    return a.join(b, F.expr(f"u = user_id AND t2 >= t1 AND t2 <= t1 + INTERVAL {span}")).select("first_id", "then_id")


def degree_crossings(edges: DataFrame, i: int) -> DataFrame:
    """(dst, degree): a row once a node's links reach i; the state is one number a node."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        before = state.get[0] if state.exists else 0
        now = before + sum(len(b) for b in batches)
        state.update((now,))
        if before < i <= now:
            yield pd.DataFrame({"dst": [key[0]], "degree": [i]})

    return edges.select("dst").groupBy("dst").applyInPandasWithState(update, "dst long, degree long", "n long", "append", GroupStateTimeout.NoTimeout)


def pairs_window(edges: DataFrame, j: int) -> DataFrame:
    """(a, b, common) of fans with at least j common targets in a batch or window of edges: the state of C(2, j).

    Fans of equal targets are one in the counting. Where targets are shared by many, lists meet block by block, each two blocks
    in one task that counts and writes out their pairs; where lists are many and few meet, they meet by their targets.
    """
    lists = edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("targets")).where(F.size("targets") >= j)
    lists = staged(lists.groupBy("targets").agg(F.min("src").alias("list"), F.collect_list("src").alias("fans")))
    units = lists.select("list", "targets", F.posexplode(F.transform(F.sequence(F.lit(0), F.floor((F.size("fans") - 1) / FANS).cast("int")), lambda x: F.slice("fans", x * FANS + 1, FANS))).alias("part", "fans"))
    n, links = units.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("targets")), F.lit(0))).first()
    met = lists.select(F.explode("targets").alias("dst")).groupBy("dst").agg(F.count(F.lit(1)).cast("double").alias("n")).agg(F.coalesce(F.sum(F.col("n") * (F.col("n") - 1) / 2), F.lit(0.0))).first()[0]
    least = tasks(edges.sparkSession)
    blocks = max(ceil(sqrt(8 * least)), ceil(n / UNITS), ceil(links / LINKS))
    if blocks * (blocks + 1) // 2 <= max(8 * least, met / ROWS_PER_MEETING):
        return _pairs_by_block(units, j, blocks, edges.schema["src"].dataType.simpleString())
    return _pairs_by_target(lists, units, j)


def _pairs_by_target(lists: DataFrame, units: DataFrame, j: int) -> DataFrame:
    """Lists are joined on targets; pairs of fans come out of pairs of units, dealt to tasks by number and not by their few bytes."""
    links = lists.select("list", F.explode("targets").alias("dst"))
    x, y = links.alias("x"), links.alias("y")
    met = x.join(y, (F.col("x.dst") == F.col("y.dst")) & (F.col("x.list") < F.col("y.list"))).groupBy(F.col("x.list").alias("p"), F.col("y.list").alias("q")).agg(F.count(F.lit(1)).alias("common")).where(F.col("common") >= j)
    pairs = met.unionByName(lists.select(F.col("list").alias("p"), F.col("list").alias("q"), F.size("targets").cast("long").alias("common")))
    of = lambda name: units.select(F.col("list").alias(name), F.col("part").alias(f"part_{name}"), F.col("fans").alias(f"fans_{name}"))
    both = pairs.join(of("p"), "p").join(of("q"), "q").where("p <> q OR part_p <= part_q").withColumn("one", F.expr("p = q AND part_p = part_q"))
    both = both.repartition(tasks(lists.sparkSession), "p", "q", "part_p", "part_q")
    spread = both.select("one", "common", F.explode("fans_p").alias("f"), "fans_q").select("one", "common", "f", F.explode("fans_q").alias("g"))
    return spread.where(~F.col("one") | (F.col("f") < F.col("g"))).select(F.least("f", "g").alias("a"), F.greatest("f", "g").alias("b"), "common")


def _pairs_by_block(units: DataFrame, j: int, blocks: int, kind: str) -> DataFrame:
    """Units are dealt to blocks by hash; each two blocks meet in a task as two packed rows, a block with itself as one."""
    unit = F.struct("targets", "fans")
    packed = units.groupBy(F.pmod(F.xxhash64(F.element_at("fans", 1)), F.lit(blocks)).cast("int").alias("block")).agg(F.collect_list(unit).alias("units"))
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other")
    sides = packed.select("block", other, "units").select(F.least("block", "other").alias("p"), F.greatest("block", "other").alias("q"), "units")
    rows = sides.repartition(max(tasks(units.sparkSession), blocks * (blocks + 1) // 8), "p", "q").sortWithinPartitions("p", "q")

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            for p, q, some in zip(batch["p"].to_pylist(), batch["q"].to_pylist(), (batch["units"].slice(k, 1) for k in range(batch.num_rows)), strict=True):
                if p == q:
                    yield from _met(_Block(some), None, j)
                elif held and held[0] == (p, q):
                    yield from _met(held[1], _Block(some), j)
                else:
                    held = (p, q), _Block(some)

    return rows.mapInArrow(meet, f"a {kind}, b {kind}, common long")


class _Block:
    """Units of a packed row: all targets with the unit that has them, all fans with where each unit's begin."""

    def __init__(self, row: pa.ListArray):
        units = row.flatten()
        targets, fans = pc.struct_field(units, "targets"), pc.struct_field(units, "fans")
        self.n, self.targets, self.fans = len(units), targets.flatten(), fans.flatten()
        self.owner = np.repeat(np.arange(self.n), pc.list_value_length(targets).to_numpy())
        self.sizes = pc.list_value_length(fans).to_numpy().astype(np.int64)
        self.begin = np.cumsum(self.sizes) - self.sizes


def _met(x: _Block, y: _Block | None, j: int) -> Iterator[pa.RecordBatch]:
    """(a, b, common) of the fans of two blocks, or of one, some PAIRS_AT_ONCE in a batch."""
    same, y = y is None, x if y is None else y
    codes = pa.concat_arrays([x.targets] if same else [x.targets, y.targets]).dictionary_encode().indices.to_numpy()
    found = []
    for block, mine in ((x, codes[: len(x.targets)]), (y, codes[-len(y.targets) :])):
        order = np.argsort(mine, kind="stable")
        values, starts = np.unique(mine[order], return_index=True)
        found.append(dict(zip(values.tolist(), np.split(block.owner[order], starts[1:]), strict=True)))
    common = np.zeros((x.n, y.n), np.int32)
    for code in found[0].keys() & found[1].keys():
        common[np.ix_(found[0][code], found[1][code])] += 1
    u, v = np.nonzero(common >= j)
    if same:
        u, v = u[u <= v], v[u <= v]
    pairs = x.sizes[u] * y.sizes[v]
    ends = np.cumsum(pairs)
    at = 0
    while at < len(u):
        to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + PAIRS_AT_ONCE, "right")))
        r = np.repeat(np.arange(at, to), pairs[at:to])
        place = np.arange(len(r)) - np.repeat(ends[at:to] - pairs[at:to] - (ends[at - 1] if at else 0), pairs[at:to])
        f, g = x.begin[u[r]] + place // y.sizes[v[r]], y.begin[v[r]] + place % y.sizes[v[r]]
        if same:
            once = (u[r] != v[r]) | (f < g)
            r, f, g = r[once], f[once], g[once]
        a, b = x.fans.take(pa.array(f)), y.fans.take(pa.array(g))
        if len(r):
            yield pa.RecordBatch.from_arrays([pc.min_element_wise(a, b), pc.max_element_wise(a, b), pa.array(common[u[r], v[r]].astype(np.int64))], ["a", "b", "common"])
        at = to


def pairs_incremental(edges: DataFrame, j: int, width: str, path: str, checkpoint: str):
    """Batch by batch, the pairs of fans that a batch's links bring to at least j common targets within a window of `width` of event time.

    Links are stored by batch under path/edges; a batch joins its own links with those still in the window, so only pairs that it
    touches are counted anew, and (a, b, common) goes to path/pairs. A batch that comes again writes the same folders.
    """

    def put(batch: DataFrame, number: int) -> None:
        spark, here = batch.sparkSession, f"batch={number:09d}"
        batch.select("ts", "src", "dst").where("src IS NOT NULL AND dst IS NOT NULL").distinct().write.mode("overwrite").parquet(f"{path}/edges/{here}")
        stored = spark.read.parquet(f"{path}/edges").where(F.col("batch") <= number)
        newest = stored.agg(F.max("ts").alias("newest"))
        held = stored.join(F.broadcast(newest), F.col("ts") > F.col("newest") - F.expr(f"INTERVAL {width}")).select("batch", "src", "dst")
        links, fresh = held.select("src", "dst").distinct(), held.where(F.col("batch") == number).select("src", "dst").distinct()
        met = fresh.withColumnRenamed("src", "x").join(links.withColumnRenamed("src", "y"), "dst").where("x <> y")
        touched = met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
        first = touched.join(links.select(F.col("src").alias("a"), "dst"), "a")
        both = first.join(links.select(F.col("src").alias("b"), "dst"), ["b", "dst"], "left_semi")
        counted = both.groupBy("a", "b").agg(F.count(F.lit(1)).alias("common")).where(F.col("common") >= j)
        counted.write.mode("overwrite").parquet(f"{path}/pairs/{here}")

    return edges.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def apply_log(log: DataFrame, path: str, checkpoint: str):
    """Write a stream of (op, src, dst) to a stored graph, batch by batch; a batch that comes again writes the same folder.

    The graph at any time is folded() of the folder.
    """

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/batch={number:09d}")

    return log.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def folded(log: DataFrame) -> DataFrame:
    """(src, dst) that are there after a log(t, op, src, dst): the last word on a link counts."""
    return log.groupBy("src", "dst").agg(F.max_by("op", "t").alias("op")).where("op = 'add'").select("src", "dst")


def with_attribute(edges: DataFrame, attributes: DataFrame) -> DataFrame:
    """A stream of edges joined with a static table of its targets."""
    return edges.join(attributes, "dst", "left")
