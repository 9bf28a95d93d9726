"""The given tables as directed graphs: edges(src, dst), distinct, without nulls."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The pattern of a link and of a title in a page.
LINK = r'<a [^>]*href="([^"]*)"[^>]*>([^<]*)<'
TITLE = r"<title>([^<]*)</title>"
#: Query parameters that only track.
TRACKING = r"([?&])(utm_[a-z]+|ref)=[^&#]*"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def extract_links(pages: DataFrame) -> DataFrame:
    """(page_id, pos, href, anchor) of every link, in order of appearance."""
    found = pages.select("page_id", F.regexp_extract_all("html", F.lit(LINK), F.lit(1)).alias("hrefs"), F.regexp_extract_all("html", F.lit(LINK), F.lit(2)).alias("anchors"))
    return found.select("page_id", F.posexplode(F.arrays_zip("hrefs", "anchors")).alias("pos", "x")).select("page_id", "pos", F.col("x.hrefs").alias("href"), F.col("x.anchors").alias("anchor"))


def raw_links(pages: DataFrame) -> DataFrame:
    """Edges page to raw link. One search of each page: anchors would take another."""
    return pages.select(F.col("page_id").alias("src"), F.explode(F.regexp_extract_all("html", F.lit(LINK), F.lit(1))).alias("dst")).distinct()


def url_parts(url: Column) -> dict[str, Column]:
    """scheme, host, site (last two labels of the host), path and query without tracking parameters; the fragment is dropped."""
    bare = F.regexp_replace(url, "#.*$", "")
    host = F.lower(F.regexp_extract(bare, r"^[a-z]+://([^/?]*)", 1))
    return {
        "scheme": F.regexp_extract(bare, r"^([a-z]+)://", 1),
        "host": host,
        "site": F.regexp_extract(host, r"([^.]+\.[^.]+)$", 1),
        "path": F.regexp_replace(F.regexp_extract(bare, r"^[a-z]+://[^/?]*(/[^?]*)", 1), "/$", ""),
        "query": F.regexp_replace(F.regexp_replace(F.regexp_extract(bare, r"(\?.*)$", 1), TRACKING, "$1"), r"[?&]+$", ""),
    }


def resolve(href: Column, base: Column) -> Column:
    """An absolute URL for a link found on `base`; links that are absolute stay."""
    root = F.regexp_extract(base, r"^([a-z]+://[^/?#]*)", 1)
    return F.when(href.rlike("^[a-z]+://"), href).when(href.startswith("/"), F.concat(root, href)).otherwise(F.concat(root, F.lit("/"), href))


def build_edges(pairs: DataFrame, self_links: bool = False) -> DataFrame:
    clean = pairs.where("src IS NOT NULL AND dst IS NOT NULL")
    return (clean if self_links else clean.where("src <> dst")).select("src", "dst").distinct()


def intern(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges over 64-bit ids, and the dictionary (id, key) of both sides.

    An id is the hash of its key, so no pass numbers the keys; collided() shows keys that share one.
    """
    keyed = edges.select(F.xxhash64(F.col("src").cast("string")).alias("src"), F.xxhash64(F.col("dst").cast("string")).alias("dst"))
    keys = edges.select(F.col("src").cast("string").alias("key")).union(edges.select(F.col("dst").cast("string"))).distinct()
    return keyed.distinct(), keys.select(F.xxhash64("key").alias("id"), "key")


def collided(dictionary: DataFrame) -> DataFrame:
    return dictionary.groupBy("id").count().where("count > 1")


def page_href(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G1: page to raw link."""
    return raw_links(read(spark, sf_dir, "pages"))


def page_url(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G2: page URL to absolute link."""
    pages = read(spark, sf_dir, "pages").select("page_id", "url", "html")
    links = extract_links(pages.select("page_id", "html")).join(pages.select("page_id", "url"), "page_id")
    return build_edges(links.select(F.col("url").alias("src"), resolve(F.col("href"), F.col("url")).alias("dst")))


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G3: order to part."""
    return read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst")).distinct()


def returned_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G4: order to returned part."""
    return read(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst")).distinct()


def user_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G5: user to the key of a purchase."""
    bought = read(spark, sf_dir, "events").where("event_type = 'purchase'")
    return bought.select(F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst")).where("dst IS NOT NULL").distinct()


def next_user(spark: SparkSession, sf_dir: str, at_least: int = 1) -> DataFrame:
    """G6: user to the user of the next event, if that follows at least so often.

    Events are put in order within hours, and the first event of an hour follows the last of the hour before
    it that has any, so no task sorts the whole stream.
    """
    events = read(spark, sf_dir, "events").select("ts", "event_id", "user_id", F.date_trunc("hour", "ts").alias("hour"))
    inside = Window.partitionBy("hour").orderBy("ts", "event_id")
    pairs = events.withColumn("dst", F.lead("user_id").over(inside)).where("dst IS NOT NULL").select(F.col("user_id").alias("src"), "dst")
    ends = events.groupBy("hour").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    seams = ends.withColumn("dst", F.lead("first").over(Window.orderBy("hour"))).where("dst IS NOT NULL").select(F.col("last").alias("src"), "dst")
    return pairs.union(seams).where("src <> dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= at_least).select("src", "dst")


def turn_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G7: two-way links between neighbouring turns of a conversation; a turn is conv_id * 1000000 + turn."""
    turns = read(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    here, after = turns.alias("a"), turns.alias("b")
    forth = here.join(after, (F.col("a.conv_id") == F.col("b.conv_id")) & (F.col("b.turn") == F.col("a.turn") + 1)).select((F.col("a.conv_id") * 1000000 + F.col("a.turn")).alias("src"), (F.col("b.conv_id") * 1000000 + F.col("b.turn")).alias("dst"))
    return forth.union(forth.select("dst", "src"))


def customer_supplier(spark: SparkSession, sf_dir: str, years: tuple[int, int]) -> DataFrame:
    """G8: customer to supplier by orders of the years first..last."""
    first, last = years
    orders = read(spark, sf_dir, "orders").where(F.col("o_orderdate").between(f"{first}-01-01 00:00:00", f"{last}-12-31 23:59:59")).select("o_orderkey", "o_custkey")
    return orders.join(read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("src"), F.col("l_suppkey").alias("dst")).distinct()


def customer_part(spark: SparkSession, sf_dir: str, year: int) -> DataFrame:
    """G8b: customer to part by orders of a year."""
    orders = read(spark, sf_dir, "orders").where(F.col("o_orderdate").between(f"{year}-01-01 00:00:00", f"{year}-12-31 23:59:59")).select("o_orderkey", "o_custkey")
    return orders.join(read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst")).distinct()


def co_ordered(spark: SparkSession, sf_dir: str, first: str, last: str) -> DataFrame:
    """G10: part to part of the same order, of orders from day `first` to the end of day `last`; two-way. An order has few parts."""
    orders = read(spark, sf_dir, "orders").where(F.col("o_orderdate").between(f"{first} 00:00:00", f"{last} 23:59:59")).select("o_orderkey")
    lines = read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey").join(orders, "o_orderkey").distinct()
    pairs = lines.withColumnRenamed("l_partkey", "src").join(lines.withColumnRenamed("l_partkey", "dst"), "o_orderkey")
    return pairs.where("src <> dst").select("src", "dst").distinct()


def url_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G9: parent to child in the hierarchy of host and path prefixes."""
    parts = url_parts(F.col("url"))
    pages = read(spark, sf_dir, "pages").select(parts["host"].alias("host"), F.filter(F.split(parts["path"], "/"), lambda x: x != "").alias("steps"))
    depth = F.explode(F.sequence(F.lit(1), F.size("steps"))).alias("depth")
    deep = pages.where(F.size("steps") > 0).select("host", "steps", depth)
    node = lambda n: F.concat_ws("/", F.col("host"), F.slice("steps", 1, n))
    parent = F.when(F.col("depth") == 1, F.col("host")).otherwise(node(F.col("depth") - 1))
    return deep.select(parent.alias("src"), node(F.col("depth")).alias("dst")).distinct()


def write_edges(edges: DataFrame, name: str, buckets: int = 32) -> tuple[str, str]:
    """The edge relation as two tables, bucketed and sorted by src and by dst: the two orders that passes scan in."""
    for key in ("src", "dst"):
        edges.write.mode("overwrite").format("parquet").bucketBy(buckets, key).sortBy(key).saveAsTable(f"{name}_by_{key}")
    return f"{name}_by_src", f"{name}_by_dst"
