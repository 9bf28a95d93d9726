"""From cores to communities: root sets, hub and authority scores, top pages, survival, statistics, overlap.

cores(core_id, fans, centers) with sorted arrays; nodes of both sides share one space of keys.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corekb.operators.components import components
from corekb.operators.cores import core_id
from corekb.operators.pruning import prune_centers, prune_fans
from corekb.scratch import staged

#: Lists of more targets meet by single targets and not by pairs of them.
MOST_PAIRED = 64


def _named_sets(rows: DataFrame, key: str, item: str) -> DataFrame:
    """(key, name): equal sets of items have equal names, made of a count and two sums of hashes, so no set is gathered."""
    sums = [F.sum(F.xxhash64(F.lit(k), item).cast("decimal(38,0)")) for k in (1, 2)]
    return rows.groupBy(key).agg(F.concat_ws("|", F.count(F.lit(1)), *sums).alias("name"))


def _pairs(rows: DataFrame, key: str, items: str) -> DataFrame:
    """(key, x, y): all pairs x < y of a row's sorted items."""
    return rows.select(key, items, F.posexplode(items).alias("_at", "x")).select(key, "x", F.explode(F.slice(items, F.col("_at") + 2, F.size(items))).alias("y"))


def holding(sets: DataFrame, lists: DataFrame) -> DataFrame:
    """(name, list): the lists(name, dst) that hold all of a set of sets(name, dst), both distinct.

    Probed through the set's two rarest targets at once, which few lists share even if each of them is in many; lists of
    more than MOST_PAIRED targets and sets of one through the rarest. What meets is compared in full.
    """
    degree = lists.groupBy("dst").agg(F.count(F.lit(1)).alias("n"))
    rated = sets.join(degree, "dst").groupBy("name").agg(F.count(F.lit(1)).alias("known"), F.array_sort(F.collect_list(F.struct("n", "dst"))).alias("rated"))
    # A set with a target that is in no list is held by none.
    size = sets.groupBy("name").agg(F.count(F.lit(1)).alias("size"))
    asked = rated.join(size, "name").where("known = size").select("name", "size", F.col("rated")[0]["dst"].alias("x"), F.get("rated", F.lit(1))["dst"].alias("y"), F.transform("rated", lambda r: r["dst"]).alias("items"))
    asked = staged(asked, free=True)
    held = lists.groupBy(F.col("name").alias("list")).agg(F.array_sort(F.collect_list("dst")).alias("held"))
    held = staged(held.withColumn("no", F.monotonically_increasing_id()), free=True)
    two = asked.where("size >= 2").select("name", F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"), "items")
    short = F.size("held") <= MOST_PAIRED
    met = _pairs(held.where(short), "no", "held").join(two, ["x", "y"]).select("name", "items", "no")
    spread = held.select("no", F.explode("held").alias("x"), short.alias("short"))
    met = met.unionByName(spread.where("NOT short").join(asked, "x").select("name", "items", "no"))
    met = met.unionByName(spread.where("short").join(asked.where("size = 1"), "x").select("name", "items", "no"))
    return met.join(held, "no").where(F.size(F.array_except("items", "held")) == 0).select("name", "list")


def seed_groups(edges: DataFrame, i: int, j: int) -> DataFrame:
    """(core_id, fans, centers): one closed core per set of at least j centres that is all that some i fans or more have in common.

    Each core C(i, j) lies in one of them: its fans' lists, i of them at most, meet in such a set. Equal lists are one list
    first; sets then shrink by one list at a time, and equal sets are one set after each step. Fans are all whose lists hold the set.
    """
    edges = staged(prune_fans(prune_centers(edges.select("src", "dst").distinct(), i), j))
    named = staged(_named_sets(edges, "src", "dst"))
    heads = named.groupBy("name").agg(F.min("src").alias("src"))
    lists = staged(edges.join(heads, "src").select("name", "dst"))
    sets = new = lists
    for _ in range(i - 1):
        met = new.withColumnRenamed("name", "a").join(lists.withColumnRenamed("name", "b"), "dst").where("a <> b").select(F.concat_ws("&", "a", "b").alias("pair"), "dst")
        enough = met.groupBy("pair").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= j).select("pair")
        met = staged(met.join(enough, "pair", "left_semi"))
        first = _named_sets(met, "pair", "dst").groupBy("name").agg(F.min("pair").alias("pair")).join(sets.select("name").distinct(), "name", "left_anti")
        new = staged(met.join(first, "pair").select("name", "dst"))
        if new.isEmpty():
            break
        sets = sets.unionByName(new)
    fans = holding(sets, lists).join(named.withColumnRenamed("name", "list"), "list").groupBy("name").agg(F.array_sort(F.collect_list("src")).alias("fans")).where(F.size("fans") >= i)
    centers = sets.groupBy("name").agg(F.array_sort(F.collect_list("dst")).alias("centers"))
    return fans.join(centers, "name").select(core_id().alias("core_id"), "fans", "centers")


def merge_cores(cores: DataFrame) -> DataFrame:
    """(core_id, community): cores that share a fan belong together; a community is named by its smallest core_id."""
    fans = cores.select("core_id", F.explode("fans").alias("fan"))
    hub = fans.groupBy("fan").agg(F.min("core_id").alias("b"))
    return components(fans.join(hub, "fan").select(F.col("core_id").alias("a"), "b").distinct()).select(F.col("node").alias("core_id"), F.col("component").alias("community"))


def core_root(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(core_id, node, why): fans, centers, all that fans cite, and all that cite two centres or more.

    `edges` may be of a later day than the cores. A node has the first of its reasons in that order.
    """
    fans = cores.select("core_id", F.explode("fans").alias("node"))
    centers = cores.select("core_id", F.explode("centers").alias("node"))
    cited = fans.join(edges, fans.node == edges.src).select("core_id", F.col("dst").alias("node"))
    met = centers.join(edges, centers.node == edges.dst).groupBy("core_id", "src").agg(F.count_distinct("dst").alias("n")).where("n >= 2")
    parts = [(fans, "1 fan"), (centers, "2 center"), (cited, "3 cited"), (met.select("core_id", F.col("src").alias("node")), "4 citing")]
    every = None
    for rows, why in parts:
        rows = rows.select("core_id", "node", F.lit(why).alias("why"))
        every = rows if every is None else every.unionByName(rows)
    return every.groupBy("core_id", "node").agg(F.substring(F.min("why"), 3, 10).alias("why"))


def citing_two(edges: DataFrame, centers: DataFrame) -> DataFrame:
    """(core, src): nodes that link to two or more of centers(core, dst), once or more; both relations distinct.

    Where few nodes do, most rows of a join on single centres come to nothing. So lists meet by pairs of targets; those
    of more than MOST_PAIRED, on either side, are counted.
    """
    lists = staged(edges.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("list")).where(F.size("list") >= 2), free=True)
    cores = staged(centers.groupBy("core").agg(F.array_sort(F.collect_list("dst")).alias("list")).where(F.size("list") >= 2), free=True)
    short = F.size("list") <= MOST_PAIRED
    found = _pairs(cores.where(short), "core", "list").hint("shuffle_hash").join(_pairs(lists.where(short), "src", "list"), ["x", "y"]).select("core", "src")
    spread = lambda rows, key, which: rows.where(which).select(key, F.explode("list").alias("dst"))
    for some, others in ((F.lit(True), ~short), (~short, short)):
        if not cores.where(some).isEmpty() and not lists.where(others).isEmpty():
            met = spread(cores, "core", some).join(spread(lists, "src", others), "dst").groupBy("core", "src").agg(F.count(F.lit(1)).alias("n"))
            found = found.unionByName(met.where("n >= 2").select("core", "src"))
    return found


def core_root_apart(edges: DataFrame, cores: DataFrame, names: tuple[str, str]) -> DataFrame:
    """As core_root(), for links between two kinds of nodes; names: what stands before the keys of fans and of centres in the result.

    Cores are known by number and nodes by key until the end, and all rows of a core move once.
    """
    edges = staged(edges.select("src", "dst").distinct(), free=True)
    cores = staged(cores.select("core_id", "fans", "centers").withColumn("core", F.monotonically_increasing_id()), free=True)
    fans, centers = (cores.select("core", F.explode(side).alias("node")) for side in ("fans", "centers"))
    cited = fans.join(edges, fans.node == edges.src).select("core", F.col("dst").alias("node"))
    citing = citing_two(edges, centers.withColumnRenamed("node", "dst")).withColumnRenamed("src", "node")
    every = None
    for rows, side, why in ((fans, 0, "1 fan"), (centers, 1, "2 center"), (cited, 1, "3 cited"), (citing, 0, "4 citing")):
        rows = rows.select("core", "node", F.lit(side).cast("byte").alias("side"), F.lit(int(why[0])).cast("byte").alias("why"))
        every = rows if every is None else every.unionByName(rows)
    first = every.repartition("core").groupBy("core", "side", "node").agg(F.min("why").alias("why"))
    said = F.element_at(F.array(*[F.lit(w) for w in ("fan", "center", "cited", "citing")]), F.col("why").cast("int"))
    name = F.concat(F.when(F.col("side") == 0, names[0]).otherwise(names[1]), F.col("node").cast("string"))
    return first.join(cores.select("core", "core_id").hint("shuffle_hash"), "core").select("core_id", name.alias("node"), said.alias("why"))


def shape_root(edges: DataFrame, members: DataFrame) -> DataFrame:
    """(core_id, node): members(core_id, node) of any shape, with all neighbours that have two contacts or more."""
    both = edges.select("src", "dst").union(edges.select("dst", "src"))
    near = members.join(both, members.node == both.src).groupBy("core_id", F.col("dst").alias("node")).agg(F.count_distinct("src").alias("n")).where("n >= 2").select("core_id", "node")
    return members.select("core_id", "node").union(near).distinct()


def expand(edges: DataFrame, root: DataFrame) -> DataFrame:
    """(core_id, node): a root set with all that links to it or from it, as for text queries."""
    outs = root.join(edges, root.node == edges.src).select("core_id", F.col("dst").alias("node"))
    ins = root.join(edges, root.node == edges.dst).select("core_id", F.col("src").alias("node"))
    return root.select("core_id", "node").union(outs).union(ins).distinct()


def text_root(pages: DataFrame, words: list[str], text: str = "html") -> DataFrame:
    """(core_id, node): pages whose text has all the query's words; core_id is the query."""
    tokens = F.split(F.lower(F.regexp_replace(text, "<[^>]*>", " ")), r"[^\p{L}\p{N}]+")
    hit = F.lit(True)
    for w in words:
        hit = hit & F.array_contains(tokens, w.lower())
    return pages.where(hit).select(F.lit(" ".join(words)).alias("core_id"), F.col("page_id").alias("node"))


def induced_by_core(edges: DataFrame, root: DataFrame) -> DataFrame:
    """(core_id, src, dst): links between members of a root set."""
    members = root.select("core_id", "node")
    starts = members.join(edges, members.node == edges.src).select("core_id", "src", "dst")
    return starts.join(members.withColumnRenamed("node", "dst"), ["core_id", "dst"], "left_semi").select("core_id", "src", "dst")


def hits_joins(induced: DataFrame, root: DataFrame, iters: int = 20, norm: str | None = "l2") -> DataFrame:
    """(core_id, node, hub, auth): authority from the hubs' last scores, then hubs from the new authorities; all start at 1.

    With norm=None scores stay whole numbers. Two joins a round; the way for communities of any size.
    """
    scores = root.select("core_id", "node").distinct().withColumn("hub", F.lit(1.0)).withColumn("auth", F.lit(1.0))
    whole = Window.partitionBy("core_id")

    def normed(c: str) -> Column:
        return F.col(c) if norm is None else F.coalesce(F.try_divide(F.col(c), F.sqrt(F.sum(F.col(c) * F.col(c)).over(whole))), F.lit(0.0))

    for _ in range(iters):
        hubs = scores.select("core_id", F.col("node").alias("src"), "hub")
        auth = induced.join(hubs, ["core_id", "src"]).groupBy("core_id", F.col("dst").alias("node")).agg(F.sum("hub").alias("auth"))
        scores = scores.drop("auth").join(auth, ["core_id", "node"], "left").na.fill(0.0, ["auth"]).withColumn("auth", normed("auth"))
        auths = scores.select("core_id", F.col("node").alias("dst"), "auth")
        hub = induced.join(auths, ["core_id", "dst"]).groupBy("core_id", F.col("src").alias("node")).agg(F.sum("auth").alias("hub"))
        scores = staged(scores.drop("hub").join(hub, ["core_id", "node"], "left").na.fill(0.0, ["hub"]).withColumn("hub", normed("hub")).select("core_id", "node", "hub", "auth"))
    return scores


def hits_grouped(induced: DataFrame, root: DataFrame, iters: int = 20, norm: str | None = "l2") -> DataFrame:
    """(core_id, node, hub, auth), as hits_joins() gives them: one shuffle by core, the rounds inside a task.

    For communities that fit a task (thousands of links each); hits_joins() is the way beyond.
    """
    import numpy as np
    import pandas as pd

    def scaled(x: np.ndarray) -> np.ndarray:
        return x if norm is None else x / (np.linalg.norm(x) or 1.0)

    def run(links: pd.DataFrame) -> pd.DataFrame:
        nodes, index = np.unique(np.concatenate([links.src, links.dst]), return_inverse=True)
        s, d = index[: len(links)], index[len(links) :]
        hub = auth = np.ones(len(nodes))
        for _ in range(iters):
            auth = np.bincount(d, weights=hub[s], minlength=len(nodes))
            auth = scaled(auth)
            hub = np.bincount(s, weights=auth[d], minlength=len(nodes))
            hub = scaled(hub)
        return pd.DataFrame({"core_id": links.core_id.iloc[0], "node": nodes, "hub": hub, "auth": auth})

    kind = induced.schema["src"].dataType.simpleString()
    scored = induced.groupBy("core_id").applyInPandas(run, f"core_id string, node {kind}, hub double, auth double")
    return root.select("core_id", "node").distinct().join(scored, ["core_id", "node"], "left").na.fill(0.0, ["hub", "auth"])


def hits(induced: DataFrame, root: DataFrame, iters: int = 20, most_links: int = 200_000, norm: str | None = "l2") -> DataFrame:
    """Scores of all members of all root sets: in a task each where links are few, by joins where a community has more.

    Both ways give the same rows; most_links only says which does the work.
    """
    size = induced.groupBy("core_id").agg(F.count(F.lit(1)).alias("n"))
    large = staged(size.where(F.col("n") > most_links).select("core_id"))
    if large.isEmpty():
        return hits_grouped(induced, root, iters, norm)
    small = hits_grouped(induced.join(large, "core_id", "left_anti"), root.join(large, "core_id", "left_anti"), iters, norm)
    return small.unionByName(hits_joins(induced.join(large, "core_id", "left_semi"), root.join(large, "core_id", "left_semi"), iters, norm))


def top_pages(scores: DataFrame, k: int = 50) -> DataFrame:
    """(core_id, kind, rank, node, score): the k best hubs and authorities; ties by node. Scores of equal first nine digits tie."""
    parts = []
    for kind in ("hub", "auth"):
        rounded = scores.select("core_id", "node", F.round(kind, 9).alias("score"))
        order = Window.partitionBy("core_id").orderBy(F.col("score").desc(), "node")
        parts.append(rounded.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("core_id", F.lit(kind).alias("kind"), "rank", "node", "score"))
    return parts[0].unionByName(parts[1])


def alive_cores(cores: DataFrame, alive: DataFrame, min_share: float = 0.5) -> DataFrame:
    """Cores of which at least that share of fans is in alive(node)."""
    marked = alive.select(F.col("node").alias("fan")).distinct().withColumn("lives", F.lit(1))
    share = cores.select("core_id", F.explode("fans").alias("fan")).join(marked, "fan", "left").groupBy("core_id").agg(F.avg(F.coalesce("lives", F.lit(0))).alias("share"))
    return cores.join(share.where(F.col("share") >= min_share).select("core_id"), "core_id", "left_semi")


def survival(cores: DataFrame, alive: DataFrame, min_share: float = 0.5) -> DataFrame:
    """(what, total, alive): cores that pass, and distinct fans and centers that live."""
    live = alive.select("node").distinct()
    out = cores.agg(F.count(F.lit(1)).alias("total")).crossJoin(F.broadcast(alive_cores(cores, alive, min_share).agg(F.count(F.lit(1)).alias("alive")))).select(F.lit("cores").alias("what"), "total", "alive")
    for side in ("fans", "centers"):
        nodes = cores.select(F.explode(side).alias("node")).distinct()
        met = nodes.join(live.withColumn("lives", F.lit(1)), "node", "left").agg(F.count(F.lit(1)).alias("total"), F.count("lives").alias("alive"))
        out = out.unionByName(met.select(F.lit(side).alias("what"), "total", "alive"))
    return out


def community_stats(root: DataFrame, induced: DataFrame) -> DataFrame:
    """(communities, min, max and mean of pages and links)."""
    pages = root.groupBy("core_id").agg(F.count_distinct("node").alias("pages"))
    links = induced.groupBy("core_id").agg(F.count(F.lit(1)).alias("links"))
    both = pages.join(links, "core_id", "left").na.fill(0, ["links"])
    return both.agg(F.count(F.lit(1)).alias("communities"), F.min("pages").alias("min_pages"), F.max("pages").alias("max_pages"), F.round(F.avg("pages"), 6).alias("mean_pages"), F.min("links").alias("min_links"), F.max("links").alias("max_links"), F.round(F.avg("links"), 6).alias("mean_links"))


def communities_of(root: DataFrame, node) -> DataFrame:
    return root.where(F.col("node") == node).select("core_id").distinct()


def site_overlap(found: DataFrame, truth: DataFrame, of: str = "truth") -> DataFrame:
    """(core_id, n_found, n_truth, n_common, share) over distinct sites of found(core_id, site) and truth(core_id, site)."""
    a, b = found.select("core_id", "site").distinct().withColumn("f", F.lit(1)), truth.select("core_id", "site").distinct().withColumn("t", F.lit(1))
    joined = a.join(b, ["core_id", "site"], "full_outer").groupBy("core_id").agg(F.count("f").alias("n_found"), F.count("t").alias("n_truth"), F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("n_common"))
    base = {"truth": F.col("n_truth"), "union": F.col("n_found") + F.col("n_truth") - F.col("n_common"), "smaller": F.least("n_found", "n_truth")}[of]
    return joined.where("n_truth > 0").withColumn("share", F.round(F.coalesce(F.try_divide(F.col("n_common"), base), F.lit(0.0)), 6))


def sample_by_hash(cores: DataFrame, n: int, seed: int = 42) -> DataFrame:
    """n cores in the order of a seeded hash: the same in every run."""
    return cores.orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), "core_id")), "core_id").limit(n)


def diff_cores(a: DataFrame, b: DataFrame) -> DataFrame:
    """(missing, extra): how many cores of a are not in b, and of b not in a."""
    missing = a.exceptAll(b).agg(F.count(F.lit(1)).alias("missing"))
    return missing.crossJoin(F.broadcast(b.exceptAll(a).agg(F.count(F.lit(1)).alias("extra"))))
