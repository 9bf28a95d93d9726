"""Generation, residual growth and the driver that enumerates bipartite cores.

A fan with exactly j targets is in a core only with all of them as centres. So it is decided by one question: how many
pages link to all j? With n of them, and e of those barely qualifying with the same targets, the cores that
hold one of the e are C(n, i) - C(n - e, i); they are counted without being written out, and the e fans go.
Centres are the same with edges turned round. What neither way decides is grown exhaustively, from the side whose link lists
hold fewer sets; equal lists are one list with a weight, so copies cost nothing.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import comb

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from corekb.functions.exprs import binomial
from corekb.operators.pruning import eliminate, prune_centers, prune_fans
from corekb.scratch import staged

GROUP_SCHEMA = "round int, side string, n_fixed int, key string, targets array<string>, n_free long, n_exact long, n_cores decimal(38,0)"
#: Growth starts from a graph whose last elimination round took this share of its edges or less.
TAIL = 0.02
#: Sets are read off the link lists where these hold at most so many sets an edge (of LEAST_EDGES at least), else grown with pruning.
SETS_PER_EDGE, LEAST_EDGES = 500, 100_000
#: Cores that a row writes out before its sets are dealt to more tasks; each piece carries the nodes of its set.
CORES_PER_PIECE = 2_000_000


def tasks(spark: SparkSession) -> int:
    """Partitions for steps that must not be put into fewer tasks by their bytes."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)


def turned(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def by_degree(edges: DataFrame, need: int) -> DataFrame:
    """(src, dst, exact): edges of nodes with at least `need` targets, and whether their node has exactly so many.

    One count of degrees serves the filter, the candidates and the drop.
    """
    degree = edges.groupBy("src").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= need).select("src", (F.col("n") == need).alias("exact"))
    return edges.join(degree, "src").select("src", "dst", "exact")


def candidates_of(exact: DataFrame) -> DataFrame:
    """(key, targets, n_exact): the target sets of nodes that all have few targets, each set once."""
    sets = exact.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("targets"))
    return sets.groupBy("targets").agg(F.count(F.lit(1)).alias("n_exact")).withColumn("key", F.md5(F.concat_ws("|", F.col("targets").cast("array<string>"))))


def list_candidates(edges: DataFrame, j: int) -> DataFrame:
    """(key, targets, n_exact): the target sets of nodes with exactly j targets, each once.

    Degrees are counted first, so no set of more than j targets is ever gathered.
    """
    return candidates_of(by_degree(edges, j).where("exact"))


def members(edges: DataFrame, candidates: DataFrame) -> DataFrame:
    """(key, src): all nodes that link to every target of a candidate, probed through its rarest target."""
    spread = candidates.select("key", F.size("targets").alias("j"), F.explode("targets").alias("dst"))
    degree = edges.join(spread.select("dst").distinct(), "dst", "left_semi").groupBy("dst").agg(F.count(F.lit(1)).alias("in_degree"))
    rated = spread.join(degree, "dst")
    rarest = rated.groupBy("key", "j").agg(F.min_by("dst", F.struct("in_degree", "dst")).alias("dst"))
    probes = rarest.join(edges, "dst").select("key", "j", "src")
    checked = probes.join(spread.select("key", "dst"), "key").join(edges, ["src", "dst"], "left_semi")
    return checked.groupBy("key", "j", "src").agg(F.count(F.lit(1)).alias("met")).where("met = j").select("key", "src")


def verify_candidates(edges: DataFrame, candidates: DataFrame, i: int, chunks: int = 1) -> DataFrame:
    """(key, targets, n_exact, n_free, n_cores) of the candidates; with chunks, one part of them after the other."""
    parts = None
    for c in range(chunks):
        some = candidates if chunks == 1 else candidates.where(F.pmod(F.xxhash64("key"), F.lit(chunks)) == c)
        counted = members(edges, some).groupBy("key").agg(F.count(F.lit(1)).alias("n_free"))
        part = some.join(counted, "key")
        parts = part if parts is None else parts.unionByName(part)
    return parts.withColumn("n_cores", (binomial(F.col("n_free"), i) - binomial(F.col("n_free") - F.col("n_exact"), i)).cast("decimal(38,0)"))


def generate_from_fans(edges: DataFrame, i: int, j: int, chunks: int = 1) -> DataFrame:
    return verify_candidates(edges, list_candidates(edges, j), i, chunks)


def generate_from_centers(edges: DataFrame, i: int, j: int, chunks: int = 1) -> DataFrame:
    return verify_candidates(turned(edges), list_candidates(turned(edges), i), j, chunks)


def drop_candidates(edges: DataFrame, j: int) -> DataFrame:
    """Edges without those of nodes with exactly j targets: what they can be part of has been counted."""
    exact = edges.groupBy("src").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == j).select("src")
    return edges.join(exact, "src", "left_anti").select("src", "dst")


def grow(edges: DataFrame, i: int, j: int) -> DataFrame:
    """(fans, n_common) of all sets of i fans with at least j common centres.

    Sets grow by larger fans only and keep their common centres as rows, so a step is a join on centres and a count.
    """
    sets = prune_fans(edges, j).select(F.array("src").alias("fans"), "dst")
    for size in range(2, i + 1):
        longer = sets.join(edges, "dst").where(F.col("src") > F.element_at("fans", -1)).select(F.concat("fans", F.array("src")).alias("fans"), "dst")
        if size == i:
            return longer.groupBy("fans").agg(F.count(F.lit(1)).alias("n_common")).where(F.col("n_common") >= j)
        enough = longer.groupBy("fans").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= j).select("fans")
        sets = staged(longer.join(enough, "fans", "left_semi"))
    return sets.groupBy("fans").agg(F.count(F.lit(1)).alias("n_common")).where(F.col("n_common") >= j)


def _dense_part(edges: DataFrame, i: int, j: int, pruned: bool) -> DataFrame:
    return edges if pruned else eliminate(edges, i, j, min_gain=TAIL).edges


def _sets_of(edges: DataFrame, key: str, k: int) -> float:
    """How many k-subsets the link lists of nodes hold in all."""
    n, ways = F.col("n"), F.lit(1.0)
    for x in range(k):
        ways = ways * F.greatest(n - x, F.lit(0)) / (x + 1)
    return edges.groupBy(key).agg(F.count(F.lit(1)).alias("n")).agg(F.sum(ways)).first()[0] or 0.0


def _side(edges: DataFrame, i: int, j: int) -> tuple[bool, bool]:
    """(by_fans, listed): whether the lists of fans hold fewer sets of j than those of centres hold sets of i, and few enough to be read off."""
    fans, centers = _sets_of(edges, "src", j), _sets_of(edges, "dst", i)
    return fans <= centers, min(fans, centers) <= SETS_PER_EDGE * max(edges.count(), LEAST_EDGES)


def link_lists(edges: DataFrame) -> DataFrame:
    """(targets, n): the sorted target lists of nodes, each once, and how many nodes have it."""
    return edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("targets")).groupBy("targets").agg(F.count(F.lit(1)).alias("n"))


def exploded_subsets(rows: DataFrame, items: str, k: int, name: str, first: Column | None = None) -> DataFrame:
    """Rows without their sorted array `items`, once for each of its k-subsets, sorted, as `name`; `first` says which places may come first.

    Generators, one an element: no array of all subsets is ever made.
    """
    keep = [c for c in rows.columns if c != items]
    kind = rows.schema[items].dataType.simpleString()
    rows = rows.where(F.size(items) >= k).select(*keep, F.array().cast(kind).alias("_set"), F.col(items).alias("_rest"))
    for x in range(k):
        rows = rows.select(*keep, "_set", "_rest", F.posexplode("_rest").alias("_at", "_item")).where(F.col("_at") + (k - x) <= F.size("_rest"))
        if x == 0 and first is not None:
            rows = rows.where(first)
        rest = [F.slice("_rest", F.col("_at") + 2, F.size("_rest")).alias("_rest")] if x < k - 1 else []
        rows = rows.select(*keep, F.concat("_set", F.array("_item")).alias("_set"), *rest)
    return rows.select(*keep, F.col("_set").alias(name))


def held_sets(edges: DataFrame, k: int, least: int) -> DataFrame:
    """(targets, n) of all sets of k targets that at least `least` nodes hold."""
    sets = exploded_subsets(link_lists(edges), "targets", k, "targets").groupBy("targets").agg(F.sum("n").alias("n"))
    return sets.where(F.col("n") >= least)


def enumerate_residual(edges: DataFrame, i: int, j: int, pruned: bool = False) -> DataFrame:
    """One row: the number of cores C(i, j) of a graph, by all sets of its cheaper side, after elimination unless that is done."""
    edges = _dense_part(edges, i, j, pruned)
    by_fans, listed = _side(edges, i, j)
    edges, size, other = (edges, j, i) if by_fans else (turned(edges), i, j)
    sets = held_sets(edges, size, other) if listed else grow(turned(edges), size, other).select(F.col("n_common").alias("n"))
    return sets.groupBy("n").agg(F.count(F.lit(1)).alias("sets")).agg(F.coalesce(F.sum(binomial(F.col("n"), other) * F.col("sets")), F.lit(0)).cast("decimal(38,0)").alias("n_cores"))


def list_cores(edges: DataFrame, i: int, j: int, waive_self: bool = False, disjoint: bool = False, pruned: bool = False) -> DataFrame:
    """(fans, centers): every core C(i, j), both sides sorted. The number of rows is that of the cores.

    A page may be on both sides of a core only if it links to itself; waive_self takes that link as given, and disjoint
    leaves out cores that have a page on both sides.
    """
    if waive_self:
        edges = edges.union(edges.select("src", F.col("src").alias("dst"))).distinct()
    edges = _dense_part(edges, i, j, pruned)
    by_fans, listed = _side(edges, i, j)
    edges, size, other = (edges, j, i) if by_fans else (turned(edges), i, j)
    held = _holders(edges, size, other) if listed else _grown_holders(edges, size, other)
    n = F.size("nodes").cast("double")
    ways = n
    for x in range(1, other):
        ways = ways * (n - x) / (x + 1)
    pieces = held.where(F.size("nodes") >= other).withColumn("pieces", F.ceil(F.least(n, F.greatest(ways / CORES_PER_PIECE, F.lit(1.0)))))
    # Partitions by number: sets are few bytes and many cores, so Spark would put them all into one task by their bytes.
    pieces = pieces.withColumn("piece", F.explode(F.sequence(F.lit(0).cast("long"), F.col("pieces") - 1))).repartition(tasks(edges.sparkSession), "targets", "piece")
    cores = exploded_subsets(pieces, "nodes", other, "_nodes", F.pmod(F.col("_at"), F.col("pieces")) == F.col("piece"))
    cores = cores.select(F.col("_nodes" if by_fans else "targets").alias("fans"), F.col("targets" if by_fans else "_nodes").alias("centers"))
    return cores.where(~F.arrays_overlap("fans", "centers")) if disjoint else cores


def _holders(edges: DataFrame, k: int, least: int) -> DataFrame:
    """(targets, nodes): all sets of k targets and the nodes that hold them, `least` at least, sorted.

    Lists are shuffled once for each choice of their first k - 1 targets, with what follows; the last target is taken where
    they meet, so the sets themselves are never shuffled with their nodes.
    """
    parts = tasks(edges.sparkSession)
    lists = edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("list")).repartition(parts, "list").groupBy("list").agg(F.collect_list("src").alias("some"))
    begun = exploded_subsets(lists.withColumn("whole", F.col("list")), "list", k - 1, "begun")
    after = F.array_position("whole", F.element_at("begun", -1)).cast("int") + 1 if k > 1 else F.lit(1)
    begun = begun.select("begun", F.slice("whole", after, F.size("whole")).alias("rest"), "some").where(F.size("rest") > 0)
    ended = begun.repartition(parts, "begun").select("begun", F.explode("rest").alias("last"), "some")
    held = ended.groupBy("begun", "last").agg(F.array_sort(F.flatten(F.collect_list("some"))).alias("nodes")).where(F.size("nodes") >= least)
    return held.select(F.concat("begun", F.array("last")).alias("targets"), "nodes")


def _grown_holders(edges: DataFrame, k: int, least: int) -> DataFrame:
    """As _holders(), the sets grown with pruning."""
    sets = grow(turned(edges), k, least).select(F.col("fans").alias("targets"))
    met = sets.select("targets", F.explode("targets").alias("dst")).join(edges, "dst").groupBy("targets", "src").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == k)
    return met.groupBy("targets").agg(F.array_sort(F.collect_list("src")).alias("nodes"))


def diff_core_sets(a: DataFrame, b: DataFrame, i: int, j: int) -> DataFrame:
    """(missing, extra): how many cores C(i, j) of the graph a are not in b, and of b not in a; none is written out.

    A core of a set of targets is a choice of the nodes that hold it: of n in a and m in both, C(n, i) - C(m, i) are in a alone.
    """
    by_fans, _ = _side(b, i, j)
    a, b, size, other = (a, b, j, i) if by_fans else (turned(a), turned(b), i, j)
    lists = lambda e, name: e.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias(name))
    both = staged(lists(a, "in_a").join(lists(b, "in_b"), "src", "full_outer").groupBy("in_a", "in_b").agg(F.count(F.lit(1)).alias("w")))
    none = F.array().cast(both.schema["in_a"].dataType.simpleString())
    both = both.select(F.coalesce("in_a", none).alias("in_a"), F.coalesce("in_b", none).alias("in_b"), "w")
    of_a = exploded_subsets(both, "in_a", size, "targets").select("targets", F.col("w").alias("a"), F.lit(0).cast("long").alias("b"), F.when(F.size(F.array_except("targets", "in_b")) == 0, F.col("w")).otherwise(0).alias("both"))
    of_b = exploded_subsets(both, "in_b", size, "targets").select("targets", F.lit(0).cast("long").alias("a"), F.col("w").alias("b"), F.lit(0).cast("long").alias("both"))
    sets = of_a.unionByName(of_b).groupBy("targets").agg(*[F.sum(c).alias(c) for c in ("a", "b", "both")])
    only = lambda c: F.coalesce(F.sum(binomial(F.col(c), other) - binomial(F.col("both"), other)), F.lit(0)).cast("long")
    return sets.agg(only("a").alias("missing"), only("b").alias("extra"))


def written_out(marked: DataFrame, groups: DataFrame, size: int) -> DataFrame:
    """(set, targets): the sets of `size` nodes that all link to a group's targets, one barely qualifying node among them at least.

    A set is grown from its smallest barely qualifying node by larger ones of that kind and by others in order, so it comes once.
    """
    exact = marked.where("exact").select("src").distinct().withColumn("exact", F.lit(True))
    free = staged(members(marked.select("src", "dst"), groups).join(exact, "src", "left").select("key", "src", F.coalesce("exact", F.lit(False)).alias("exact")))
    more = free.select("key", F.col("src").alias("new"), F.col("exact").alias("new_exact"))
    sets = free.where("exact").select("key", F.col("src").alias("least"), F.array().cast(f"array<{marked.schema['src'].dataType.simpleString()}>").alias("others"))
    for k in range(size - 1):
        fits = (F.col("new") != F.col("least")) & (~F.col("new_exact") | (F.col("new") > F.col("least")))
        if k:
            fits = fits & (F.col("new") > F.element_at("others", -1))
        sets = sets.join(more, "key").where(fits).select("key", "least", F.concat("others", F.array("new")).alias("others"))
    return sets.join(groups.select("key", "targets"), "key").select(F.array_sort(F.concat("others", F.array("least"))).alias("set"), "targets")


def core_id(fans: str = "fans", centers: str = "centers"):
    return F.md5(F.concat(F.concat_ws(",", F.col(fans).cast("array<string>")), F.lit(">"), F.concat_ws(",", F.col(centers).cast("array<string>"))))


@dataclass
class Enumeration:
    """Groups of generated cores, the number of cores of the residual graph, a trace of all rounds, and, if asked for, the cores."""

    groups: DataFrame
    residual: DataFrame
    residual_cores: int
    trace: DataFrame
    cores: DataFrame | None = None

    def total(self) -> int:
        generated = self.groups.agg(F.sum("n_cores")).first()[0]
        return int(generated or 0) + self.residual_cores


def enumerate_cores(edges: DataFrame, i: int, j: int, generate: bool = True, chunks: int = 1, max_rounds: int = 100, emit: str = "groups") -> Enumeration:
    """Elimination and generation, fans then centres, until a round changes nothing; then the residual graph by growth.

    generate=False eliminates only. The sub-phases of a round follow one another, so no core is counted twice.
    A group (key, targets) stands for all cores of its targets with one of its n_exact barely qualifying nodes among n_free;
    emit='cores' writes them out as cores(fans, centers), with those of the residual graph.
    """
    spark = edges.sparkSession
    edges = staged(edges.select("src", "dst"))
    groups: DataFrame | None = None
    cores: DataFrame | None = None
    trace, size = [], edges.count()
    for r in range(1, max_rounds + 1):
        before = size
        for side, need, other in (("fans", j, i), ("centers", i, j)):
            marked = staged(by_degree(edges if side == "fans" else turned(edges), need))
            start = size
            candidates = outputs = 0
            if generate and not marked.where("exact").isEmpty():
                found = staged(verify_candidates(marked.select("src", "dst"), candidates_of(marked.where("exact")), other, chunks))
                candidates, outputs = found.agg(F.count(F.lit(1)), F.coalesce(F.sum("n_cores"), F.lit(0))).first()
                rows = found.where("n_cores > 0").select(F.lit(r).alias("round"), F.lit(side).alias("side"), F.lit(need).alias("n_fixed"), "key", F.col("targets").cast("array<string>").alias("targets"), "n_free", "n_exact", "n_cores")
                groups = rows if groups is None else groups.unionByName(rows)
                if emit == "cores" and outputs:
                    sets = written_out(marked, found.where("n_cores > 0").select("key", "targets"), other)
                    some = sets.select(F.col("set" if side == "fans" else "targets").alias("fans"), F.col("targets" if side == "fans" else "set").alias("centers"))
                    cores = some if cores is None else cores.unionByName(some)
                marked = marked.where("NOT exact")
            left = marked.select("src", "dst")
            edges = left if side == "fans" else turned(left)
            size = left.count()
            trace.append((r, side, start, size, int(candidates), int(outputs)))
        if size in (0, before):
            break
    groups = spark.createDataFrame([], GROUP_SCHEMA) if groups is None else groups
    left = int(enumerate_residual(edges, i, j, pruned=True).first()[0]) if size else 0
    if emit == "cores" and (left or cores is None):
        rest = list_cores(edges, i, j, pruned=True)
        cores = rest if cores is None else cores.unionByName(rest)
    return Enumeration(groups, edges, left, spark.createDataFrame(trace, "round int, side string, edges_before long, edges_after long, candidates long, outputs long"), cores)


def count_core_grid(edges: DataFrame, fans: range, centers: range, min_degree: int | None = 4) -> DataFrame:
    """(i, j, n, pruned_biased): the number of cores for each i and j; the sets of the cheaper side, of one size each, serve all sizes of the other.

    Pruning to min_degree first takes cores of fewer fans or centres along, which the flag shows.
    """
    from corekb.operators.pruning import prune_min_degree

    spark = edges.sparkSession
    kept = edges if min_degree is None else prune_min_degree(edges, min_degree)
    kept = eliminate(kept, min(fans), min(centers), min_gain=TAIL).edges
    by_fans = sum(_sets_of(kept, "src", j) for j in centers) <= sum(_sets_of(kept, "dst", i) for i in fans)
    sizes, others = (centers, fans) if by_fans else (fans, centers)
    kept = kept if by_fans else turned(kept)
    few = sum(_sets_of(kept, "src", k) for k in sizes) <= SETS_PER_EDGE * max(kept.count(), LEAST_EDGES)
    every = None
    for k in sizes:
        sets = held_sets(kept, k, min(others)) if few else grow(turned(kept), k, min(others)).select(F.col("n_common").alias("n"))
        part = sets.groupBy("n").agg(F.count(F.lit(1)).alias("sets")).select(F.lit(k).alias("k"), "n", "sets")
        every = part if every is None else every.unionByName(part)
    total = {}
    for k, n, sets in every.collect():
        for m in others:
            total[k, m] = total.get((k, m), 0) + comb(n, m) * sets
    cell = lambda i, j: total.get((j, i) if by_fans else (i, j), 0)
    rows = [(i, j, str(cell(i, j)), min_degree is not None and min(i, j) < min_degree) for i in fans for j in centers]
    return spark.createDataFrame(rows, "i int, j int, n string, pruned_biased boolean").withColumn("n", F.col("n").cast("decimal(38,0)"))


def common_fans(edges: DataFrame, least: int, most: int | None = None) -> list[tuple[int, int, int]]:
    """(j, n, sets): how many sets of j centres have exactly n fans in common, n >= least, for j = 2 .. most (None: to the end).

    One growth serves all j and, by binomials of n, all i; it ends where no set is left. Equal lists of fans are one list of a weight.
    A set that a single list holds stands for all its longer ones: they are counted by the number of centres still to come
    in that list, and only sets of two lists or more grow on. A few numbers per j reach the driver.
    """
    lists = staged(link_lists(prune_centers(edges, least)))
    kind = lists.schema["targets"].dataType.simpleString()
    sets, found, j = lists.select(F.array().cast(kind).alias("centers"), F.col("targets").alias("rest"), F.col("n").alias("w")), {}, 0
    alike = Window.partitionBy("centers")
    while most is None or j < most:
        j += 1
        longer = sets.select("centers", "rest", "w", F.posexplode("rest").alias("at", "new"))
        longer = longer.select(F.concat("centers", F.array("new")).alias("centers"), F.slice("rest", F.col("at") + 2, F.size("rest")).alias("rest"), "w")
        counted = longer.select("*", F.sum("w").over(alike).alias("n"), F.count(F.lit(1)).over(alike).alias("lists"))
        sets = staged(counted.where(F.col("n") >= least))
        here = sets.groupBy("n", "lists", F.when(F.col("lists") == 1, F.size("rest")).alias("more")).count().collect()
        if not here:
            break
        for n, held, more, rows in here:
            # A set stands in a row for each list.
            for longer_by in range((more or 0) + 1 if held == 1 else 1):
                if j + longer_by >= 2 and (most is None or j + longer_by <= most):
                    found[j + longer_by, n] = found.get((j + longer_by, n), 0) + comb(more or 0, longer_by) * (rows // held)
        sets = sets.where(F.col("lists") > 1).select("centers", "rest", "w")
    return [(size, n, sets) for (size, n), sets in sorted(found.items())]


def count_whole_grid(edges: DataFrame, fans: range, centers: range, min_degree: int | None = None) -> DataFrame:
    """As count_core_grid, grown over centres, for grids whose fan sets are too many to be grown."""
    from corekb.operators.pruning import prune_min_degree

    kept = edges if min_degree is None else prune_min_degree(edges, min_degree)
    found = common_fans(kept, min(fans), max(centers))
    rows = [(i, j, str(sum(comb(n, i) * sets for size, n, sets in found if size == j)), min_degree is not None and min(i, j) < min_degree) for i in fans for j in centers]
    return edges.sparkSession.createDataFrame(rows, "i int, j int, n string, pruned_biased boolean").withColumn("n", F.col("n").cast("decimal(38,0)"))


def count_dense(edges: DataFrame, min_nodes: int = 6) -> DataFrame:
    """(min_nodes, n): all cores of at least so many nodes, with two fans and two centres or more; n as digits, since it may pass 38 of them."""
    total = sum((2**n - sum(comb(n, i) for i in range(max(2, min_nodes - j)))) * sets for j, n, sets in common_fans(edges, 2))
    return edges.sparkSession.createDataFrame([(min_nodes, str(total))], "min_nodes int, n string")


def most_cited_together(edges: DataFrame) -> list:
    """The two targets that the most nodes link to both; ties by the smaller pair. Pairs are made per node, of its own links."""
    a, b = edges.alias("a"), edges.alias("b")
    pairs = a.join(b, (F.col("a.src") == F.col("b.src")) & (F.col("a.dst") < F.col("b.dst"))).groupBy(F.col("a.dst").alias("x"), F.col("b.dst").alias("y")).agg(F.count(F.lit(1)).alias("n"))
    top = pairs.orderBy(F.col("n").desc(), "x", "y").limit(1).collect()
    return [top[0]["x"], top[0]["y"]] if top else []


def citing_all(edges: DataFrame, targets: list) -> DataFrame:
    """Nodes that link to all the given targets."""
    met = edges.where(F.col("dst").isin(targets)).groupBy("src").agg(F.count_distinct("dst").alias("n"))
    return met.where(F.col("n") == len(set(targets))).select(F.col("src").alias("node"))


def co_cited(edges: DataFrame, targets: list) -> DataFrame:
    """(dst, n): what the nodes that link to all targets link to, and how many of them do."""
    return edges.join(citing_all(edges, targets).withColumnRenamed("node", "src"), "src", "left_semi").groupBy("dst").agg(F.count(F.lit(1)).alias("n"))
