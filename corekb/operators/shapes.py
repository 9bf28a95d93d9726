"""Other signatures: cliques, stars with two-way spokes, two-way paths, hierarchies, and shapes of the user's own."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corekb.operators.pruning import prune_clique, reciprocal
from corekb.scratch import staged


def generate_cliques(edges: DataFrame, k: int) -> DataFrame:
    """(members): the k-cliques that hold a node with exactly k-1 targets or sources.

    Such a node and its neighbours are one set of k nodes; all its k(k-1) ordered pairs are looked up.
    """
    edges = edges.where("src <> dst")
    sides = edges.union(edges.select("dst", "src"))
    sets = None
    for side in (edges, edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))):
        exact = side.groupBy("src").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == k - 1).select("src")
        own = side.join(exact, "src", "left_semi").groupBy("src").agg(F.collect_list("dst").alias("near"))
        part = own.select(F.array_sort(F.concat("near", F.array("src"))).alias("members"))
        sets = part if sets is None else sets.union(part)
    del sides
    pairs = sets.distinct().select("members", F.explode("members").alias("src")).select("members", "src", F.explode("members").alias("dst")).where("src <> dst")
    met = pairs.join(edges, ["src", "dst"], "left_semi").groupBy("members").agg(F.count(F.lit(1)).alias("n"))
    return met.where(F.col("n") == k * (k - 1)).select("members")


def grow_cliques(edges: DataFrame, k: int) -> DataFrame:
    """(members) of all k-cliques: two-way pairs grown by larger nodes that are linked with every member."""
    pairs = staged(reciprocal(edges).where("src < dst"))
    sets = pairs.select(F.array("src", "dst").alias("members"))
    for size in range(3, k + 1):
        # A larger neighbour of the last member that is a neighbour of all others too.
        longer = sets.withColumn("src", F.element_at("members", -1)).join(pairs, "src").select("members", F.col("dst").alias("new"))
        checked = longer.select("members", "new", F.explode(F.slice("members", 1, size - 2)).alias("src")).join(pairs.withColumnRenamed("dst", "new"), ["src", "new"], "left_semi")
        met = checked.groupBy("members", "new").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == size - 2)
        sets = met.select(F.concat("members", F.array("new")).alias("members"))
        if size < k:
            sets = staged(sets)
    return sets


def enumerate_cliques(edges: DataFrame, k: int, max_rounds: int = 20) -> DataFrame:
    """(members) of all k-cliques: prune, generate from barely qualifying nodes and drop them, then grow the rest."""
    edges = staged(edges.where("src <> dst").select("src", "dst"))
    found, size = None, edges.count()
    for _ in range(max_rounds):
        edges = staged(prune_clique(edges, k))
        part = staged(generate_cliques(edges, k))
        found = part if found is None else found.union(part)
        outs = edges.groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == k - 1)
        ins = edges.groupBy(F.col("dst").alias("node")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == k - 1)
        gone = outs.select("node").union(ins.select("node")).distinct()
        edges = staged(edges.join(gone.withColumnRenamed("node", "src"), "src", "left_anti").join(gone.withColumnRenamed("node", "dst"), "dst", "left_anti").select("src", "dst"))
        now = edges.count()
        if now in (0, size):
            break
        size = now
    return found.union(grow_cliques(edges, k)) if edges.count() else found


def enumerate_stars(edges: DataFrame, min_spokes: int) -> DataFrame:
    """(center, n_spokes) of nodes with at least so many two-way links."""
    return reciprocal(edges).groupBy(F.col("src").alias("center")).agg(F.count(F.lit(1)).alias("n_spokes")).where(F.col("n_spokes") >= min_spokes)


def enumerate_chains(edges: DataFrame, length: int) -> DataFrame:
    """(nodes) of all simple two-way paths of `length` nodes, each once, from its smaller end."""
    both = staged(reciprocal(edges))
    paths = both.select(F.array("src", "dst").alias("nodes"))
    for _ in range(length - 2):
        paths = paths.withColumn("src", F.element_at("nodes", -1)).join(both, "src").where(~F.array_contains("nodes", F.col("dst"))).select(F.concat("nodes", F.array("dst")).alias("nodes"))
    return paths.where(F.element_at("nodes", 1) < F.element_at("nodes", -1))


def enumerate_trees(edges: DataFrame, branching: int, depth: int) -> DataFrame:
    """(root, n_children): nodes with at least `branching` children that are such roots of one level less."""
    level = None
    for d in range(depth):
        below = edges if d == 0 else edges.join(level.select(F.col("root").alias("dst")), "dst", "left_semi")
        level = below.groupBy(F.col("src").alias("root")).agg(F.count(F.lit(1)).alias("n_children")).where(F.col("n_children") >= branching)
    return level


@dataclass
class ShapeSpec:
    """A signature by its own filters: each eliminator prunes edges, each generator returns (instances, edges left)."""

    eliminate: list[Callable[[DataFrame], DataFrame]]
    generate: list[Callable[[DataFrame], tuple[DataFrame, DataFrame]]] = field(default_factory=list)
    residual: Callable[[DataFrame], DataFrame] | None = None


def run_shape(edges: DataFrame, spec: ShapeSpec, max_rounds: int = 50) -> tuple[DataFrame | None, DataFrame]:
    """(instances, residual edges): the filters of a spec in rounds until a round changes nothing."""
    edges, found = staged(edges), None
    size = edges.count()
    for _ in range(max_rounds):
        for f in spec.eliminate:
            edges = staged(f(edges))
        for g in spec.generate:
            some, left = g(edges)
            found = staged(some) if found is None else found.unionByName(staged(some))
            edges = staged(left)
        now = edges.count()
        if now in (0, size):
            break
        size = now
    if spec.residual is not None:
        rest = spec.residual(edges)
        found = rest if found is None else found.unionByName(rest)
    return found, edges


def with_text(cores: DataFrame, texts: DataFrame, pattern: str) -> DataFrame:
    """Cores one of whose fans has a text that matches; cores(fans, ...), texts(node, text)."""
    hits = texts.where(F.col("text").rlike(pattern)).select(F.col("node").alias("fan"))
    keyed = cores.withColumn("core_key", F.md5(F.to_json(F.struct(*cores.columns))))
    met = keyed.select("core_key", F.explode("fans").alias("fan")).join(hits, "fan", "left_semi").select("core_key").distinct()
    return keyed.join(met, "core_key", "left_semi").drop("core_key")
