"""Elimination: necessary conditions of cores C(i, j) and cliques, applied until nothing changes.

i is the number of fans of a core, so the least in-degree of a centre; j the number of centres, so the least out-degree of
a fan. Edges are pruned by role: a page that fails as a centre may stay a fan.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corekb.scratch import staged


def _at_least(edges: DataFrame, key: str, least: int) -> DataFrame:
    keep = edges.groupBy(key).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least).select(key)
    return edges.join(keep, key, "left_semi").select("src", "dst")


def prune_fans(edges: DataFrame, j: int) -> DataFrame:
    """Edges out of nodes with at least j targets."""
    return _at_least(edges, "src", j)


def prune_centers(edges: DataFrame, i: int) -> DataFrame:
    """Edges into nodes with at least i sources."""
    return _at_least(edges, "dst", i)


def reciprocal(edges: DataFrame) -> DataFrame:
    """Edges whose reverse is there too."""
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return edges.where("src <> dst").join(back, ["src", "dst"], "left_semi")


def prune_clique(edges: DataFrame, k: int, reciprocal_first: bool = False) -> DataFrame:
    """Edges between nodes with at least k-1 targets and k-1 sources, without self links."""
    edges = reciprocal(edges) if reciprocal_first else edges.where("src <> dst")
    outs = edges.groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= k - 1).select("node")
    ins = edges.groupBy(F.col("dst").alias("node")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= k - 1).select("node")
    both = outs.join(ins, "node", "left_semi")
    return edges.join(both.withColumnRenamed("node", "src"), "src", "left_semi").join(both.withColumnRenamed("node", "dst"), "dst", "left_semi").select("src", "dst")


def prune_where(edges: DataFrame, attributes: DataFrame, predicate: Column | str, side: str, at_least: int) -> DataFrame:
    """Edges whose node on `side` has at_least partners that fulfil `predicate` over attributes(node, ...)."""
    other = "src" if side == "dst" else "dst"
    partners = attributes.where(predicate).select(F.col("node").alias(other))
    keep = edges.join(partners, other, "left_semi").groupBy(side).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= at_least).select(side)
    return edges.join(keep, side, "left_semi").select("src", "dst")


def prune_min_degree(edges: DataFrame, degree: int = 4, kind: str = "role") -> DataFrame:
    """Edges left when nodes under `degree` go again and again; kind: as fan and as centre, or of all links of a node."""
    if kind == "role":
        return eliminate(edges, degree, degree).edges
    while True:
        before = edges.count()
        ends = edges.select(F.col("src").alias("node")).union(edges.select("dst"))
        keep = ends.groupBy("node").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= degree).select("node")
        edges = staged(edges.join(keep.withColumnRenamed("node", "src"), "src", "left_semi").join(keep.withColumnRenamed("node", "dst"), "dst", "left_semi").select("src", "dst"))
        if edges.count() == before:
            return edges


@dataclass
class Elimination:
    """What is left, how it ended (empty, fixpoint, tailoff, rounds) and the edge counts by round."""

    edges: DataFrame
    outcome: str
    counts: list[int] = field(default_factory=list)

    def trace(self) -> DataFrame:
        rows = [(k + 1, a, b) for k, (a, b) in enumerate(zip(self.counts[:-1], self.counts[1:], strict=True))]
        return self.edges.sparkSession.createDataFrame(rows, "round int, edges_before long, edges_after long")


def sweep(edges: DataFrame, i: int, j: int, simultaneous: bool = False) -> DataFrame:
    """One round: out filter, then in filter on what is left, or both on the same graph."""
    if simultaneous:
        kept = prune_fans(edges, j)
        return kept.join(prune_centers(edges, i).select("dst").distinct(), "dst", "left_semi").select("src", "dst")
    return prune_centers(prune_fans(edges, j), i)


def eliminate(edges: DataFrame, i: int, j: int, max_rounds: int | None = None, min_gain: float = 0.0, simultaneous: bool = False) -> Elimination:
    """Rounds until nothing is left, nothing changes, or a round removes at most the share `min_gain`.

    Each round's survivors are written and the next reads them, as narrow two-column tables; a round is one
    job and one count from file footers.
    """
    edges = staged(edges.select("src", "dst"))
    counts, rounds = [edges.count()], 0
    while True:
        if max_rounds is not None and rounds >= max_rounds:
            return Elimination(edges, "rounds", counts)
        edges = staged(sweep(edges, i, j, simultaneous))
        rounds += 1
        counts.append(edges.count())
        gone = counts[-2] - counts[-1]
        if counts[-1] == 0:
            return Elimination(edges, "empty", counts)
        if gone == 0:
            return Elimination(edges, "fixpoint", counts)
        if min_gain and gone <= min_gain * counts[-2]:
            return Elimination(edges, "tailoff", counts)
