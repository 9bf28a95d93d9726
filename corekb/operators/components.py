"""Connected components of an undirected graph by least labels with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corekb.scratch import staged


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the least node of each component, for all nodes of `edges(a, b)`.

    Each round takes the least label among neighbours and then the label of that label; labels meet in a
    minimum before the shuffle, so hubs cost no more than their degree. Self links give single nodes.
    """
    both = staged(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).distinct())
    labels = staged(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("component")))
    while True:
        near = both.join(labels.select(F.col("node").alias("b"), "component"), "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("near"))
        met = labels.join(near, "node").select("node", "component", F.least("component", "near").alias("least"))
        up = labels.select(F.col("node").alias("least"), F.col("component").alias("above"))
        jumped = staged(met.join(up, "least").select("node", F.least("least", "above").alias("component"), (F.least("least", "above") != F.col("component")).alias("moved")))
        labels = jumped.select("node", "component")
        if jumped.where("moved").isEmpty():
            return labels
