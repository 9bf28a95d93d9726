"""Measurements of a graph: degree distributions, fits, core counts, snapshots."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def degrees(edges: DataFrame) -> DataFrame:
    """(node, in_deg, out_deg) of all nodes."""
    outs = edges.groupBy(F.col("src").cast("string").alias("node")).agg(F.count(F.lit(1)).alias("out_deg"))
    ins = edges.groupBy(F.col("dst").cast("string").alias("node")).agg(F.count(F.lit(1)).alias("in_deg"))
    return ins.join(outs, "node", "full_outer").select("node", F.coalesce("in_deg", F.lit(0)).alias("in_deg"), F.coalesce("out_deg", F.lit(0)).alias("out_deg"))


def degree_hist(edges: DataFrame, side: str, include_zero: bool = False) -> DataFrame:
    """(degree, pages); side: in or out. include_zero counts the nodes that are only on the other side."""
    key = "dst" if side == "in" else "src"
    hist = edges.groupBy(key).agg(F.count(F.lit(1)).alias("degree")).groupBy("degree").agg(F.count(F.lit(1)).alias("pages"))
    if not include_zero:
        return hist
    return degrees(edges).groupBy(F.col(f"{side}_deg").alias("degree")).agg(F.count(F.lit(1)).alias("pages"))


def mean_degree(edges: DataFrame) -> DataFrame:
    """(edges, fans, centers, mean_out, mean_in); both sides add up to the same number of edges."""
    return edges.agg(F.count(F.lit(1)).alias("edges"), F.count_distinct("src").alias("fans"), F.count_distinct("dst").alias("centers")).withColumn("mean_out", F.round(F.col("edges") / F.col("fans"), 6)).withColumn("mean_in", F.round(F.col("edges") / F.col("centers"), 6))


def tail_count(hist: DataFrame, at: int) -> DataFrame:
    """(at, pages): nodes of at least that degree."""
    return hist.where(F.col("degree") >= at).agg(F.coalesce(F.sum("pages"), F.lit(0)).alias("pages")).select(F.lit(at).alias("at"), "pages")


def ccdf(hist: DataFrame) -> DataFrame:
    """(degree, pages, at_least): nodes of that degree or more. The histogram has a row per distinct degree."""
    return hist.withColumn("at_least", F.sum("pages").over(Window.orderBy(F.col("degree").desc())))


def _fit(points: DataFrame, x: str, y: str, metric: str, method: str, x_log: bool = True) -> DataFrame:
    x_of = F.log(x) if x_log else F.col(x).cast("double")
    ln_y = F.log(F.col(y).cast("double"))
    return points.agg(F.round(-F.regr_slope(ln_y, x_of), 6).alias("exponent"), F.round(F.regr_intercept(ln_y, x_of), 6).alias("intercept"), F.round(F.regr_r2(ln_y, x_of), 6).alias("r2"), F.count(F.lit(1)).alias("n_points")).select(F.lit(metric).alias("metric"), F.lit(method).alias("method"), "exponent", "intercept", "r2", "n_points")


def fit_power(hist: DataFrame, metric: str = "degree", method: str = "ls", min_x: int = 1, bins: str | None = None) -> DataFrame:
    """Exponent of a power law in (degree, pages): ls on log-log counts, ccdf on tail counts, or mle (discrete, by the
    half-shifted logarithm). bins='log2' averages counts over powers of two first."""
    points = hist.where((F.col("degree") >= min_x) & (F.col("degree") > 0) & (F.col("pages") > 0))
    if method == "mle":
        return points.agg(F.round(1 + F.sum("pages") / F.sum(F.col("pages") * F.log(F.col("degree") / F.lit(min_x - 0.5))), 6).alias("exponent"), F.count(F.lit(1)).alias("n_points")).select(F.lit(metric).alias("metric"), F.lit(method).alias("method"), "exponent", F.lit(None).cast("double").alias("intercept"), F.lit(None).cast("double").alias("r2"), "n_points")
    if method == "ccdf":
        return _fit(ccdf(points), "degree", "at_least", metric, method)
    if bins == "log2":
        cell = F.floor(F.log2("degree"))
        cells = points.withColumn("cell", cell).groupBy("cell").agg((F.sum("pages") / F.pow(F.lit(2.0), F.max("cell"))).alias("pages"))
        points = cells.withColumn("degree", F.pow(F.lit(2.0), F.col("cell") + 0.5))
    return _fit(points, "degree", "pages", metric, method)


def fit_grid(grid: DataFrame, fixed: str, value: int, shape: str) -> DataFrame:
    """Fit of core counts along the other axis of a grid(i, j, n): shape power or exponential."""
    axis = "j" if fixed == "i" else "i"
    points = grid.where((F.col(fixed) == value) & (F.col("n") > 0)).withColumn("n", F.col("n").cast("double"))
    return _fit(points, axis, "n", f"cores_{fixed}{value}", shape, x_log=shape == "power")


def dense_core_count(grid: DataFrame, min_nodes: int = 6) -> DataFrame:
    """(min_nodes, n): cores of a grid with at least so many nodes on both sides together."""
    return grid.where(F.col("i") + F.col("j") >= min_nodes).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("decimal(38,0)").alias("n")).select(F.lit(min_nodes).alias("min_nodes"), "n")


def compare_snapshots(before: DataFrame, after: DataFrame) -> DataFrame:
    """(state, edges): born, died, kept."""
    a, b = before.withColumn("was", F.lit(1)), after.withColumn("now", F.lit(1))
    state = F.when(F.col("was").isNull(), "born").when(F.col("now").isNull(), "died").otherwise("kept")
    return a.join(b, ["src", "dst"], "full_outer").groupBy(state.alias("state")).agg(F.count(F.lit(1)).alias("edges"))


def role_shares(edges: DataFrame, need: int) -> DataFrame:
    """(role, nodes, under, share): nodes of a role and those with at most `need` links, which one round of elimination and generation takes."""
    parts = [degree_hist(edges, side).agg(F.sum("pages").alias("nodes"), F.coalesce(F.sum(F.when(F.col("degree") <= need, F.col("pages"))), F.lit(0)).alias("under")).select(F.lit(side).alias("role"), "nodes", "under") for side in ("in", "out")]
    return parts[0].unionByName(parts[1]).withColumn("share", F.round(F.col("under") / F.col("nodes"), 6))
