"""Link-copying graph models, with draws that depend on seed and position alone.

A step of these models looks at an earlier one, which looks sequential. With hashed draws each step only
points to the step it copies, and pointers are followed by doubling: after r rounds each has been followed 2**r
times, so a graph of n steps takes about log2 of the longest walk, itself about log n.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from corekb.functions.exprs import below, binomial, draw
from corekb.scratch import staged


def resolve_pointers(pointers: DataFrame) -> DataFrame:
    """(t, ptr) with every ptr followed to its end; an end points to itself. Walks that have ended leave the join."""
    pointers = staged(pointers)
    done, open_ = pointers.where("t = ptr"), pointers.where("t <> ptr")
    while not open_.isEmpty():
        onward = done.select("t", "ptr", F.lit(True).alias("at_end")).union(open_.select("t", "ptr", F.lit(False)))
        onward = onward.select(F.col("t").alias("ptr"), F.col("ptr").alias("next"), "at_end")
        stepped = staged(open_.join(onward, "ptr").select("t", F.col("next").alias("ptr"), "at_end"))
        done = done.union(stepped.where("at_end").select("t", "ptr"))
        open_ = stepped.where("NOT at_end").select("t", "ptr")
    return done


def _coin(spark: SparkSession, n: int, share: float, seed: int, side: str) -> DataFrame:
    """(t, ptr): step t makes its own end with probability `share`, else takes that of a uniform earlier step."""
    t = F.col("t")
    own = (draw(seed, f"{side}-coin", t) < below(share)) | (t == 1)
    return spark.range(1, n + 1).select(F.col("id").alias("t")).select("t", F.when(own, t).otherwise(F.lit(1) + F.pmod(draw(seed, f"{side}-pick", t), F.greatest(t - 1, F.lit(1)))).alias("ptr"))


def alpha_graph(spark: SparkSession, n: int, alpha: float, seed: int = 42) -> DataFrame:
    """(t, src, dst): at step t node t comes with one link, to itself with probability alpha, else to the target of an earlier link."""
    return resolve_pointers(_coin(spark, n, alpha, seed, "dst")).select("t", F.col("t").alias("src"), F.col("ptr").alias("dst"))


def alpha_beta_graph(spark: SparkSession, n: int, alpha: float, beta: float, seed: int = 42) -> DataFrame:
    """(t, src, dst): both ends by coins of their own; tails copies that end of an earlier link, another for each end."""
    dst = resolve_pointers(_coin(spark, n, alpha, seed, "dst")).withColumnRenamed("ptr", "dst")
    src = resolve_pointers(_coin(spark, n, beta, seed, "src")).withColumnRenamed("ptr", "src")
    return src.join(dst, "t").select("t", "src", "dst")


def copying_graph(spark: SparkSession, n: int, k: int, beta: float, seed: int = 42, coin: str = "batch") -> DataFrame:
    """(src, slot, dst): node v comes with k links. With probability beta they go to uniform earlier nodes, else they are
    those of one uniform earlier node; coin='link' decides for each link. Nodes 0 .. k link to all before them in turn.
    """
    v, slot = F.col("v"), F.col("slot")
    base = spark.range(n).select(F.col("id").alias("v")).select("v", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("slot"))
    key = (v, slot) if coin == "link" else (v,)
    uniform = (draw(seed, "coin", *key) < below(beta)) | (v <= k)
    earlier = F.pmod(draw(seed, "copy", v), F.greatest(v, F.lit(1)))
    t = v * k + slot
    pointers = base.select(t.alias("t"), F.when(uniform, t).otherwise(earlier * k + slot).alias("ptr"))
    ends = resolve_pointers(pointers)
    own, its = F.floor(F.col("ptr") / k), F.pmod(F.col("ptr"), F.lit(k))
    target = F.when(own <= k, F.pmod(its, F.greatest(own, F.lit(1)))).otherwise(F.pmod(draw(seed, "uniform", own, its), own))
    return ends.select(F.floor(F.col("t") / k).alias("src"), F.pmod(F.col("t"), F.lit(k)).alias("slot"), target.alias("dst"))


def copying_once(edges: DataFrame, takers: DataFrame, k: int, seed: int = 42, chain_limit: int = 8) -> DataFrame:
    """(src, slot, dst): k links for each of takers(src), copied from nodes drawn among those with links.

    More links than asked for: a random subset. Fewer: they are all taken and the next drawn node gives the
    rest, for at most chain_limit nodes; what is then missing goes to uniform nodes with links.
    """
    nodes = edges.select(F.col("src").alias("node")).distinct()
    numbered = nodes.withColumn("rank", F.row_number().over(_by("node")) - 1)
    n = nodes.count()
    tries = takers.select("src", F.explode(F.sequence(F.lit(0), F.lit(chain_limit - 1))).alias("hop"))
    asked = tries.withColumn("rank", F.pmod(draw(seed, "chain", F.col("src"), F.col("hop")), F.lit(max(n, 1)))).join(numbered, "rank")
    offers = asked.select("src", "hop", F.col("node").alias("from")).join(edges.select(F.col("src").alias("from"), "dst"), "from")
    once = offers.groupBy("src", "dst").agg(F.min("hop").alias("hop"))
    order = _by("hop", draw(seed, "subset", F.col("src"), F.col("dst")), "dst", of=["src"])
    taken = once.withColumn("slot", F.row_number().over(order) - 1).where(F.col("slot") < k).select("src", "slot", "dst")
    have = taken.groupBy("src").agg(F.count(F.lit(1)).alias("have"))
    lacking = takers.join(have, "src", "left").select("src", F.coalesce("have", F.lit(0)).alias("have")).where(F.col("have") < k)
    rest = lacking.select("src", F.explode(F.sequence(F.col("have"), F.lit(k - 1))).alias("slot")).withColumn("rank", F.pmod(draw(seed, "fill", F.col("src"), F.col("slot")), F.lit(max(n, 1))))
    return taken.unionByName(rest.join(numbered, "rank").select("src", "slot", F.col("node").alias("dst")))


def _by(*keys, of: list | None = None):
    return (Window.partitionBy(*of) if of else Window.partitionBy()).orderBy(*keys)


Rate = Callable[[int], float]


class EvolvingGraph:
    """Four processes as functions of the step: nodes come (cv) and go (dv), links come (ce) and go (de).

    A new node (grow='new') or a node drawn among all takes k links, copied with probability 1 - beta; with ce, in
    steps where that coin falls, a node that is there takes k links more. It starts from the edges `given`, else from k + 1 nodes that all link to each other.

    Steps run in epochs; all draws of an epoch see the graph at its start, so epoch=1 is exact. Each epoch writes nodes and edges.
    """

    def __init__(self, spark: SparkSession, k: int, beta: float, cv: Rate, dv: Rate, de: Rate, grow: str = "new", seed: int = 42, ce: Rate | None = None, given: DataFrame | None = None) -> None:
        self.spark, self.k, self.beta, self.cv, self.dv, self.de, self.grow, self.seed, self.ce = spark, k, beta, cv, dv, de, grow, seed, ce
        self.fresh = k + 1
        if given is not None:
            self.edges = staged(given.select("src", "dst"))
            self.nodes = staged(self.edges.select(F.col("src").alias("node")).union(self.edges.select("dst")).distinct())
            self.fresh = (self.nodes.agg(F.max("node")).first()[0] or 0) + 1
            return
        start = range(k + 1)
        self.nodes = spark.createDataFrame([(v,) for v in start], "node long")
        self.edges = spark.createDataFrame([(a, b) for a in start for b in start if a != b], "src long, dst long")

    def run(self, steps: int, epoch: int = 1) -> DataFrame:
        fresh = self.fresh
        for first in range(0, steps, epoch):
            span = range(first, min(first + epoch, steps))
            coin = lambda what, t: self._u(what, t)
            born = [fresh + n for n, _ in enumerate([t for t in span if coin("cv", t) < self.cv(t)])]
            fresh += len(born)
            n, m = self.nodes.count(), self.edges.count()
            lost = [int(coin("dv-pick", t) * n) for t in span if coin("dv", t) < self.dv(t)]
            cut = [int(coin("de-pick", t) * m) for t in span if coin("de", t) < self.de(t)]
            takers = self.spark.createDataFrame([(v,) for v in born], "src long") if self.grow == "new" else self.nodes.withColumn("rank", F.row_number().over(_by("node")) - 1).where(F.col("rank").isin([int(coin("grow", t) * n) for t in span])).select(F.col("node").alias("src"))
            if self.ce is not None:
                extra = sorted({int(coin("ce-pick", t) * n) for t in span if coin("ce", t) < self.ce(t)})
                there = self.nodes.withColumn("rank", F.row_number().over(_by("node")) - 1).where(F.col("rank").isin(extra)).select(F.col("node").alias("src"))
                takers = takers.union(there).distinct()
            copied = copying_once(self.edges, takers, self.k, self.seed + first)
            numbered = self.nodes.withColumn("rank", F.row_number().over(_by("node")) - 1)
            random = takers.select("src", F.explode(F.sequence(F.lit(0), F.lit(self.k - 1))).alias("slot")).withColumn("rank", F.pmod(draw(self.seed, f"uniform{first}", F.col("src"), F.col("slot")), F.lit(max(n, 1)))).join(numbered, "rank").select("src", "slot", F.col("node").alias("dst"))
            by_coin = draw(self.seed, f"beta{first}", F.col("src")) < below(self.beta)
            links = copied.where(~by_coin).unionByName(random.where(by_coin)).select("src", "dst").where("src <> dst")
            gone = numbered.where(F.col("rank").isin(lost)).select("node")
            kept = self.edges.withColumn("rank", F.row_number().over(_by("src", "dst")) - 1).where(~F.col("rank").isin(cut)).select("src", "dst")
            every = kept.union(links).distinct()
            self.edges = staged(every.join(gone.withColumnRenamed("node", "src"), "src", "left_anti").join(gone.withColumnRenamed("node", "dst"), "dst", "left_anti").select("src", "dst"))
            self.nodes = staged(self.nodes.union(self.spark.createDataFrame([(v,) for v in born], "node long")).join(gone, "node", "left_anti"))
        return self.edges

    def _u(self, what: str, t: int) -> float:
        from hashlib import md5

        return int(md5(f"{self.seed}|{what}|{t}".encode()).hexdigest()[:13], 16) / (1 << 52)


def printed_exponent(share: float) -> float:
    """The exponent that the steady-state argument prints; it is that of the tail (at least i links)."""
    return 1 / (1 - share)


def exact_exponent(share: float) -> float:
    """The exponent of the share of nodes with exactly i links, from the exact recurrence."""
    return 1 + 1 / (1 - share)


def alpha_pmf(spark: SparkSession, alpha: float, imax: int) -> DataFrame:
    """(i, p): steady-state share of nodes with in-degree i in the alpha model: p0 = 1 - alpha, p1 = alpha / (2 - alpha),
    and p(i) = p(i-1) (i-1) / (i + r) with r = 1 / (1 - alpha)."""
    r = 1 / (1 - alpha)
    ratios = spark.range(2, imax + 1).select(F.col("id").cast("int").alias("i"), F.log((F.col("id") - 1) / (F.col("id") + F.lit(r))).alias("ln"))
    run = _by("i").rowsBetween(Window.unboundedPreceding, 0)
    tail = ratios.select("i", F.round(F.exp(F.sum("ln").over(run)) * (alpha / (2 - alpha)), 9).alias("p"))
    head = spark.createDataFrame([(0, round(1 - alpha, 9)), (1, round(alpha / (2 - alpha), 9))], "i int, p double")
    return head.union(tail)


def co_copying(spark: SparkSession, n: int, k: int, beta: float, seed: int = 42) -> DataFrame:
    """(pairs, expected): pairs of nodes of copying_graph() that copy from one and the same node, and how many are expected.

    Two nodes u < v both copy with probability (1 - beta)**2, and v picks the node that u picked with probability 1/v. The nodes up to k copy none.
    """
    v = F.col("v")
    copies = spark.range(k + 1, n).select(F.col("id").alias("v")).where(draw(seed, "coin", v) >= below(beta)).select(F.pmod(draw(seed, "copy", v), v).alias("of"))
    met = copies.groupBy("of").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("pairs"))
    expected = (1 - beta) ** 2 * sum((v - k - 1) / v for v in range(k + 1, n))
    return met.withColumn("expected", F.lit(round(expected, 6)))


def co_copying_of(nodes: DataFrame, k: int, beta: float, seed: int = 42) -> DataFrame:
    """As co_copying(), for given nodes(v), which need not be all numbers up to n. Each distinct node is put in order once, in one window."""
    v = F.col("v")
    later = nodes.where(v > k).select("v").distinct()
    copies = later.where(draw(seed, "coin", v) >= below(beta)).select(F.pmod(draw(seed, "copy", v), v).alias("of"))
    met = copies.groupBy("of").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("pairs"))
    before = later.select("v", (F.row_number().over(_by("v")) - 1).alias("r"))
    expected = before.agg(F.round(F.coalesce((1 - beta) ** 2 * F.sum(F.col("r") / v), F.lit(0.0)), 4).alias("expected"))
    return met.crossJoin(F.broadcast(expected))


def startup_report(edges: DataFrame, i: int, j: int, width: int) -> DataFrame:
    """(epoch, sets, n_cores): cores by the epoch, of `width` nodes, of their newest fan: early nodes have few pages to copy from."""
    from corekb.operators.cores import grow

    sets = grow(edges, i, j).select(F.floor(F.element_at("fans", -1) / width).alias("epoch"), binomial(F.col("n_common"), j).alias("n"))
    return sets.groupBy("epoch").agg(F.count(F.lit(1)).alias("sets"), F.sum("n").cast("decimal(38,0)").alias("n_cores"))


def topic_mixture_graph(spark: SparkSession, n: int, k: int, topics: int, within: float, seed: int = 42) -> DataFrame:
    """(src, dst): k links a node, each with probability `within` to a uniform node of its own topic (its number modulo `topics`), else to any.

    A graph with topics and without copying, to compare core counts with.
    """
    v, slot = F.col("v"), F.col("slot")
    base = spark.range(n).select(F.col("id").alias("v")).select("v", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("slot"))
    own = draw(seed, "topic-coin", v, slot) < below(within)
    pick = draw(seed, "topic-pick", v, slot)
    size = F.floor((F.lit(n - 1) - F.pmod(v, F.lit(topics))) / topics) + 1
    target = F.when(own, F.pmod(v, F.lit(topics)) + topics * F.pmod(pick, size)).otherwise(F.pmod(pick, F.lit(n)))
    return base.select(v.alias("src"), target.cast("long").alias("dst")).where("src <> dst").distinct()


def random_graph(spark: SparkSession, n: int, p: float, seed: int = 42, sources: DataFrame | None = None) -> DataFrame:
    """(src, dst): each of the n(n-1) links independently with probability p.

    Only sources(src) have links, if given. A source with probability p per target has geometric gaps between targets, drawn by hash: the work is that of the links and not of the pairs.
    """
    if p <= 0:
        return spark.createDataFrame([], "src long, dst long")
    most = max(8, math.ceil(n * p + 12 * math.sqrt(n * p) + 12))
    u = (draw(seed, "gap", F.col("src"), F.col("k")) + 0.5) / F.lit(float(1 << 52))
    gap = F.lit(1) if p >= 1 else 1 + F.floor(F.log(u) / F.lit(math.log1p(-p)))
    gaps = (spark.range(n).select(F.col("id").alias("src")) if sources is None else sources).select("src", F.explode(F.sequence(F.lit(0), F.lit(min(most, n)))).alias("k")).withColumn("gap", gap.cast("long"))
    at = gaps.withColumn("dst", F.sum("gap").over(_by("k", of=["src"])) - 1)
    return at.where((F.col("dst") < n) & (F.col("dst") != F.col("src"))).select("src", "dst")


def poisson_pmf(spark: SparkSession, mean: float, imax: int) -> DataFrame:
    """(i, p): degrees of a random graph with this mean."""
    ln_fact = F.sum(F.log(F.greatest(F.col("i"), F.lit(1)))).over(_by("i"))
    return spark.range(imax + 1).select(F.col("id").cast("int").alias("i")).select("i", F.round(F.exp(F.col("i") * math.log(mean) - mean - ln_fact), 9).alias("p"))


def expected_cores(n: float, p: float, i: int, j: int, convention: str = "split36") -> float:
    """log10 of the expected number of C(i, j) in a random graph. unlabelled720: (i+j)! as divisor of n**(i+j), which
    leaves out the ways to split the nodes into sides; split36: i! j!."""
    ways = math.lgamma(i + j + 1) if convention == "unlabelled720" else math.lgamma(i + 1) + math.lgamma(j + 1)
    return ((i + j) * math.log(n) - ways + i * j * math.log(p)) / math.log(10)


def degree_for(target: float, n: float, i: int, j: int, convention: str = "split36") -> float:
    """The mean degree at which a random graph of n nodes expects `target` cores."""
    ways = math.lgamma(i + j + 1) if convention == "unlabelled720" else math.lgamma(i + 1) + math.lgamma(j + 1)
    return n * math.exp((math.log(target) - (i + j) * math.log(n) + ways) / (i * j))


def naive_cost(n: float, i: int, j: int) -> float:
    """log10 of the node tuples that a search without pruning looks at."""
    return (i + j) * math.log10(n)


def naive_cores(edges: DataFrame, i: int, j: int, max_nodes: int = 60) -> DataFrame:
    """(n_cores) by looking at all pairs of i fans and j centres; refuses graphs of more than max_nodes nodes a side."""
    fans, centers = edges.select("src").distinct(), edges.select("dst").distinct()
    if max(fans.count(), centers.count()) > max_nodes:
        raise ValueError("too many nodes for a search without pruning")
    sets = None
    for size, nodes in ((i, fans.select(F.col("src").alias("x"))), (j, centers.select(F.col("dst").alias("x")))):
        groups = nodes.select(F.array("x").alias("s"))
        for _ in range(size - 1):
            groups = groups.crossJoin(nodes).where(F.col("x") > F.element_at("s", -1)).select(F.concat("s", F.array("x")).alias("s"))
        groups = groups.withColumnRenamed("s", f"s{0 if sets is None else 1}")
        sets = groups if sets is None else sets.crossJoin(groups)
    pairs = sets.select("s0", "s1", F.explode("s0").alias("src")).select("s0", "s1", "src", F.explode("s1").alias("dst"))
    return pairs.join(edges, ["src", "dst"], "left_semi").groupBy("s0", "s1").count().where(F.col("count") == i * j).agg(F.count(F.lit(1)).alias("n_cores"))


def model_report(edges: DataFrame) -> DataFrame:
    """(metric, value): what a web-like graph should show: heavy-tailed degrees and dense spots in a sparse graph."""
    from corekb.operators.cores import enumerate_residual
    from corekb.operators.measure import degree_hist, fit_power, mean_degree

    simple = edges.where("src <> dst").select("src", "dst").distinct()
    m = mean_degree(simple).first()
    rows = [("edges", float(m["edges"])), ("mean_out", m["mean_out"]), ("mean_in", m["mean_in"])]
    for side in ("in", "out"):
        rows.append((f"{side}_ccdf_exponent", fit_power(degree_hist(simple, side), method="ccdf").first()["exponent"]))
    rows.append(("cores_3_3", float(enumerate_residual(simple, 3, 3).first()[0])))
    return edges.sparkSession.createDataFrame([(k, float(v) if v is not None else None) for k, v in rows], "metric string, value double")
