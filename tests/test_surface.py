"""Tables, indexes, streams and reports beside the main methods, and the evolving graph against a plain run of its steps."""

from datetime import datetime, timedelta
from hashlib import md5
from itertools import combinations

from pyspark.sql import functions as F

from corekb.functions.exprs import below
from corekb.operators import community as K
from corekb.operators import cores as E
from corekb.operators import models as M
from corekb.operators import pruning as P
from corekb.operators import terms as X
from corekb.plans import inspect as plans
from corekb.sources import graphs as G
from corekb.streaming import streams as T


def graph(spark, pairs):
    return spark.createDataFrame(sorted(set(pairs)), "src long, dst long")


def full(fans, centers):
    return [(a, b) for a in fans for b in centers]


def pairs_of(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def test_interned_graph_has_the_same_cores(spark):
    named = spark.createDataFrame([(f"p{a}", f"http://x/{b}") for a, b in full((1, 2, 3), (7, 8, 9))], "src string, dst string")
    edges, keys = G.intern(named)
    assert G.collided(keys).isEmpty() and keys.count() == 6
    (core,) = E.list_cores(edges, 3, 3).collect()
    back = {r.id: r.key for r in keys.collect()}
    assert sorted(back[x] for x in core.fans) == ["p1", "p2", "p3"]


def test_edge_tables_in_both_orders(spark):
    edges = graph(spark, full(range(20), range(100, 110)))
    names = G.write_edges(edges, "bipartite", 4)
    for name in names:
        assert spark.table(name).count() == 200
    ins = spark.table(names[1]).groupBy("dst").count()
    assert "Exchange" not in plans.physical(ins) and {r["count"] for r in ins.collect()} == {20}


def test_postings_on_disk(spark, tmp_path):
    postings = X.build_index(spark.createDataFrame([("c1", "tea", 3), ("c1", "pot", 2), ("c2", "tea", 1), ("c3", "ox", 9)], "core_id string, term string, freq long"))
    X.write_index(postings, str(tmp_path / "index"), 4)
    found = X.search(X.read_postings(spark, str(tmp_path / "index"), ["tea", "pot"], 4), "Tea pot")
    assert [(r.core_id, r.score, r.matched) for r in found.collect()] == [("c1", 5, 2), ("c2", 1, 1)]


def test_root_set_of_any_shape(spark):
    edges = graph(spark, [(1, 2), (2, 3), (3, 1), (9, 1), (9, 2), (8, 1), (3, 7), (2, 7)])
    members = spark.createDataFrame([("t", 1), ("t", 2), ("t", 3)], "core_id string, node long")
    assert pairs_of(K.shape_root(edges, members), "node") == [(1,), (2,), (3,), (7,), (9,)]


def test_sides_that_overlap(spark):
    edges = graph(spark, [(1, 2), (1, 3), (1, 4), (2, 1), (2, 3), (2, 4)])
    waived = E.list_cores(edges, 2, 2, waive_self=True)
    assert waived.count() == 6
    assert pairs_of(E.list_cores(edges, 2, 2, waive_self=True, disjoint=True), "fans", "centers") == [([1, 2], [3, 4])]


def test_emitted_cores_are_all_cores(spark):
    pairs = full((1, 2, 3, 4), (11, 12, 13)) + full((3, 4, 5, 6), (12, 13, 14, 15)) + full((5, 6, 7), (14, 15, 16, 17)) + [(7, 11), (8, 15), (8, 11)]
    edges = graph(spark, pairs)
    out = {a: {y for x, y in pairs if x == a} for a, _ in pairs}
    for i, j in ((2, 2), (2, 3), (3, 2), (3, 3)):
        want = sorted((list(f), list(c)) for f in combinations(sorted(out), i) for c in combinations(sorted(set.intersection(*(out[x] for x in f))), j))
        run = E.enumerate_cores(edges, i, j, emit="cores")
        assert pairs_of(run.cores, "fans", "centers") == want and run.total() == len(want)
        for g in run.groups.collect():
            assert len(g.targets) == g.n_fixed and g.n_free >= g.n_exact >= 1


def test_degrees_only_fall(spark):
    edges = graph(spark, full((1, 2, 3), (11, 12, 13)) + [(3, 14), (4, 14), (4, 15), (5, 15), (5, 11), (5, 12)])
    last = {}
    for _ in range(4):
        now = {r.src: r["count"] for r in edges.groupBy("src").count().collect()}
        assert all(n <= last.get(v, n) for v, n in now.items()) and (not last or set(now) <= set(last))
        last, edges = now, P.sweep(edges, 2, 3)


def test_co_citation(spark):
    edges = graph(spark, [(1, 11), (1, 12), (2, 11), (2, 12), (2, 13), (3, 11), (4, 12), (4, 13)])
    both = E.most_cited_together(edges)
    assert both == [11, 12]
    assert pairs_of(E.citing_all(edges, both), "node") == [(1,), (2,)]
    assert pairs_of(E.co_cited(edges, both), "dst", "n") == [(11, 2), (12, 2), (13, 1)]


def stream_of(spark, path, batches, schema):
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{path}/part{k}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/*")


def test_streams_to_tables(spark, tmp_path):
    log = [[(1, "add", 1, 2), (2, "add", 1, 3)], [(3, "drop", 1, 2), (4, "add", 5, 6)]]
    T.apply_log(stream_of(spark, tmp_path / "log", log, "t long, op string, src long, dst long"), str(tmp_path / "graph"), str(tmp_path / "c1")).awaitTermination()
    assert pairs_of(T.folded(spark.read.parquet(str(tmp_path / "graph"))), "src", "dst") == [(1, 3), (5, 6)]

    at = datetime(2020, 1, 1)
    seen = [[(at, 1, 2), (at, 1, 2)], [(at + timedelta(hours=1), 1, 2), (at, 3, 2)]]
    edges = stream_of(spark, tmp_path / "edges", seen, "ts timestamp, src long, dst long")
    kinds = spark.createDataFrame([(2, "shop")], "dst long, kind string")
    T.with_attribute(T.dedup_edges(edges), kinds).writeStream.format("memory").queryName("first_links").option("checkpointLocation", str(tmp_path / "c2")).trigger(availableNow=True).start().awaitTermination()
    assert pairs_of(spark.table("first_links"), "src", "dst", "kind") == [(1, 2, "shop"), (3, 2, "shop")]


def test_pairs_batch_by_batch(spark, tmp_path):
    at = datetime(2020, 1, 1)
    batches = [[(at, a, b) for a, b in full((1, 2), (11, 12))], [(at, 1, 13), (at, 2, 13), (at, 3, 13), (at, 3, 12)], [(at + timedelta(days=9), 4, 13), (at + timedelta(days=9), 5, 13)]]
    edges = stream_of(spark, tmp_path / "edges", batches, "ts timestamp, src long, dst long")
    T.pairs_incremental(edges, 2, "2 days", str(tmp_path / "out"), str(tmp_path / "c")).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out/pairs"))
    assert {(r.a, r.b) for r in got.collect()} == {(r.a, r.b) for r in T.pairs_window(graph(spark, [(a, b) for x in batches[:2] for _, a, b in x]), 2).collect()}
    assert got.agg(F.max("common")).first()[0] == 3 and not {4, 5} & {r.a for r in got.collect()}


def drawn(seed, *key):
    return int(md5("|".join(map(str, (seed, *key))).encode()).hexdigest()[:13], 16)


def evolved(k, beta, rates, seed, steps):
    """The steps of the evolving graph, one after the other."""
    u = lambda what, t: drawn(seed, what, t) / (1 << 52)
    nodes, edges, fresh = list(range(k + 1)), {(a, b) for a in range(k + 1) for b in range(k + 1) if a != b}, k + 1
    for t in range(steps):
        falls = lambda what: u(what, t) < rates[what](t)
        takers = [fresh] if falls("cv") else []
        born, fresh = list(takers), fresh + len(takers)
        ranked = sorted(nodes)
        if falls("ce"):
            takers.append(ranked[int(u("ce-pick", t) * len(nodes))])
        linking, out = sorted({a for a, _ in edges}), {}
        for a, b in edges:
            out.setdefault(a, []).append(b)
        links = set()
        for v in takers:
            if drawn(seed, f"beta{t}", v) < below(beta):
                links |= {(v, ranked[drawn(seed, f"uniform{t}", v, s) % len(ranked)]) for s in range(k)}
                continue
            first: dict = {}
            for hop in range(8):
                for b in out[linking[drawn(seed + t, "chain", v, hop) % len(linking)]]:
                    first[b] = min(first.get(b, hop), hop)
            taken = sorted(first, key=lambda b: (first[b], drawn(seed + t, "subset", v, b), b))[:k]  # noqa: B023
            links |= {(v, b) for b in taken} | {(v, linking[drawn(seed + t, "fill", v, s) % len(linking)]) for s in range(len(taken), k)}
        gone = {ranked[int(u("dv-pick", t) * len(ranked))]} if falls("dv") else set()
        order = sorted(edges)
        if falls("de"):
            del order[int(u("de-pick", t) * len(order))]
        edges = {(a, b) for a, b in set(order) | {x for x in links if x[0] != x[1]} if not {a, b} & gone}
        nodes = [v for v in nodes + born if v not in gone]
    return sorted(edges)


def test_evolving_graph_step_by_step(spark):
    rates = {"cv": lambda t: 0.9, "dv": lambda t: 0.15, "de": lambda t: 0.3, "ce": lambda t: 0.4}
    graph_ = M.EvolvingGraph(spark, 2, 0.4, rates["cv"], rates["dv"], rates["de"], seed=7, ce=rates["ce"])
    assert pairs_of(graph_.run(8, epoch=1), "src", "dst") == evolved(2, 0.4, rates, 7, 8)


def test_copying_meets_its_expectation(spark):
    row = M.co_copying(spark, 20_000, 7, 0.5).first()
    assert abs(row.pairs / row.expected - 1) < 0.1
    few = M.startup_report(M.copying_graph(spark, 200, 5, 0.5, coin="link").where("src <> dst").select("src", "dst").distinct(), 2, 2, 50)
    assert {r.epoch for r in few.collect()} <= {0, 1, 2, 3}
    topics = M.topic_mixture_graph(spark, 1000, 5, 10, 0.9)
    share = topics.agg(F.avg((F.col("src") % 10 == F.col("dst") % 10).cast("int"))).first()[0]
    assert 0.88 < share < 0.94
