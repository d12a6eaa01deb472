"""Builders and searches on random graphs against searches for every label set."""

import random

import pytest
from pyspark.sql import functions as F

from conftest import SF
from lcroute import queries as core
from lcroute.operators import baselines as B, decomposition as D, index as I, labels as L, query as Q
from lcroute.plans import intask

LABELS = 4
ALL = range(1, 1 << LABELS)


def random_graph(seed, n=24, m=44):
    rng = random.Random(seed)
    rows = [(v, rng.randrange(v), rng.randrange(1, 9), rng.randrange(LABELS)) for v in range(1, n)]
    rows += [(*rng.sample(range(n), 2), rng.randrange(1, 9), rng.randrange(LABELS)) for _ in range(m - n)]
    rows += rows[:3]  # parallel edges, one of them as it is
    return [(i, u, v, w + i % 3, 1 << l) for i, (u, v, w, l) in enumerate(rows)]


def tree_of(edges, method):
    near = intask.adjacency((u, v) for _, u, v, _, _ in edges)
    return intask.Tree(intask.strict_order(near) if method == "strict" else intask.round_order(near)[0])


def profile(arcs, a, b):
    """The frontier from a to b by a search for each label set."""
    found = [(intask.dijkstra(arcs, a, mask, b)[0].get(b), mask, 0, 0, 0, 0) for mask in ALL]
    return {(d, m) for d, m, *_ in intask.prune([f for f in found if f[0] is not None])}


@pytest.mark.parametrize("seed", range(12))
@pytest.mark.parametrize("method", ["strict", "rounds"])
def test_in_task_builders_equal_the_definition(seed, method):
    edges = random_graph(seed)
    tree = tree_of(edges, method)
    arcs = intask.arcs_of(edges)
    f: dict = {}
    for eid, u, v, w, m in edges:
        f.setdefault((u, v) if tree.rank[u] < tree.rank[v] else (v, u), []).append((w, m, -1, 0, 0, eid))
    f = {k: intask.prune(e) for k, e in f.items()}
    intask.rise(tree.order, tree.up, f)
    # After the bottom-up phase a pair has its frontier among paths through lower vertices.
    for (a, b), e in f.items():
        low = min(tree.rank[a], tree.rank[b])
        inner = [x for x in edges if all(tree.rank[y] < low or y in (a, b) for y in x[1:3])]
        assert {(d, m) for d, m, *_ in e} == profile(intask.arcs_of(inner), a, b)
    intask.sink(reversed(tree.order), tree.up, f)
    for v in tree.order:
        for u in tree.up[v]:
            assert {(d, m) for d, m, *_ in f.get((v, u), [])} == profile(arcs, v, u)


@pytest.mark.parametrize("seed", range(6))
def test_directed_builder_equals_the_definition(seed):
    edges = random_graph(seed, 18, 40)
    tree = tree_of(edges, "strict")
    arcs = intask.arcs_of(edges, True)
    f = intask.seed(edges, True)
    intask.partials(tree.order, tree.up, f)
    intask.completes(reversed(tree.order), tree.up, f, True)
    for v in tree.order:
        for u in tree.up[v]:
            assert {(d, m) for d, m, *_ in f.get((v, u), [])} == profile(arcs, v, u)
            assert {(d, m) for d, m, *_ in f.get((u, v), [])} == profile(arcs, u, v)


@pytest.mark.parametrize("directed", [False, True])
@pytest.mark.parametrize("capacity", [0, 300, 10**6])
def test_partition_search_equals_online_search(directed, capacity):
    for seed in range(8):
        edges = random_graph(seed, 20, 50)
        arcs = intask.arcs_of(edges, directed)
        search = B.PartitionSearch(edges, capacity, directed)
        for s in range(0, 20, 3):
            for t in range(20):
                for mask in ALL:
                    assert search.query(s, t, mask) == intask.dijkstra(arcs, s, mask, t)[0].get(t)
        assert search.bytes <= capacity and (search.hits > 0) == (capacity > 0)


def frame(spark, edges):
    out = spark.createDataFrame(edges, "eid long, u long, v long, w long, mask long")
    return out.withColumn("label", F.log2("mask").cast("int"))


@pytest.mark.parametrize("directed", [False, True])
def test_level_builder_equals_the_subtree_builder(spark, directed):
    e = frame(spark, random_graph(3, 22, 40))
    bags = D.decompose(e, "strict", largest=6)
    built = I.build(e, bags, directed)
    pairs = lambda t: sorted((r.v, r.u, r.dir, r["mask"], r.dist) for r in t.collect())
    by_level = I.build_levels(e, bags, directed=directed, narrow=25)
    assert pairs(by_level) == pairs(built)
    asked = spark.createDataFrame([(s * 100 + t * 4 + k, s, t, m) for s in (0, 5) for t in (9, 14, 21) for k, m in enumerate((15, 7, 10))], "qid long, s long, t long, mask long")
    answers = Q.query_tree(by_level, bags, asked, directed=directed)
    arcs = intask.arcs_of([(r.eid, r.u, r.v, r.w, r["mask"]) for r in e.collect()], directed)
    assert {(r.qid, r.dist) for r in answers.collect()} == {(r.qid, intask.dijkstra(arcs, r.s, r["mask"], r.t)[0].get(r.t)) for r in asked.collect()}
    paths = Q.query_paths(by_level, bags, e, asked, directed)
    assert all(r.ok for r in L.is_allowed_path(paths, asked, answers).collect())


def test_online_search_in_blocks_and_nearest(spark):
    edges = random_graph(5)
    e = frame(spark, edges)
    arcs = intask.arcs_of(edges)
    asked = [(i, i % 24, (i * 7 + 3) % 24, 1 + i % 15) for i in range(60)]
    q = spark.createDataFrame(asked, "qid long, s long, t long, mask long")
    got = {r.qid: r.dist for r in B.online_local(e, q).collect()}
    assert got == {i: 0 if s == t else intask.dijkstra(arcs, s, m, t)[0].get(t) for i, s, t, m in asked}
    near = {}
    for r in B.k_nearest(e, q, 3).collect():
        near.setdefault(r.qid, []).append((r.place, r.v, r.dist))
    for i, s, _, m in asked:
        far = sorted((d, v) for v, d in intask.dijkstra(arcs, s, m)[0].items() if v != s)[:3]
        assert sorted(near.get(i, [])) == [(k + 1, v, d) for k, (d, v) in enumerate(far)]


def test_even_cut_leaves_little_to_the_core():
    """Four long strips on one hub: a small cut leaves their upper parts to the core."""
    rows = [(0, c * 1000 + 1) for c in range(4)] + [(c * 1000 + i, c * 1000 + i + 1) for c in range(4) for i in range(1, 100)]
    tree = intask.Tree(intask.strict_order(intask.adjacency(rows)))
    core = lambda largest: sum(x == -1 for x in tree.cut(largest).values())
    assert core(8) > 300 and core(tree.even(8, 4)) < 110  # the last strip is the top


def test_even_cut_builds_the_same_frontiers(spark):
    rows = random_graph(3, 40, 70)
    e = spark.createDataFrame([(i, u, v, w, m) for i, u, v, w, m in rows], "eid long, u long, v long, w long, mask long")
    found = [{(r.v, r.u, r.mask, r.dist) for r in I.build(e, D.decompose(e, "strict", largest=2, slots=s)).collect()} for s in (0, 4)]
    assert found[0] == found[1] and found[0]


def test_measures_of_bags_build_no_frontiers(spark):
    core._HELD.clear()
    assert core.QUERIES["q_lca"](spark, SF).count() == core.N
    assert not any(name.startswith("index-") for _, _, name in core._HELD)


def test_measures_of_the_geographic_graph(spark):
    """Width, height and frontier sizes as profiled apart from this code."""
    sf = SF.replace("sf0.001", "sf0.01")
    s, f = (x.first() for x in (D.tree_stats(core.index(spark, sf, "strict")[1]), I.frontier_stats(core.index(spark, sf, "strict")[0])))
    assert (s["n"], s["width"], s["height_depth"], f["rho"], f["entries"]) == (1630, 11, 50, 14, 17556)
    assert round(f["rho_avg"], 2) == 2.47
    r = D.tree_stats(core.index(spark, sf, "rounds")[1]).first()
    # The survey's rounds broke ties by another salt (width 13); height and order of size agree.
    assert (r["width"], r["height_depth"]) == (12, 26)


def test_numbers_without_a_single_task(spark):
    from lcroute.sources.graphs import numbered

    rows = spark.range(500).select((F.col("id") * 37 % 101).alias("a"), (F.col("id") % 7).alias("b"))
    got = numbered(rows, ["a", "b"]).orderBy("eid").collect()
    assert [r.eid for r in got] == list(range(1, 501)) and [(r.a, r.b) for r in got] == sorted((r.a, r.b) for r in got)
    assert numbered(rows.limit(0), ["a", "b"]).count() == 0


@pytest.mark.parametrize("directed", [False, True])
def test_relaxation_by_regions_equals_online_search(spark, directed):
    edges = random_graph(5, 22, 44)
    arcs = intask.arcs_of(edges, directed)
    asked = [(s * 1000 + t * 16 + m, s, t, m) for s in (0, 7) for t in (3, 9, 14, 21) for m in (15, 7, 10)]
    found = B.online_frontier(frame(spark, edges), spark.createDataFrame(asked, "qid long, s long, t long, mask long"), directed)
    assert dict(found.collect()) == {q: intask.dijkstra(arcs, s, m, t)[0].get(t) for q, s, t, m in asked}
    # Small regions, labels as lists, and upper bounds that the answers just reach.
    want = {q: intask.dijkstra(arcs, s, m, t)[0].get(t) for q, s, t, m in asked}
    rows = [(q, s, t, [b for b in range(LABELS) if m >> b & 1], want[q]) for q, s, t, m in asked]
    asked = spark.createDataFrame(rows, "qid long, s long, t long, allowed array<int>, bound long")
    e = frame(spark, edges).select("u", "v", "w", F.col("label").alias("x"))
    assert dict(B.relax(e, asked, B.by_list, directed, size=5).collect()) == {q: d for q, d in want.items() if d is not None}


def test_relaxation_takes_a_region_a_round(spark):
    way = frame(spark, [(i, i, i + 1, 1, 1) for i in range(300)])
    asked = spark.createDataFrame([(0, 0, 300, 1)], "qid long, s long, t long, mask long")
    assert B.online_frontier(way, asked, max_rounds=4).collect() == [(0, 300)]


def test_partition_search_expands_no_vertex_that_its_partition_reached(spark):
    edges = [(i * 2 + k, i, i + 1, 1, 1 << k) for i in range(60) for k in range(2)]
    search = B.PartitionSearch(edges, 1 << 20)
    assert search.query(0, 60, 3) == 60 and search.expanded <= 4
    # A cache's share of the queries doesn't depend on the cores.
    asked = spark.createDataFrame([(q, 0, 60, 3) for q in range(B.CACHES * 2)], "qid long, s long, t long, mask long")
    assert {r.expanded for r in B.LabelPartitionCache(frame(spark, edges)).run(asked).collect()} == {search.expanded, 2 * search.expanded}


def test_hubs_by_subtrees_equal_those_of_one_task(spark):
    e = frame(spark, random_graph(9, 24, 44))
    rows = []
    for largest in (0, 6):
        bags = D.decompose(e, "strict", largest=largest)
        hubs = Q.materialize_hubs(I.build(e, bags), bags)
        rows.append(sorted(map(tuple, hubs.collect())))
    assert rows[0] == rows[1]
    arcs = intask.arcs_of(random_graph(9, 24, 44))
    for v, hub in {(r[0], r[1]) for r in rows[0] if r[0] != r[1]}:
        assert {(d, m) for a, b, m, d in rows[0] if (a, b) == (v, hub)} == profile(arcs, v, hub)
    # Below the core each subtree is a task of its own.
    assert bags.where("subtree <> -1").select("subtree").distinct().count() > 1


@pytest.mark.parametrize("directed", [False, True])
def test_trees_by_regions_equal_one_tree_and_come_down_where_asked(spark, directed):
    edges = random_graph(13, 30, 48)
    edges += [(len(edges) + i, 100 + i, 101 + i, 1 + i, 1) for i in range(3)]  # inside one region
    e = frame(spark, edges)
    for largest in (0, 5, 40):
        bags = D.eliminate_partitioned(e, spark.createDataFrame([(v, v // 8) for v in [*range(30), *range(100, 104)]], "v long, region int"), largest=largest)
        assert all(r.violations == 0 for r in D.validate_tree(e, bags).collect())
        rows = bags.orderBy("rank").collect()
        tree = intask.Tree([(r.v, r.bag[1:]) for r in rows])
        cut = tree.cut(largest)
        for r in rows:
            assert (r.bag[1:], r.parent, r.depth, r.level, r.root, r.size, r.subtree) == (tree.up[r.v], tree.parent[r.v], tree.depth[r.v], tree.level[r.v], tree.root[r.v], tree.size[r.v], cut[r.v])
            assert r.component == (100 if r.v >= 100 else 0)
        # Heavy paths: positions follow the way down, and a light edge starts a new one.
        of = {r.v: r for r in rows}
        assert all((r.head, r.pos, r.light) in ((of[r.parent].head, of[r.parent].pos + 1, of[r.parent].light), (r.v, 0, of[r.parent].light + 1)) for r in rows if r.parent is not None)
        assert len({(r.head, r.pos) for r in rows}) == len(rows) == 34
        arcs = intask.arcs_of(edges, directed)
        want = [(s * 1000 + t * 16 + m, s, t, m) for s in (0, 17) for t in (3, 29, 101) for m in (15, 7, 10)]
        asked = spark.createDataFrame(want, "qid long, s long, t long, mask long")
        met = I.around(bags, asked.select(F.explode(F.array("s", "t")).alias("v")))
        found = Q.query_tree(I.build(e, bags, directed, only=met), met, asked, directed=directed)
        assert dict(found.collect()) == {q: intask.dijkstra(arcs, s, m, t)[0].get(t) for q, s, t, m in want}


def test_regions_hold_every_vertex_and_leaves_go_with_their_hub(spark):
    from lcroute.operators.components import regions

    strip = [(i, i + 1) for i in range(400)] + [(i, i + 4) for i in range(397)]
    star = [(1000, 2000 + i) for i in range(60)] + [(1000, 0)]
    pairs = spark.createDataFrame(strip + star + [(5000, 5000)], "u long, v long")
    for core_edges in (10_000, 200):  # as it is, and contracted
        of = {r.v: r.region for r in regions(pairs, 64, core_edges=core_edges).collect()}
        assert of.keys() == {v for p in strip + star for v in p} | {5000}
        assert 2 < len(set(of.values())) <= 16
        assert len({of[2000 + i] for i in range(60)}) < 8


@pytest.mark.parametrize("method", ["strict", "rounds"])
def test_a_graph_beyond_one_task_is_eliminated_by_regions(spark, method):
    edges = random_graph(17, 40, 70)
    e = frame(spark, edges)
    bags = D.decompose_any(e, method, largest=4, most=10, size=12)
    assert all(r.violations == 0 for r in D.validate_tree(e, bags).collect())
    assert bags.where("subtree <> -1").select("subtree").distinct().count() > 1 or bags.count() <= 24
    arcs = intask.arcs_of(edges)
    want = [(s * 1000 + t * 16 + m, s, t, m) for s in (0, 17) for t in (3, 29) for m in (15, 7, 10)]
    asked = spark.createDataFrame(want, "qid long, s long, t long, mask long")
    # A part of the index, that which the climbs meet, gives the same answers.
    near = I.near(I.build(e, bags), bags, asked.select(F.explode(F.array("s", "t")).alias("v")))
    assert dict(Q.query_tree(*near, asked).collect()) == {q: intask.dijkstra(arcs, s, m, t)[0].get(t) for q, s, t, m in want}


def test_bounds_are_exact_where_whole_buckets_are_allowed(spark):
    from lcroute.operators import buckets as K

    e = frame(spark, [(0, 1, 2, 4, 1 << 0), (1, 2, 3, 5, 1 << 1), (2, 3, 4, 6, 1 << 2)]).select("eid", "u", "v", "w", F.col("label").cast("int").alias("label"))
    buckets = spark.createDataFrame([(0, 0, True), (1, 1, False), (2, 1, False)], "label int, code int, frequent boolean")
    asked = spark.createDataFrame([(1, 1, 4, [0, 1, 2]), (2, 1, 3, [0, 1])], "qid long, s long, t long, labels array<int>")
    index = K.Bucketed(e, buckets)
    assert {r.qid: (r.lower, r.upper, r.exact) for r in index.bounds(asked).collect()} == {1: (15, 15, True), 2: (9, None, False)}
    assert dict(index.query(asked).collect()) == {1: 15, 2: 9}
