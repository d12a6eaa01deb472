"""The routing methods on a hand-made graph: constants, and brute force over all masks."""

import itertools

import pytest
from pyspark.sql import functions as F

from lcroute import workloads as W
from lcroute.functions import frontier as A, wide
from lcroute.operators import baselines as B, buckets as K, decomposition as D, index as I, labels as L, query as Q
from lcroute.operators.components import components
from lcroute.plans import intask

BIT = {"r": 0, "g": 1, "b": 2}
ROWS = [
    (1, 2, 2, "r"), (1, 3, 8, "g"), (2, 4, 7, "r"), (1, 5, 8, "r"), (5, 6, 7, "g"), (3, 7, 8, "r"), (5, 8, 2, "r"), (5, 9, 1, "r"), (6, 10, 7, "b"),
    (8, 11, 7, "b"), (8, 12, 9, "r"), (9, 10, 6, "r"), (11, 12, 8, "r"), (9, 12, 2, "r"), (2, 5, 9, "g"), (4, 7, 5, "g"), (10, 11, 8, "r"), (7, 11, 3, "r"),
]
EDGES = "eid long, u long, v long, w long, label int, mask long"
QUERIES = [(3, 4, 1, 39), (3, 4, 3, 13), (3, 4, 5, 37), (3, 6, 3, 23), (3, 6, 5, 26), (4, 8, 1, 19), (4, 8, 3, 18), (4, 8, 7, 15), (6, 9, 3, 8), (6, 9, 5, 13), (3, 8, 3, 18), (3, 3, 0, 0), (3, 99, 7, None), (3, 6, 1, None), (3, 4, 0, None)]


def graph(spark, rows, both=()):
    data = [(i, u, v, w, BIT[c], 1 << BIT[c]) for i, (u, v, w, c) in enumerate(rows)]
    data += [(100 + i, v, u, w, BIT[c], 1 << BIT[c]) for i, (u, v, w, c) in enumerate(rows) if c in both]
    return spark.createDataFrame(data, EDGES)


@pytest.fixture(scope="module")
def t12(spark):
    e = graph(spark, ROWS)
    bags = D.decompose(e, "strict")
    return e, bags, I.build(e, bags)


@pytest.fixture(scope="module")
def asked(spark):
    return spark.createDataFrame([(i, s, t, m) for i, (s, t, m, _) in enumerate(QUERIES)], "qid long, s long, t long, mask long")


def dists(df):
    return [r.dist for r in df.orderBy("qid").collect()]


EXPECTED = [d for *_, d in QUERIES]


def frontiers(df):
    return set(map(tuple, df.select("v", "u", "mask", "dist").collect()))


def test_order_bags_and_statistics(t12):
    e, bags, ftree = t12
    rows = bags.orderBy("rank").collect()
    assert [r.v for r in rows] == [3, 4, 6, 1, 2, 7, 8, 9, 5, 10, 11, 12]
    assert [r.level for r in rows] == [1, 1, 1, 2, 3, 4, 1, 1, 5, 6, 7, 8]
    assert [r.parent for r in rows] == [1, 2, 5, 2, 7, 5, 5, 5, 10, 11, 12, None]
    s, f = D.tree_stats(bags).first(), I.frontier_stats(ftree).first()
    assert (s["width"], s["height_depth"], s["height_nodes"], f["rho"], f["pairs"], f["entries"]) == (3, 7, 8, 3, 25, 40)
    assert {(r.condition, r.violations) for r in D.validate_tree(e, bags).collect()} == {(c, 0) for c in ("vertices covered", "edges covered", "bags of a vertex connected", "members above their vertex")}


def test_frontiers_equal_brute_force_over_all_masks(t12):
    e, bags, ftree = t12
    assert frontiers(ftree) == frontiers(I.by_definition(e, bags, list(range(1, 8))))
    own = {(m, d) for v, u, m, d in frontiers(ftree) if (v, u) == (3, 1)}
    assert own == {(2, 8), (5, 28), (1, 30)}


def test_builders_agree(spark, t12):
    e, bags, ftree = t12
    for narrow in (0, 12):
        assert frontiers(I.build_levels(e, bags, narrow=narrow)) == frontiers(ftree)
    cut = D.decompose(e, "strict", largest=3)
    assert cut.select("subtree").distinct().count() > 2
    assert frontiers(I.build(e, cut)) == frontiers(ftree)


def test_smallest_child_levels_are_no_schedule(spark, t12):
    e, bags, ftree = t12
    tree = intask.Tree([(r.v, r.bag[1:]) for r in bags.orderBy("rank").collect()])
    printed = spark.createDataFrame(list(tree.printed_levels().items()), "v long, wrong int")
    wrong = I.build_levels(e, bags.join(printed, "v").withColumn("wrong", F.col("wrong")), "wrong", narrow=0)
    good, bad = {}, {}
    for into, rows in ((good, frontiers(ftree)), (bad, frontiers(wrong))):
        for v, u, m, d in rows:
            into.setdefault((v, u), set()).add((m, d))
    assert sum(good[k] != bad.get(k) for k in good) > 0


@pytest.mark.parametrize("engine", ["arrow", "hof", "sync"])
def test_climb(t12, asked, engine):
    e, bags, ftree = t12
    assert dists(Q.query_tree(ftree, bags, asked, engine)) == EXPECTED


def test_baselines(spark, t12, asked):
    e, bags, ftree = t12
    assert dists(Q.query_quadratic(ftree, bags, asked)) == EXPECTED
    assert dists(B.online_local(e, asked)) == EXPECTED
    assert dists(B.online_frontier(e, asked)) == EXPECTED
    assert dists(B.LabelPartitionCache(e).query(asked)) == EXPECTED
    assert dists(B.query_per_mask(B.build_per_mask(e, list(range(8))), asked)) == EXPECTED
    assert dists(Q.query_hubs(Q.materialize_hubs(ftree, bags), asked)) == EXPECTED


@pytest.mark.parametrize("method", ["rounds", "fill", "dataframe rounds", "regions"])
def test_other_orders_answer_alike(spark, t12, asked, method):
    e = t12[0]
    if method == "rounds":
        bags = D.decompose(e, "rounds")
    elif method == "fill":
        bags = D.decompose(e, "strict", order="fill")
    elif method == "dataframe rounds":
        bags = D.eliminate_rounds(e, core_edges=5)
    else:
        bags = D.eliminate_partitioned(e, spark.createDataFrame([(v, v % 3) for v in range(1, 13)], "v long, region int"))
    assert all(r.violations == 0 for r in D.validate_tree(e, bags).collect())
    assert dists(Q.query_tree(I.build(e, bags), bags, asked)) == EXPECTED


def test_paths_are_valid_and_weigh_the_distance(t12, asked):
    e, bags, ftree = t12
    answers = Q.query_tree(ftree, bags, asked)
    paths = Q.query_paths(ftree, bags, e, asked)
    assert all(r.ok for r in L.is_allowed_path(paths, asked, answers).collect())
    first = [(r.u, r.v) for r in paths.where("qid = 1").orderBy("pos").collect()]
    assert first == [(3, 7), (7, 4)]
    folded = A.path_rows(paths).select("qid", A.path_weight(F.col("path")).alias("weight"), A.path_mask(F.col("path")).alias("used")).collect()
    walked = {i: (m, d) for i, (_, _, m, d) in enumerate(QUERIES) if d}
    assert {r.qid: r.weight for r in folded} == {i: d for i, (_, d) in walked.items()}
    assert all(r.used and r.used & ~walked[r.qid][0] == 0 for r in folded)
    none = e.limit(1).select(F.lit(None).cast("array<struct<w:bigint,mask:bigint>>").alias("gone"), F.array().cast("array<struct<w:bigint,mask:bigint>>").alias("empty"))
    assert tuple(none.select(A.path_weight(F.col("gone")), A.path_mask(F.col("gone")), A.path_weight(F.col("empty")), A.path_mask(F.col("empty"))).first()) == (None, None, 0, 0)


def test_lca_and_work(spark, t12, asked):
    e, bags, ftree = t12
    pairs = spark.createDataFrame([(1, 3, 4), (2, 3, 8), (3, 6, 9), (4, 3, 77)], "qid long, s long, t long")
    assert [r.lca for r in D.lca(bags, pairs).orderBy("qid").collect()] == [2, 5, 5, None]
    ours, other = Q.work_counters(bags, asked), Q.work_counters(bags, asked, gained_only=False)
    both = ours.join(other.select("qid", F.col("relaxations").alias("q")), "qid").collect()
    assert all(r.relaxations <= r.q for r in both) and any(r.relaxations < r.q for r in both)
    assert all(r.holds for r in W.bound_check(bags, ftree, ours).collect())


def test_profile_and_minimal_mask(spark, t12):
    e, bags, ftree = t12
    profile = Q.profile_query(ftree, bags, spark.createDataFrame([(1, 3, 4), (2, 5, 5)], "qid long, s long, t long"))
    assert sorted(map(tuple, profile.collect())) == [(1, 1, 39), (1, 3, 13), (1, 5, 37), (2, 0, 0)]
    assert [tuple(r) for r in Q.minimal_mask(profile.where("qid = 1"), 10, 38).collect()] == [(1, 3, 13)]


def test_directed(spark):
    e = graph(spark, ROWS, both="r")
    bags = D.decompose(e, "strict")
    ftree = I.build(e, bags, directed=True)
    want = [(3, 6, 3, 29), (6, 3, 5, 26), (4, 3, 1, 39), (4, 3, 3, 13), (8, 6, 3, 9), (6, 8, 5, 16), (1, 7, 7, 14), (7, 1, 7, 22), (3, 6, 1, None), (3, 4, 7, 39)]
    q = spark.createDataFrame([(i, s, t, m) for i, (s, t, m, _) in enumerate(want)], "qid long, s long, t long, mask long")
    answers = Q.query_tree(ftree, bags, q, directed=True)
    assert dists(answers) == [d for *_, d in want]
    assert dists(B.online_local(e, q, directed=True)) == [d for *_, d in want]
    assert frontiers_dir(ftree) == frontiers_dir(I.by_definition(e, bags, list(range(1, 8)), directed=True))
    assert all(r.ok for r in L.is_allowed_path(Q.query_paths(ftree, bags, e, q, directed=True), q, answers).collect())


def frontiers_dir(df):
    return set(map(tuple, df.select("v", "u", "dir", "mask", "dist").collect()))


def test_buckets_need_more_than_one_refinement(spark):
    names = {"s": 1, "a": 2, "b": 3, "c": 4, "t": 5}
    rows = [("s", "a", 1, 1), ("a", "t", 1, 1), ("s", "b", 3, 1), ("b", "t", 3, 1), ("s", "c", 5, 0), ("c", "t", 5, 0), ("a", "b", 100, 0), ("b", "c", 100, 0), ("a", "c", 100, 0)]
    e = spark.createDataFrame([(i, names[u], names[v], w, l) for i, (u, v, w, l) in enumerate(rows)], "eid long, u long, v long, w long, label int")
    buckets = spark.createDataFrame([(0, 0, False), (1, 0, False)], "label int, code int, frequent boolean")
    index = K.Bucketed(e, buckets)
    q = spark.createDataFrame([(1, 1, 5, [0]), (2, 1, 1, [0]), (3, 1, 5, [0, 1])], "qid long, s long, t long, labels array<int>")
    bounds = {r.qid: r for r in index.bounds(q).collect()}
    assert (bounds[1].lower, bounds[1].upper, bounds[1].exact) == (2, None, False)
    assert dists(index.query(q)) == [10, 0, 2]


def test_forest_parallel_edges_and_single_edge(spark):
    rows = [(0, 1, 2, 5, 0, 1), (1, 1, 2, 3, 1, 2), (2, 1, 2, 9, 0, 1), (3, 10, 11, 4, 0, 1)]
    e = spark.createDataFrame(rows, EDGES)
    bags = D.decompose(e)
    ftree = I.build(e, bags)
    q = spark.createDataFrame([(0, 1, 2, 1), (1, 1, 2, 3), (2, 1, 10, 3), (3, 10, 11, 1)], "qid long, s long, t long, mask long")
    assert dists(Q.query_tree(ftree, bags, q)) == [5, 3, None, 4]
    assert D.tree_stats(bags).first()["roots"] == 2


def test_algebra_laws(spark):
    a, b, c = [[(1, 5), (2, 3), (3, 4)], [(4, 1), (1, 7)], [(2, 2), (6, 1), (1, 1)]]
    f = lambda x: F.lit(None) if x is None else F.array(*[F.struct(F.lit(m).cast("long").alias("mask"), F.lit(d).cast("long").alias("dist")) for m, d in x])
    one = spark.range(1)
    get = lambda col: [tuple(x) for x in one.select(col.alias("x")).first()["x"]]
    pr, jn = A.frontier_prune, A.frontier_join
    assert get(pr(f([(1, 3), (2, 8), (3, 9)]))) == [(1, 3), (2, 8)]
    assert get(pr(f(a))) == [(2, 3), (1, 5)]
    assert get(pr(pr(f(a)))) == get(pr(f(a))) and get(pr(f(a[::-1] + a))) == get(pr(f(a)))
    assert get(jn(f(a), f(b))) == get(jn(f(b), f(a))) == get(jn(pr(f(a)), pr(f(b))))
    assert get(jn(jn(f(a), f(b)), f(c))) == get(jn(f(a), jn(f(b), f(c))))
    assert one.select(A.frontier_lookup(pr(f(a)), F.lit(1).cast("long")).alias("x")).first()["x"] == 5
    assert one.select(A.frontier_lookup(pr(f(a)), F.lit(0).cast("long")).alias("x")).first()["x"] is None
    A.register(spark)
    assert spark.sql("SELECT frontier_lookup(frontier_join(array(struct(1L AS mask, 2L AS dist)), array(struct(2L AS mask, 3L AS dist))), 3L) AS d, mask_subset(2L, 3L) AS s").first() == (5, True)


def test_wide_masks(spark):
    one = spark.range(1)
    m = lambda *x: wide.wide_mask(F.array(*[F.lit(i) for i in x]), 130)
    r = one.select(
        wide.wide_subset(m(1, 129), m(1, 64, 129)).alias("a"), wide.wide_subset(m(1, 100), m(1, 64, 129)).alias("b"), wide.wide_count(wide.wide_union(m(1, 63), m(63, 64))).alias("n")
    ).first()
    assert tuple(r) == (True, False, 3)


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(50)] + [(100, 101), (101, 102), (7, 7)], "a long, b long")
    got = {r.node: r.component for r in components(e).collect()}
    assert got == {**{i: 0 for i in range(51)}, 100: 100, 101: 100, 102: 100}
    assert components(e.limit(0)).count() == 0


@pytest.mark.parametrize("core_edges", [16_000, 6])
def test_components_of_long_ways_in_order(spark, core_edges):
    """A path and a grid whose nodes ascend along the way, and a star."""
    path = [(i, i + 1) for i in range(300)]
    grid = [(1000 + i, 1000 + i + 1) for i in range(600) if i % 4 < 3] + [(1000 + i, 1000 + i + 4) for i in range(596)]
    star = [(5000, 4000 + i) for i in range(200)]
    e = spark.createDataFrame(path + grid + star, "a long, b long")
    got = {r.node: r.component for r in components(e, core_edges=core_edges).collect()}
    assert got == {**{i: 0 for i in range(301)}, **{1000 + i: 1000 for i in range(600)}, **{4000 + i: 4000 for i in range(200)}, 5000: 4000}


def test_monotone_in_the_label_set(spark, t12):
    e, bags, ftree = t12
    pairs = [(s, t) for s, t in itertools.combinations(range(1, 13), 2)][::5]
    q = spark.createDataFrame([(i * 8 + m, s, t, m) for i, (s, t) in enumerate(pairs) for m in range(8)], "qid long, s long, t long, mask long")
    got = {r.qid: r.dist for r in Q.query_tree(ftree, bags, q).collect()}
    far = lambda i, m: 1 << 60 if got[i * 8 + m] is None else got[i * 8 + m]
    assert all(far(i, a) >= far(i, b) for i in range(len(pairs)) for a in range(8) for b in range(8) if a & ~b == 0)
    assert W.agreement(Q.query_tree(ftree, bags, q), B.online_local(e, q)).first() == (len(got), len(got))


def test_partition_cache_counts():
    edges = [(i, u, v, w, 1 << BIT[c]) for i, (u, v, w, c) in enumerate(ROWS)]
    warm = B.PartitionSearch(edges, 1 << 20)
    first = [warm.query(s, t, m) for s, t, m, _ in QUERIES if t < 13]
    misses = warm.misses
    assert [warm.query(s, t, m) for s, t, m, _ in QUERIES if t < 13] == first and warm.misses == misses
    small = B.PartitionSearch(edges, 200)
    assert [small.query(s, t, m) for s, t, m, _ in QUERIES if t < 13] == first
    assert small.evictions > 0 and small.bytes <= 200


def test_index_round_trip(spark, t12, asked, tmp_path):
    e, bags, ftree = t12
    I.write_index(ftree, bags, f"file://{tmp_path}/index")
    again, again_bags = I.read_index(spark, f"file://{tmp_path}/index")
    assert frontiers(again) == frontiers(ftree) and dists(Q.query_tree(again, again_bags, asked)) == EXPECTED
    assert W.index_size(spark, f"file://{tmp_path}/index") > 0


def test_merge_labels_stays_inside_categories(spark):
    d = spark.createDataFrame([(0, "a", "A", 10), (1, "b", "A", 11), (2, "c", "B", 10), (3, "d", "A", 50)], "label int, name string, category string, freq long")
    got = {r.label: r.new_label for r in L.merge_labels(d, 3).collect()}
    assert got[0] == got[1] and len({got[0], got[2], got[3]}) == 3
    assert len({r.new_label for r in L.merge_labels(d, 1).collect()}) == 2
