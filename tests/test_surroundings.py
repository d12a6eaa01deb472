"""Files, sources, streams, table functions, cuts and the contract of the entry module."""

import ast
import pathlib

import pytest
from pyspark.sql import functions as F

from lcroute.operators import baselines as B, cuts as C, decomposition as D, index as I, query as Q
from lcroute.sources import files, grid
from lcroute.streaming import roads
from test_routing import EXPECTED, QUERIES, ROWS, dists, graph

ROOT = pathlib.Path(__file__).resolve().parent.parent


@pytest.fixture(scope="module")
def t12(spark):
    e = graph(spark, ROWS)
    bags = D.decompose(e, "strict")
    return e, bags, I.build(e, bags)


def test_road_files(spark, tmp_path):
    (tmp_path / "a.txt").write_text("c comment\np sp 3 2\na 1 2 5 0\na 2 3 x 1\na 3 3 4 1\n\na 2 4 7 2\n")
    (tmp_path / "b.csv").write_text("1;2;5;0\n2;4;7;2\noops\n")
    (tmp_path / "c.json").write_text('{"u":1,"v":2,"w":5,"label":0}\n{"u":2,"v":4,"w":7,"label":2}\n{"u":1}\n')
    want = [(1, 2, 5, 0, 1), (2, 4, 7, 2, 4)]
    for name, layout, wrong in (("a.txt", "arc", 2), ("b.csv", "csv", 1), ("c.json", "json", 1)):
        edges, bad = files.read_road_text(spark, f"file://{tmp_path}/{name}", layout, ";")
        assert [tuple(r)[1:] for r in edges.orderBy("eid").collect()] == want and bad.count() == wrong


@pytest.mark.parametrize("form", ["parquet", "orc", "csv", "json"])
def test_sinks(spark, t12, tmp_path, form):
    files.write_edges(t12[0], f"file://{tmp_path}/{form}", form)
    reader = spark.read.option("header", "true").schema("eid long, u long, v long, w long, mask long, label int")
    back = reader.format(form).load(f"file://{tmp_path}/{form}").select(*t12[0].columns)
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, t12[0].collect()))


def test_grid_source(spark):
    grid.register(spark)
    e = spark.read.format("road_grid").option("rows", 6).option("columns", 5).load()
    assert e.count() == 6 * 4 + 5 * 5
    bags = D.decompose(e, largest=6)
    q = spark.createDataFrame([(0, 0, 29, 31), (1, 3, 20, 27), (2, 7, 7, 0)], "qid long, s long, t long, mask long")
    assert dists(Q.query_tree(I.build(e, bags), bags, q)) == dists(B.online_local(e, q))


def test_table_functions(spark):
    from lcroute.functions import tables

    tables.register(spark)
    assert spark.sql("SELECT count(*) AS n, max(size) AS m FROM all_masks(4)").first() == (16, 4)
    assert [tuple(r) for r in spark.sql("SELECT * FROM path_hops(array(3L, 1L, 5L))").collect()] == [(0, 3, 1), (1, 1, 5)]


def test_cuts_and_lemmas(spark, t12):
    e, bags, ftree = t12
    assert all(r.violations == 0 for r in C.check_chain_lemmas(bags).collect())
    pairs = spark.createDataFrame([(1, 3, 8), (2, 6, 9)], "qid long, s long, t long")
    cut = {r.qid: set(r.cut) for r in C.separator(bags, pairs).collect()}
    assert cut[1] == {5, 10, 11, 12}
    from lcroute.operators.components import components

    left = e.where(~F.col("u").isin(list(cut[1])) & ~F.col("v").isin(list(cut[1]))).select(F.col("u").alias("a"), F.col("v").alias("b"))
    placed = {r.node: r.component for r in components(left).collect()}
    assert placed.get(3, 3) != placed.get(8, 8)
    ask = lambda s: spark.createDataFrame([(x, s, x, 3) for x in cut[1]], "qid long, s long, t long, mask long")
    side = lambda s: Q.query_tree(ftree, bags, ask(s)).select(F.lit(1).alias("qid"), F.col("qid").alias("x"), "dist")
    assert C.cut_distance(side(3), side(8)).first()["dist"] == 18


def test_multigraph_keeps_distances(spark, t12):
    e, bags, _ = t12
    partial = I.partial_only(e, bags)
    for gone in (3, 6):
        left = C.preserved_multigraph(partial, bags, gone).select(F.monotonically_increasing_id().alias("eid"), "u", "v", F.col("dist").alias("w"), F.lit(0).alias("label"), "mask")
        keep = sorted(r.v for r in bags.where(F.col("rank") >= gone).collect())
        rows = [(i * 8 + m, s, t, m) for i, (s, t) in enumerate(zip(keep, keep[1:])) for m in range(1, 8)]
        q = spark.createDataFrame(rows, "qid long, s long, t long, mask long")
        assert dists(B.online_local(left, q)) == dists(B.online_local(e, q))


def test_streams(spark, t12, tmp_path):
    e, bags, ftree = t12
    base = f"file://{tmp_path}"
    spark.createDataFrame([(i, s, t, m) for i, (s, t, m, _) in enumerate(QUERIES)], "qid long, s long, t long, mask long").write.parquet(f"{base}/q")
    stream = spark.readStream.schema("qid long, s long, t long, mask long").parquet(f"{base}/q")
    roads.serve_queries(stream, ftree, bags, f"{base}/answers", f"{base}/state").awaitTermination()
    assert dists(spark.read.parquet(f"{base}/answers")) == EXPECTED
    log = [(1, "2024-01-01 00:00:00", 7, 0), (2, "2024-01-01 00:00:09", 7, 1), (3, "2024-01-01 00:00:05", 8, 2), (4, "2024-01-01 00:01:00", 7, 0)]
    frame = spark.createDataFrame(log, "event_id long, t string, user_id long, kind int").select("event_id", F.to_timestamp("t").alias("ts"), "user_id", "kind")
    frame.write.parquet(f"{base}/log")
    live = roads.edge_log(spark.readStream.schema(frame.schema).parquet(f"{base}/log"))
    live.writeStream.format("parquet").option("path", f"{base}/arcs").option("checkpointLocation", f"{base}/arcs-state").trigger(availableNow=True).start().awaitTermination()
    assert sorted(map(tuple, spark.read.parquet(f"{base}/arcs").collect())) == [(1, 2, 10, 0), (2, 4, 52, 1)]
    joined = roads.trips(frame.where("kind = 0"), frame.where("kind = 1"))
    assert [tuple(r) for r in joined.collect()] == [(7, 1, 2)]
    cut = D.decompose(e, "strict", largest=3)
    changed = spark.createDataFrame([(1, 9)], "eid long, w long")
    assert roads.stale_subtrees(e, cut, changed).count() == 1


def test_registry():
    import __spark_entry__ as entry

    names, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(names) and len(names) > 120


def test_nothing_outside_imports_the_llm_subpackage():
    for path in [*ROOT.glob("lcroute/**/*.py"), *ROOT.glob("tests/*.py"), ROOT / "bench.py"]:
        if "llm" in path.relative_to(ROOT).parts:
            continue
        for node in ast.walk(ast.parse(path.read_text())):
            names = [node.module or ""] if isinstance(node, ast.ImportFrom) else [a.name for a in node.names] if isinstance(node, ast.Import) else []
            assert not any(n.startswith(("lcroute.llm", "corpus_pipeline")) for n in names), path
