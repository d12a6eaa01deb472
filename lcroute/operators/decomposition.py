"""Tree decomposition of a graph by vertex elimination."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, functions as F

from lcroute.operators.components import components, regions
from lcroute.plans import intask
from lcroute.session import discard, materialize, ship_package

BAGS = (
    "component long, v long, rank long, bag array<long>, parent long, depth int, level int, root long, head long, pos int, "
    "light int, size long, subtree long"
)
CORE_EDGES = 200_000
#: Edges beyond which a graph is eliminated region by region, and vertices of a region then.
TASK_EDGES = 2_000_000
REGION = 32_768


def with_components(edges: DataFrame) -> DataFrame:
    """Edges with the smallest vertex of their component."""
    found = components(edges.select(F.col("u").alias("a"), F.col("v").alias("b")))
    return edges.join(found.withColumnRenamed("node", "u"), "u")


def annotate(sequence, component: int, largest: int, slots: int = 0) -> pd.DataFrame:
    tree = intask.Tree(sequence)
    subtree = tree.cut(tree.even(largest, slots) if largest and slots else largest)
    rows = [
        (component, v, tree.rank[v], [v, *tree.up[v]], tree.parent[v], tree.depth[v], tree.level[v], tree.root[v], tree.head[v], tree.pos[v], tree.light[v], tree.size[v], subtree[v])
        for v in tree.order
    ]
    frame = pd.DataFrame(rows, columns=[c.split()[0] for c in BAGS.split(", ")])
    frame["parent"] = frame["parent"].astype("Int64")
    return frame


def decompose(edges: DataFrame, method: str = "rounds", order: str = "degree", largest: int = 0, slots: int = 0) -> DataFrame:
    """Bags of every vertex, a tree for each connected component.

    method: "strict" removes one vertex of least degree after another (the reference);
    "rounds" removes independent sets of them, which gives lower trees. Each component is
    one task. A graph too large for that goes through eliminate_rounds or
    eliminate_partitioned, which take only a bounded core to one task. largest: size of the
    subtrees that the parallel builder works on (0: all is core); with slots, the cores that
    build, doubled for each component as long as that makes its build shorter.
    """
    ship_package(edges.sparkSession)

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        near = intask.adjacency(zip(pdf["u"].tolist(), pdf["v"].tolist()))
        sequence = intask.round_order(near)[0] if method == "rounds" else intask.strict_order(near, order)
        return annotate(sequence, int(key[0]), largest, slots)

    grouped = with_components(edges.select("u", "v").distinct()).groupBy("component")
    return materialize(grouped.applyInPandas(run, BAGS), "bags")


def decompose_any(edges: DataFrame, method: str = "rounds", largest: int = 0, slots: int = 0, most: int = TASK_EDGES, size: int = REGION) -> DataFrame:
    """Bags of a graph of any size: as by decompose, or with more than `most` edges region by
    region, each region's trees a subtree for the builder."""
    if edges.count() <= most:
        return decompose(edges, method, largest=largest, slots=slots)
    pairs = materialize(edges.select("u", "v").distinct(), "pairs")
    return eliminate_partitioned(pairs, regions(pairs, size), largest=max(largest, 2 * size), method=method)


def eliminate_rounds(edges: DataFrame, core_edges: int = CORE_EDGES, largest: int = 0) -> DataFrame:
    """Batched elimination as DataFrame rounds while more than core_edges edges are left; the
    rest goes in one task. A round's vertices are smallest in (degree, salt, id) among their
    neighbours, so no two are adjacent and they can go together."""
    ship_package(edges.sparkSession)
    pairs = edges.select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b")).where("a <> b").distinct()
    left = materialize(pairs, "skeleton")
    removed = []
    while left.count() > core_edges:
        both = left.union(left.select("b", "a"))
        key = F.struct(F.count("*").alias("degree"), F.xxhash64("a").alias("salt"), F.first("a").alias("id"))
        keys = materialize(both.groupBy("a").agg(key.alias("key")), "keys")
        rival = both.join(keys.select(F.col("a").alias("b"), F.col("key").alias("other")), "b").groupBy("a").agg(F.min("other").alias("rival"))
        chosen = materialize(keys.join(rival, "a").where("key < rival").select("a"), "chosen")
        bag = materialize(both.join(chosen, "a").groupBy("a").agg(F.sort_array(F.collect_list("b")).alias("near")), "near")
        fill = bag.select(F.explode("near").alias("a"), "near").select("a", F.explode("near").alias("b")).where("a < b")
        kept = left.join(chosen, "a", "left_anti").join(chosen.withColumnRenamed("a", "b"), "b", "left_anti").select("a", "b")
        following = materialize(kept.union(fill).distinct(), "skeleton")
        discard(left, keys)
        removed.append(bag.withColumn("turn", F.lit(len(removed))))
        left = following

    turns = len(removed)

    def core(_, pdf: pd.DataFrame) -> pd.DataFrame:
        sequence, number = intask.round_order(intask.adjacency(zip(pdf["a"].tolist(), pdf["b"].tolist())))
        return pd.DataFrame([(v, near, number[v] + turns) for v, near in sequence], columns=["a", "near", "turn"])

    rows = left.groupBy().applyInPandas(core, "a long, near array<long>, turn int")
    for part in removed:
        rows = rows.union(part.select("a", "near", "turn"))
    rows = materialize(rows, "sequence")
    # A vertex whose neighbours have all gone without leaving it an edge goes last.
    alone = edges.select(F.explode(F.array("u", "v")).alias("a")).distinct().join(rows.select("a"), "a", "left_anti")
    rows = rows.union(alone.select("a", F.array().cast("array<long>").alias("near"), F.lit(1 << 30).alias("turn")))
    return _annotated(materialize(rows, "sequence"), edges, largest)


def _annotated(sequence: DataFrame, edges: DataFrame, largest: int) -> DataFrame:
    found = components(edges.select(F.col("u").alias("a"), F.col("v").alias("b"))).withColumnRenamed("node", "a")

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["turn", "a"])
        return annotate([(int(a), list(near)) for a, near in zip(pdf["a"], pdf["near"])], int(key[0]), largest)

    return materialize(sequence.join(found, "a").groupBy("component").applyInPandas(run, BAGS), "bags")


def _sequence(near: dict, method: str, last: set | None = None) -> list:
    return intask.round_order(near, last)[0] if method == "rounds" else intask.strict_order(near, last=last)


def eliminate_partitioned(edges: DataFrame, regions: DataFrame, largest: int = 0, method: str = "strict") -> DataFrame:
    """Elimination by regions(v, region): the inside of every region goes first, one task a
    region in parallel; the vertices with an edge to another region, joined by what the
    regions leave between them, go last in one task. No other task sees more than a region.
    largest, method: as in decompose."""
    ship_package(edges.sparkSession)
    of = regions.select("v", "region")
    kind = of.schema["region"].dataType.simpleString()
    placed = edges.select("u", "v").join(of.select(F.col("v").alias("u"), F.col("region").alias("ru")), "u").join(of.select("v", F.col("region").alias("rv")), "v")
    placed = materialize(placed, "placed")
    crossing = placed.where("ru <> rv")
    border = crossing.select("ru", F.col("u").alias("x")).union(crossing.select("rv", "v")).distinct()

    def interior(key, pdf: pd.DataFrame, outside: pd.DataFrame) -> pd.DataFrame:
        near = intask.adjacency(zip(pdf["u"].tolist(), pdf["v"].tolist()))
        keep = set(outside["x"].tolist()) & near.keys()
        sequence = _sequence(near, method, keep)
        left = set()
        for a, b in zip(pdf["u"].tolist(), pdf["v"].tolist()):
            if a in keep and b in keep:
                left.add((min(a, b), max(a, b)))
        for v, around in sequence:
            if all(a in keep for a in around):
                left |= {(a, b) for i, a in enumerate(around) for b in around[i + 1 :]}
        rows = [(key[0], v, around, i, None, None) for i, (v, around) in enumerate(sequence)] + [(key[0], None, None, 0, a, b) for a, b in left]
        frame = pd.DataFrame(rows, columns=["ru", "a", "near", "turn", "x", "y"])
        for c in ("a", "x", "y"):
            frame[c] = frame[c].astype("Int64")
        return frame

    inside = placed.where("ru = rv").select("ru", "u", "v")
    out = materialize(inside.groupBy("ru").cogroup(border.groupBy("ru")).applyInPandas(interior, f"ru {kind}, a long, near array<long>, turn int, x long, y long"), "interior")
    outer = out.where("x is not null").select(F.col("x").alias("u"), F.col("y").alias("v")).union(placed.where("ru <> rv").select("u", "v")).distinct()

    def core(_, pdf: pd.DataFrame) -> pd.DataFrame:
        sequence = _sequence(intask.adjacency(zip(pdf["u"].tolist(), pdf["v"].tolist())), method)
        return pd.DataFrame([(v, near, i) for i, (v, near) in enumerate(sequence)], columns=["a", "near", "turn"])

    last = materialize(outer.groupBy().applyInPandas(core, "a long, near array<long>, turn int"), "sequence")
    sequence = out.where("a is not null").select("ru", "a", "near", "turn")
    # A vertex whose edges are all loops has a tree of its own.
    alone = edges.where("u = v").select(F.col("u").alias("a")).distinct().join(sequence.select("a").union(last.select("a")), "a", "left_anti")
    alone = alone.join(of.select(F.col("v").alias("a"), F.col("region").alias("ru")), "a").select("ru", "a", F.array().cast("array<long>").alias("near"), F.lit(1 << 30).alias("turn"))
    places = last.select("a", "turn").join(of.withColumnRenamed("v", "a"), "a").select(F.col("region").alias("ru"), "a", "turn")
    return _joined(sequence.union(alone), places, last, largest)


#: Ranks of the vertices between regions start here; those inside count from 0 in every region.
OUTER = 1 << 40
_PART = "v long, rank long, bag array<long>, parent long, depth int, level int, root long, head long, pos int, light int, size long, subtree long, least long, over long"


def _joined(inside: DataFrame, places: DataFrame, last: DataFrame, largest: int) -> DataFrame:
    """Bags of a sequence made by regions: inside(ru, a, near, turn), the border's vertices
    places(ru, a, turn) by region and its sequence last(a, near, turn). A region makes its own
    trees, the task of the border sees one row for each of these, and what it adds to a tree
    (depth, root, heavy path) goes to its vertices by a join. rank orders the vertices of a
    region and, after all of these, the border's."""
    names = [x.split()[0] for x in _PART.split(", ")]

    def rows_of(tree, subtree, least):
        rows = [
            (v, tree.rank[v], [v, *tree.up[v]], tree.parent[v], tree.depth[v], tree.level[v], tree.root[v], tree.head[v], tree.pos[v], tree.light[v], tree.size[v], subtree[v], least[tree.root[v]], next(iter(tree.up[v]), None) if tree.parent[v] is None else None)
            for v in tree.order
        ]
        frame = pd.DataFrame(rows, columns=names)
        for c in ("parent", "over"):
            frame[c] = pd.array([r[names.index(c)] for r in rows], dtype="Int64")
        return frame

    def leasts(tree, own: dict):
        least: dict = {}
        for v in tree.order:
            r = tree.root[v]
            least[r] = min(least.get(r, v), own.get(v, v))
        return least

    def region(_, pdf: pd.DataFrame, border: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["turn", "a"])
        tree = intask.Tree([(v, near.tolist()) for v, near in zip(pdf["a"].tolist(), pdf["near"])], dict(zip(border["a"].tolist(), border["turn"].tolist())))
        return rows_of(tree, tree.cut(largest), leasts(tree, {}))

    parts = materialize(inside.groupBy("ru").cogroup(places.groupBy("ru")).applyInPandas(region, _PART), "parts")
    hung = parts.where("over is not null").select("v", F.array("over").alias("near"), F.lit(-1).alias("turn"), "size", "level", "least")
    given = hung.union(last.select("a", "near", "turn", F.lit(0), F.lit(0), "a"))

    def top(_, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["turn", "v"])
        of = pdf[pdf["turn"] < 0]
        stands = dict(zip(of["v"].tolist(), zip(of["size"].tolist(), of["level"].tolist())))
        tree = intask.Tree([(v, near.tolist()) for v, near in zip(pdf["v"].tolist(), pdf["near"])], hung=stands)
        frame = rows_of(tree, tree.cut(largest), leasts(tree, dict(zip(of["v"].tolist(), of["least"].tolist()))))
        frame["over"] = pd.array([1 if v in stands else None for v in tree.order], dtype="Int64")
        frame["rank"] += OUTER
        return frame

    tops = materialize(given.groupBy().applyInPandas(top, _PART), "tops")
    own = tops.where("over is null").drop("over")
    at = tops.where("over is not null").select(F.col("v").alias("root"), F.col("parent").alias("t_parent"), F.col("depth").alias("t_depth"), F.col("root").alias("t_root"), F.col("head").alias("t_head"), F.col("pos").alias("t_pos"), F.col("light").alias("t_light"), F.col("subtree").alias("t_subtree"), F.col("least").alias("t_least"))
    on, add = F.col("head") == F.col("root"), lambda c: (F.col(c) + F.coalesce(f"t_{c}", F.lit(0))).cast("int").alias(c)
    moved = parts.join(at, "root", "left").select(
        F.coalesce("t_least", "least").alias("component"),
        "v",
        "rank",
        "bag",
        F.coalesce("parent", F.when(F.col("v") == F.col("root"), F.col("t_parent"))).alias("parent"),
        add("depth"),
        "level",
        F.coalesce("t_root", "root").alias("root"),
        F.when(on, F.coalesce("t_head", "head")).otherwise(F.col("head")).alias("head"),
        (F.col("pos") + F.when(on, F.coalesce("t_pos", F.lit(0))).otherwise(0)).cast("int").alias("pos"),
        add("light"),
        "size",
        F.when(F.col("subtree") == F.col("root"), F.coalesce("t_subtree", "subtree")).otherwise(F.col("subtree")).alias("subtree"),
    )
    return materialize(moved.union(own.select(F.col("least").alias("component"), *[c for c in moved.columns[1:]])), "bags")


def tree_stats(bags: DataFrame) -> DataFrame:
    """width: largest bag less one; height_depth: largest depth; height_nodes: that plus one."""
    return bags.agg(
        F.count("*").alias("n"),
        (F.max(F.size("bag")) - 1).alias("width"),
        F.max("depth").alias("height_depth"),
        (F.max("depth") + 1).alias("height_nodes"),
        F.max("level").alias("levels"),
        F.count_distinct("root").alias("roots"),
    )


def validate_tree(edges: DataFrame, bags: DataFrame) -> DataFrame:
    """(condition, violations): the three conditions of a tree decomposition, and that all
    members of a bag are its vertex or ancestors of it."""
    flat = bags.select("v", "parent", F.explode("bag").alias("member"))
    vertices = edges.select(F.explode(F.array("u", "v")).alias("member")).distinct()
    uncovered = vertices.join(flat.select("member").distinct(), "member", "left_anti").agg(F.count("*").alias("violations"))
    x, y = flat.select(F.col("v").alias("b"), F.col("member").alias("u")), flat.select(F.col("v").alias("b"), F.col("member").alias("v"))
    together = x.join(y, "b").select("u", "v").distinct()
    apart = edges.select("u", "v").distinct().join(together, ["u", "v"], "left_anti").agg(F.count("*").alias("violations"))
    above = flat.select(F.col("v").alias("parent"), "member", F.lit(1).alias("linked"))
    spread = flat.join(above, ["parent", "member"], "left").groupBy("member").agg((F.count("*") - F.count("linked")).alias("pieces"))
    torn = spread.where("pieces <> 1").agg(F.count("*").alias("violations"))
    ranks = bags.select(F.col("v").alias("member"), F.col("rank").alias("other"))
    low = flat.join(bags.select("v", "rank"), "v").join(ranks, "member").where("member <> v and other <= rank").agg(F.count("*").alias("violations"))
    parts = [("vertices covered", uncovered), ("edges covered", apart), ("bags of a vertex connected", torn), ("members above their vertex", low)]
    out = None
    for name, part in parts:
        row = part.select(F.lit(name).alias("condition"), "violations")
        out = row if out is None else out.union(row)
    return out


def lca(bags: DataFrame, pairs: DataFrame) -> DataFrame:
    """(qid, lca) of pairs(qid, s, t); null across roots or for unknown vertices."""
    from lcroute.operators.query import meeting

    return pairs.select("qid").join(meeting(bags, pairs).select("qid", "lca"), "qid", "left")
