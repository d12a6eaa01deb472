"""The frontier tree: for every vertex and each other member of its bag the Pareto set of
(label mask, distance) between them, as exploded rows.

Columns: v, u (the member, above v), dir (0: from v to u; 1: from u to v, directed graphs
only), mask, dist, and how the entry came about: via, m1, m2, eid.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, functions as F

from lcroute.plans import intask
from lcroute.session import discard, materialize, ship_package

ROWS = "component long, subtree long, v long, u long, dir int, mask long, dist long, via long, m1 long, m2 long, eid long, done boolean"
#: Tasks among which the searches of one component are dealt.
SEARCH_PARTS = 32
#: Joins of bag pairs that the level-parallel builder leaves to one task a component.
NARROW = 20_000
_COLUMNS = [c.split()[0] for c in ROWS.split(", ")]


def _flatten(component, subtree, f: dict, pairs, done: bool, directed: bool) -> list[tuple]:
    out = []
    for v, u in pairs:
        for way, key in ((0, (v, u)), (1, (u, v))) if directed else ((0, (v, u)),):
            out += [(component, subtree, v, u, way, m, d, via, m1, m2, eid, done) for d, m, via, m1, m2, eid in f.get(key, ())]
    return out


def _gather(rows: pd.DataFrame, directed: bool) -> dict:
    """Frontiers from exploded rows: each pair once in the way it is stored, of directed
    graphs both of its ways."""
    f: dict = {}
    for v, u, way, m, d, via, m1, m2, eid in zip(*(rows[c].tolist() for c in ("v", "u", "dir", "mask", "dist", "via", "m1", "m2", "eid"))):
        f.setdefault((v, u) if way == 0 else (u, v), []).append((d, m, via, m1, m2, eid))
    return {k: intask.prune(e) for k, e in f.items()}


def _up(order, up, f: dict, directed: bool) -> None:
    if directed:
        intask.partials(order, up, f)
    else:
        intask.rise(order, up, f)


def _down(order, up, f: dict, directed: bool) -> None:
    if directed:
        intask.completes(reversed(order), up, f, directed)
    else:
        intask.sink(reversed(order), up, f)


def seed_frontiers(edges: DataFrame) -> DataFrame:
    """(u, v, mask, dist): initial frontiers, the pruned set of parallel edges of a pair."""
    from lcroute.functions.frontier import frontier_prune_rows

    return frontier_prune_rows(edges.select("u", "v", "mask", F.col("w").alias("dist")), ["u", "v"])


def around(bags: DataFrame, ends: DataFrame) -> DataFrame:
    """The bags of the core and of the subtrees that hold one of ends(v): all that the climbs
    from these vertices meet."""
    held = bags.where("subtree <> -1").join(F.broadcast(ends.select("v").distinct()), "v", "left_semi").select("subtree").distinct()
    return bags.where("subtree = -1").union(bags.where("subtree <> -1").join(F.broadcast(held), "subtree", "left_semi").select(*bags.columns))


def near(ftree: DataFrame, bags: DataFrame, ends: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The part of an index made by build that the climbs from ends(v) meet, as tables of its
    own: one scan of the index instead of a shuffle of it for each of their steps."""
    met = materialize(around(bags, ends), "near-bags")
    held = met.select("subtree").distinct()
    return materialize(ftree.join(F.broadcast(held), "subtree", "left_semi"), "near"), met


def build(edges: DataFrame, bags: DataFrame, directed: bool = False, only: DataFrame | None = None) -> DataFrame:
    """Build the frontier tree over bags.

    Up: each subtree of the bags' cut is one task, which eliminates its vertices and emits
    what it leaves between the members of its top bag. Core: one task per component takes
    these and the core's edges and completes its frontiers. Down: each subtree gets the
    complete frontiers among its top bag, the only ones that cross its border, and completes
    its own. With bags that are all core (largest=0) this is the sequential build. With only,
    bags as around gives them, the other subtrees go up, so that what is built is complete,
    but don't come down again.
    """
    ship_package(edges.sparkSession)
    info = bags.select(F.col("v").alias("x"), "rank", "component", "subtree")
    ranked = edges.join(info.select(F.col("x").alias("u"), F.col("rank").alias("ru"), F.col("subtree").alias("su"), "component"), "u").join(
        info.select(F.col("x").alias("v"), F.col("rank").alias("rv"), F.col("subtree").alias("sv")), "v"
    )
    lower = F.col("ru") < F.col("rv")
    placed = ranked.select(
        "component",
        F.when(lower, F.col("su")).otherwise(F.col("sv")).alias("subtree"),
        F.when(lower, F.col("u")).otherwise(F.col("v")).alias("v"),
        F.when(lower, F.col("v")).otherwise(F.col("u")).alias("u"),
        F.when(lower, F.lit(0)).otherwise(F.lit(1)).alias("dir") if directed else F.lit(0).alias("dir"),
        "mask",
        F.col("w").alias("dist"),
        F.lit(-1).cast("long").alias("via"),
        F.lit(0).cast("long").alias("m1"),
        F.lit(0).cast("long").alias("m2"),
        "eid",
        F.lit(False).alias("done"),
    )
    placed = materialize(placed, "placed")
    tree = bags.select("component", "subtree", "v", "rank", "bag")
    if only is None:
        tree = tree.withColumn("down", F.lit(True))
    else:
        chosen = materialize(only.where("subtree <> -1").select("subtree").distinct(), "chosen")
        tree = tree.join(F.broadcast(chosen.withColumn("down", F.lit(True))), "subtree", "left").select("component", "subtree", "v", "rank", "bag", F.coalesce("down", F.lit(False)).alias("down"))
        bags = only

    def shape(pdf):
        pdf = pdf.sort_values("rank")
        order = [int(v) for v in pdf["v"]]
        return order, {int(v): [int(x) for x in bag[1:]] for v, bag in zip(pdf["v"], pdf["bag"])}

    def upward(key, tree_rows, edge_rows):
        order, up = shape(tree_rows)
        f = _gather(edge_rows, directed)
        own = set(order)
        _up(order, up, f, directed)
        rows = _flatten(int(key[0]), int(key[1]), f, [(v, u) for v in order for u in up[v]], False, directed) if tree_rows["down"].iloc[0] else []
        outside = [k for k in f if k[0] not in own and k[1] not in own]
        if directed:  # both ways of a pair go together
            outside = {tuple(sorted(k)) for k in outside}
        return pd.DataFrame(rows + _flatten(int(key[0]), -1, f, sorted(outside), False, directed), columns=_COLUMNS)

    def core(key, tree_rows, rows):
        order, up = shape(tree_rows)
        f = _gather(rows, directed)
        _up(order, up, f, directed)
        _down(order, up, f, directed)
        return pd.DataFrame(_flatten(int(key[0]), -1, f, [(v, u) for v in order for u in up[v]], True, directed), columns=_COLUMNS)

    def downward(key, tree_rows, rows):
        order, up = shape(tree_rows)
        f = _gather(rows, directed)
        _down(order, up, f, directed)
        return pd.DataFrame(_flatten(int(key[0]), int(key[1]), f, [(v, u) for v in order for u in up[v]], True, directed), columns=_COLUMNS)

    at = ["component", "subtree"]
    # Subtrees are few rows and much work: a given number of partitions isn't merged by bytes.
    spark = edges.sparkSession
    parts = max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    low = tree.where("subtree <> -1").repartition(parts, *at)
    risen = low.groupBy(*at).cogroup(placed.where("subtree <> -1").repartition(parts, *at).groupBy(*at)).applyInPandas(upward, ROWS)
    risen = materialize(risen, "partial")
    top = tree.where("subtree = -1").groupBy("component").cogroup(placed.where("subtree = -1").union(risen.where("subtree = -1")).groupBy("component")).applyInPandas(core, ROWS)
    top = materialize(top, "core")
    # The pairs among the top bag of each subtree, owner first.
    heads = bags.where("v = subtree").select("component", "subtree", F.slice("bag", 2, 1 << 20).alias("m"))
    border = heads.select("component", "subtree", "m", F.posexplode("m").alias("i", "v")).select("component", "subtree", "v", F.explode(F.slice("m", F.col("i") + 2, F.greatest(F.lit(0), F.size("m") - F.col("i") - 1))).alias("u"))
    given = border.join(top.drop("component", "subtree"), ["v", "u"]).select(*_COLUMNS)
    sunk = low.where("down").groupBy(*at).cogroup(risen.where("subtree <> -1").union(given).repartition(parts, *at).groupBy(*at)).applyInPandas(downward, ROWS)
    return materialize(top.union(sunk).drop("done"), "ftree")


def partial_only(edges: DataFrame, bags: DataFrame, directed: bool = False) -> DataFrame:
    """Frontiers after the bottom-up phase alone (for the invariants of the build)."""
    ship_package(edges.sparkSession)

    def run(key, tree_rows, edge_rows):
        tree_rows = tree_rows.sort_values("rank")
        order = [int(v) for v in tree_rows["v"]]
        up = {int(v): [int(x) for x in bag[1:]] for v, bag in zip(tree_rows["v"], tree_rows["bag"])}
        f = intask.seed(list(zip(*(edge_rows[c].tolist() for c in ("eid", "u", "v", "w", "mask")))), directed)
        intask.partials(order, up, f)
        return pd.DataFrame(_flatten(int(key[0]), -1, f, [(v, u) for v in order for u in up[v]], False, directed), columns=_COLUMNS)

    placed = edges.join(bags.select(F.col("v").alias("u"), F.col("component").alias("part")), "u")
    return bags.groupBy("component").cogroup(placed.groupBy("part")).applyInPandas(run, ROWS)


def _least(rows: DataFrame) -> DataFrame:
    """Frontiers of (a, b, dir) from entries with their origin: one entry a mask before and
    after the shuffle, then the prune of the few that meet."""
    origin = F.struct("dist", "via", "m1", "m2", "eid")
    least = rows.groupBy("a", "b", "dir", "mask").agg(F.min(origin).alias("o"))
    entry = F.struct(F.col("o.dist").alias("dist"), "mask", F.col("o.via").alias("via"), F.col("o.m1").alias("m1"), F.col("o.m2").alias("m2"), F.col("o.eid").alias("eid"))
    # In the order of distance and mask whatever dominates an entry comes before it.
    sorted_ = least.groupBy("a", "b", "dir").agg(F.array_sort(F.collect_list(entry)).alias("f"))
    kept = F.filter("f", lambda x, i: ~F.exists(F.slice("f", 1, i), lambda y: y["mask"].bitwiseAND(F.bitwise_not(x["mask"])) == 0))
    return sorted_.select("a", "b", "dir", F.inline(kept)).select("a", "b", "dir", "mask", "dist", "via", "m1", "m2", "eid")


def build_levels(edges: DataFrame, bags: DataFrame, level: str = "level", directed: bool = False, narrow: int = NARROW) -> DataFrame:
    """Level-parallel build with DataFrame joins: all vertices of a level together, and each
    pair of a bag on its own shuffle key, so that neither a wide level nor a wide bag is one
    task's work. Entries know their origin, as those of build do.

    A level joins what its own vertices hold and writes the results with the level that they
    are for; going down, a finished pair is written once for each vertex whose bag holds it.
    These tables are sorted by level, so that a level reads the row groups that are meant for
    it: every row is written and read once a phase. The levels from the first one on above which there are at most `narrow`
    joins left are one task a component, for they are as many as the tree is high.
    """
    ship_package(edges.sparkSession)
    info = bags.select(F.col("v").alias("x"), F.col(level).alias("level"), "rank")
    e = edges.join(info.select(F.col("x").alias("u"), F.col("rank").alias("ru"), F.col("level").alias("lu")), "u").join(info.select(F.col("x").alias("v"), F.col("rank").alias("rv"), F.col("level").alias("lv")), "v")
    first = F.col("ru") < F.col("rv")
    none = F.lit(0).cast("long")
    seeds = e.select(
        F.when(first, F.col("lu")).otherwise(F.col("lv")).alias("at"),
        F.when(first, F.col("u")).otherwise(F.col("v")).alias("a"),
        F.when(first, F.col("v")).otherwise(F.col("u")).alias("b"),
        F.when(first, F.lit(0)).otherwise(F.lit(1)).alias("dir") if directed else F.lit(0).alias("dir"),
        "mask",
        F.col("w").alias("dist"),
        F.lit(-1).cast("long").alias("via"),
        none.alias("m1"),
        none.alias("m2"),
        "eid",
    )
    members = bags.select("v", F.col(level).alias("level"), F.slice("bag", 2, 1 << 20).alias("m")).select("v", "level", "m", F.posexplode("m").alias("i", "a"))
    pairs = members.select("v", "level", "a", F.explode(F.slice("m", F.col("i") + 2, F.greatest(F.lit(0), F.size("m") - F.col("i") - 1))).alias("b"))
    # A pair belongs to its lower vertex; `at` is that one's level.
    pairs = materialize(pairs.join(info.select(F.col("x").alias("a"), F.col("level").alias("at")), "a"), "triangles")
    joins = {r["level"]: r["n"] for r in pairs.groupBy("level").agg(F.count("*").alias("n")).collect()}
    top = bags.agg(F.max(level)).first()[0]
    split, left = top + 1, 0
    while split > 1 and left + joins.get(split - 1, 0) <= narrow:
        split -= 1
        left += joins.get(split, 0)
    gains = [materialize(seeds.sortWithinPartitions("at"), "seeds")]
    own: dict = {}
    ways = [(0, 1, 0, "a", "b"), (1, 1, 0, "b", "a")] if directed else [(0, 0, 0, "a", "b")]
    columns = ["a", "b", "dir", "mask", "dist", "via", "m1", "m2", "eid"]

    def arrived(low: int, high: int) -> DataFrame:
        rows = [g.where(F.col("at").between(low, high)).select(*columns) for g in gains]
        out = rows[0]
        for r in rows[1:]:
            out = out.union(r)
        return _least(out)

    def held(rows: DataFrame, way: int, end: str, name: str) -> DataFrame:
        return rows.where(F.col("dir") == way).select(F.col("a").alias("v"), F.col("b").alias(end), F.col("mask").alias(f"m{name}"), F.col("dist").alias(f"d{name}"))

    for l in range(1, split):
        own[l] = materialize(arrived(l, l), "level")
        now = pairs.where(F.col("level") == l).drop("level")
        for way, into, out, start, end in ways:
            met = now.join(held(own[l], into, start, "x"), ["v", start]).join(held(own[l], out, end, "y"), ["v", end])
            found = met.select("at", "a", "b", F.lit(way).alias("dir"), F.col("mx").bitwiseOR(F.col("my")).alias("mask"), (F.col("dx") + F.col("dy")).alias("dist"), F.col("v").alias("via"), F.col("mx").alias("m1"), F.col("my").alias("m2"), none.alias("eid"))
            gains.append(materialize(found.sortWithinPartitions("at"), "gains"))

    parts = bags.select(F.col("v").alias("x"), "component", F.col(level).alias("lx")).where(F.col("lx") >= split)

    def core(key, tree_rows, rows):
        tree_rows = tree_rows.sort_values("rank")
        order = [int(v) for v in tree_rows["v"]]
        up = {int(v): [int(x) for x in bag[1:]] for v, bag in zip(tree_rows["v"], tree_rows["bag"])}
        f = _gather(rows, directed)
        _up(order, up, f, directed)
        _down(order, up, f, directed)
        return pd.DataFrame(_flatten(0, 0, f, [(v, u) for v in order for u in up[v]], True, directed), columns=_COLUMNS)

    reached = arrived(split, top).join(parts.select(F.col("x").alias("a"), F.col("component").alias("part")), "a")
    reached = reached.select("part", F.col("a").alias("v"), F.col("b").alias("u"), *columns[2:])
    narrow_tree = bags.where(F.col(level) >= split).select("component", "v", "rank", "bag")
    done = narrow_tree.groupBy("component").cogroup(reached.groupBy("part")).applyInPandas(core, ROWS)
    done = materialize(done.select(F.col("v").alias("a"), F.col("u").alias("b"), *columns[2:]), "core")
    finished = [done]
    inner = [materialize(pairs.where(F.col("level") < split).join(done, ["a", "b"]).select("level", "v", "a", "b", F.col("dir").alias("way"), F.col("mask").alias("mi"), F.col("dist").alias("di")).sortWithinPartitions("level"), "inner")]
    for l in range(split - 1, 0, -1):
        rows = [i.where(F.col("level") == l).drop("level") for i in inner]
        around = rows[0]
        for r in rows[1:]:
            around = around.union(r)
        grown_ = own[l]
        for far, near in (("b", "a"), ("a", "b")):
            # v to the near one: by the far one, and from that along the finished pair (or, of
            # a directed graph, the same against the arcs).
            for way in (0, 1) if directed else (0,):
                along = 0 if (far == "a") == (way == 0) else 1
                met = around.where(F.col("way") == (along if directed else 0)).join(held(own[l], way, far, "o"), ["v", far])
                ends = (F.col("mo"), F.col("mi")) if way == 0 else (F.col("mi"), F.col("mo"))
                found = met.select(F.col("v").alias("a"), F.col(near).alias("b"), F.lit(way).alias("dir"), F.col("mi").bitwiseOR(F.col("mo")).alias("mask"), (F.col("di") + F.col("do")).alias("dist"), F.col(far).alias("via"), ends[0].alias("m1"), ends[1].alias("m2"), none.alias("eid"))
                grown_ = grown_.union(found)
        complete = materialize(_least(grown_), "complete")
        finished.append(complete)
        if l > 1:
            inner.append(materialize(pairs.where((F.col("level") < l) & (F.col("at") == l)).join(complete, ["a", "b"]).select("level", "v", "a", "b", F.col("dir").alias("way"), F.col("mask").alias("mi"), F.col("dist").alias("di")).sortWithinPartitions("level"), "inner"))
    out = finished[0]
    for f in finished[1:]:
        out = out.union(f)
    out = materialize(out.select(F.col("a").alias("v"), F.col("b").alias("u"), *columns[2:]), "ftree")
    discard(pairs, *gains, *own.values(), *finished, *inner)
    return out


def by_definition(edges: DataFrame, bags: DataFrame, masks: list[int], directed: bool = False) -> DataFrame:
    """The strawman: a label-filtered search per bag vertex and mask, then a prune. The
    vertices are dealt to SEARCH_PARTS tasks, each with the edges of its component."""
    ship_package(edges.sparkSession)

    def run(key, tree_rows, edge_rows):
        arcs = intask.arcs_of(list(zip(*(edge_rows[c].tolist() for c in ("eid", "u", "v", "w", "mask")))), directed)
        back = intask.arcs_of([(e, b, a, w, m) for e, a, b, w, m in zip(*(edge_rows[c].tolist() for c in ("eid", "u", "v", "w", "mask")))], directed)
        f: dict = {}
        for v, bag in zip(tree_rows["v"], tree_rows["bag"]):
            ends = [int(u) for u in bag[1:]]
            for way, graph in ((0, arcs), (1, back)) if directed and ends else ((0, arcs),) if ends else ():
                for u, found in intask.for_every_mask(graph, int(v), masks, ends).items():
                    f[int(v), u, way] = found
        rows = [(v, u, way, m, d) for (v, u, way), e in f.items() for d, m, *_ in intask.prune(e)]
        return pd.DataFrame(rows, columns=["v", "u", "dir", "mask", "dist"])

    placed = edges.join(bags.select(F.col("v").alias("u"), F.col("component").alias("part")), "u")
    placed = placed.withColumn("deal", F.explode(F.sequence(F.lit(0), F.lit(SEARCH_PARTS - 1))))
    dealt = bags.withColumn("deal", F.pmod(F.xxhash64("v"), F.lit(SEARCH_PARTS)).cast("int"))
    return dealt.groupBy("component", "deal").cogroup(placed.groupBy("part", "deal")).applyInPandas(run, "v long, u long, dir int, mask long, dist long")


def frontier_stats(ftree: DataFrame) -> DataFrame:
    """rho: largest frontier, rho_avg: mean over stored pairs, pairs, entries, logical bytes."""
    per = ftree.groupBy("v", "u", "dir").agg(F.count("*").alias("n"))
    return per.agg(F.max("n").alias("rho"), F.avg("n").alias("rho_avg"), F.count("*").alias("pairs"), F.sum("n").alias("entries"), (F.sum("n") * 16).alias("bytes"))


def write_index(ftree: DataFrame, bags: DataFrame, path: str) -> None:
    """Store an index as Parquet: rows of a subtree together and sorted as the climb reads."""
    order = bags.select("v", "head", "pos")
    ftree.join(order, "v").repartitionByRange("subtree", "head").sortWithinPartitions("head", "pos", "v", "u", "dist").write.parquet(f"{path}/ftree")
    bags.repartitionByRange("head", "pos").sortWithinPartitions("head", "pos").write.parquet(f"{path}/bags")


def read_index(spark, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/ftree").drop("head", "pos"), spark.read.parquet(f"{path}/bags")
