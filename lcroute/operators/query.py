"""Queries over the frontier tree: climbs to the lowest common ancestor.

queries(qid, s, t, mask) -> answers(qid, dist); dist is null where t can't be reached.

A climb keeps the distances from its end to the members of the current bag. Stepping to the
parent extends only to the members gained there, through the shared ones; at the lowest
common ancestor both sides meet. All bags of a climb are fetched by range joins over heavy
paths, all pairs it needs by one equi-join on (owner, other), filtered by the query's mask
before anything is shuffled.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window, functions as F

from lcroute.session import ship_package


def meeting(bags: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, s, t, lca, ranges): the heavy-path stretches of both climbs. Queries whose ends
    are unknown or in different trees are left out. The number of hops is that of light
    edges on a path, at most log2 n, read from the bags."""
    hops = (bags.agg(F.max("light")).first()[0] or 0) * 2 + 1
    tops = bags.select(F.col("v").alias("head"), F.col("depth").alias("top_depth"), F.col("parent").alias("over"))
    info = bags.select("v", "root", "head", "pos").join(tops, "head")

    def at(name):
        return info.select(F.col("v").alias(name), *[F.col(c).alias(f"{name}_{c}") for c in ("root", "head", "pos", "top_depth", "over")])

    state = queries.select("qid", "s", "t", F.col("s").alias("a"), F.col("t").alias("b"))
    state = state.join(at("a"), "a").join(at("b"), "b").where("a_root = b_root")
    state = state.withColumn("ranges", F.array().cast("array<struct<side:string,head:bigint,low:int,high:int>>"))
    lifted = info.select(F.col("v").alias("n_v"), F.col("head").alias("n_head"), F.col("pos").alias("n_pos"), F.col("top_depth").alias("n_top"), F.col("over").alias("n_over"))
    for _ in range(hops):
        apart = F.col("a_head") != F.col("b_head")
        up_a = apart & (F.col("a_top_depth") >= F.col("b_top_depth"))
        up_b = apart & (F.col("a_top_depth") < F.col("b_top_depth"))
        state = state.withColumn("up_a", up_a).withColumn("up_b", up_b)
        state = state.join(lifted, F.col("n_v") == F.when(F.col("up_a"), F.col("a_over")).when(F.col("up_b"), F.col("b_over")), "left")
        stretch = lambda side, x: F.array(F.struct(F.lit(side).alias("side"), F.col(f"{x}_head").alias("head"), F.lit(0).alias("low"), F.col(f"{x}_pos").alias("high")))
        state = state.withColumn("ranges", F.when(F.col("up_a"), F.concat("ranges", stretch("s", "a"))).when(F.col("up_b"), F.concat("ranges", stretch("t", "b"))).otherwise(F.col("ranges")))
        moved = {}
        for x in ("a", "b"):
            go = F.col(f"up_{x}")
            for c, n in (("head", "n_head"), ("pos", "n_pos"), ("top_depth", "n_top"), ("over", "n_over")):
                moved[f"{x}_{c}"] = F.when(go, F.col(n)).otherwise(F.col(f"{x}_{c}"))
        state = state.withColumns(moved).drop("n_v", "n_head", "n_pos", "n_top", "n_over", "up_a", "up_b")
    low = F.least("a_pos", "b_pos")
    last = lambda side, x: F.struct(F.lit(side).alias("side"), F.col(f"{x}_head").alias("head"), low.alias("low"), F.col(f"{x}_pos").alias("high"))
    state = state.select("qid", "s", "t", F.col("a_head").alias("head"), low.alias("pos"), F.concat("ranges", F.array(last("s", "a"), last("t", "b"))).alias("ranges"))
    return state.join(bags.select("head", "pos", F.col("v").alias("lca")), ["head", "pos"]).select("qid", "s", "t", "lca", "ranges")


def chain_rows(bags: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, side, depth, v, bag, below): the bags of both climbs from their ends to the LCA;
    below is the bag of the step before, null at the start."""
    met = meeting(bags, queries).select("qid", F.explode("ranges").alias("r")).select("qid", "r.side", "r.head", "r.low", "r.high")
    rows = met.join(bags.select("head", "pos", "depth", "v", "bag"), "head").where("pos between low and high")
    step = Window.partitionBy("qid", "side").orderBy(F.desc("depth"))
    return rows.select("qid", "side", "depth", "v", "bag", F.lag("bag").over(step).alias("below"))


def needed_pairs(chains: DataFrame, gained_only: bool = True) -> DataFrame:
    """(qid, side, depth, w, u, owner, other): distance w -> u is needed at that step. The
    owner of a pair is its member of lower rank; it may lie above the LCA."""
    shared = F.when(F.col("below").isNull(), F.array("v")).otherwise(F.array_intersect("bag", "below"))
    fresh = F.array_except("bag", shared) if gained_only else F.col("bag")
    rows = chains.select("qid", "side", "depth", "bag", shared.alias("shared"), fresh.alias("fresh"))
    rows = rows.select("qid", "side", "depth", "bag", "fresh", F.explode("shared").alias("w")).select("qid", "side", "depth", "bag", "w", F.explode("fresh").alias("u")).where("w <> u")
    first = F.array_position("bag", F.col("w")) < F.array_position("bag", F.col("u"))
    return rows.select("qid", "side", "depth", "w", "u", F.when(first, F.col("w")).otherwise(F.col("u")).alias("owner"), F.when(first, F.col("u")).otherwise(F.col("w")).alias("other"))


def masked_entries(ftree: DataFrame, pairs: DataFrame, queries: DataFrame, directed: bool = False) -> DataFrame:
    """(qid, side, depth, w, u, d): smallest allowed distance of each needed pair. On the s
    side it runs from w to u, on the t side from u to w."""
    asked = pairs.join(queries.select("qid", F.col("mask").alias("allowed")), "qid")
    along = (F.col("owner") == F.col("w")) == (F.col("side") == "s")
    asked = asked.withColumn("way", F.when(along, 0).otherwise(1) if directed else F.lit(0))
    entries = ftree.select(F.col("v").alias("owner"), F.col("u").alias("other"), F.col("dir").alias("way"), "mask", "dist")
    met = asked.join(entries, ["owner", "other", "way"]).where(F.col("mask").bitwiseAND(F.bitwise_not(F.col("allowed"))) == 0)
    return met.groupBy("qid", "side", "depth", "w", "u").agg(F.min("dist").alias("d"))


def _climb(rows: pd.DataFrame, start: dict):
    """Distances of both sides and, for each vertex, the vertex before it."""
    reach = {side: {v: 0} for side, v in start.items()}
    via: dict = {side: {} for side in start}
    for side, _, w, u, d in rows.sort_values("depth", ascending=False)[["side", "depth", "w", "u", "d"]].itertuples(index=False):
        known = reach[side]
        if w in known and known[w] + d < known.get(u, 1 << 62):
            known[u] = known[w] + d
            via[side][u] = w
    return reach, via


def _fold(batches):
    """Climbs of many queries from rows in the order of query and falling depth. Holds the two
    reaches of one query."""
    import pyarrow as pa

    schema = pa.schema([("qid", pa.int64()), ("dist", pa.int64())])
    current, reach = None, {}

    def met():
        s, t = reach["s"], reach["t"]
        return min((d + t[v] for v, d in s.items() if v in t), default=None)

    for batch in batches:
        out = []
        for qid, s, t, side, _, w, u, d in zip(*(c.to_pylist() for c in batch.columns)):
            if qid != current:
                if current is not None:
                    out.append((current, met()))
                current, reach = qid, {"s": {s: 0}, "t": {t: 0}}
            known = reach[side]
            if w in known and known[w] + d < known.get(u, 1 << 62):
                known[u] = known[w] + d
        yield pa.RecordBatch.from_pylist([{"qid": q, "dist": x} for q, x in out], schema)
    if current is not None:
        yield pa.RecordBatch.from_pylist([{"qid": current, "dist": met()}], schema)


def _ends(queries: DataFrame) -> DataFrame:
    return queries.select("qid", "s", "t", "mask")


def query_tree(ftree: DataFrame, bags: DataFrame, queries: DataFrame, engine: str = "arrow", directed: bool = False, gained_only: bool = True) -> DataFrame:
    """Answers by the masked climb. engine: "arrow" folds each query's steps in a Python
    dictionary, "hof" in a map of the aggregate function (JVM only), "sync" moves all
    queries one tree level at a time by joins."""
    ship_package(queries.sparkSession)
    ends = _ends(queries)
    rows = masked_entries(ftree, needed_pairs(chain_rows(bags, ends), gained_only), ends, directed)
    if engine == "arrow":
        steps = rows.join(ends.select("qid", "s", "t"), "qid").select("qid", "s", "t", "side", "depth", "w", "u", "d")
        found = steps.repartition("qid").sortWithinPartitions("qid", F.desc("depth")).mapInArrow(_fold, "qid long, dist long")
    elif engine == "hof":
        found = _meet(_fold_maps(rows, ends))
    elif engine == "sync":
        found = _meet(_level_steps(rows, ends))
    else:
        raise ValueError(engine)
    met = queries.select("qid", "s", "t").join(found, "qid", "left")
    return met.select("qid", F.when(F.col("s") == F.col("t"), F.lit(0).cast("long")).otherwise(F.col("dist")).alias("dist"))


def _meet(reached: DataFrame) -> DataFrame:
    """(qid, side, v, d) of both sides to (qid, dist)."""
    s, t = reached.where("side = 's'"), reached.where("side = 't'")
    both = s.select("qid", "v", F.col("d").alias("ds")).join(t.select("qid", "v", F.col("d").alias("dt")), ["qid", "v"])
    return both.groupBy("qid").agg(F.min(F.col("ds") + F.col("dt")).alias("dist"))


def _sides(ends: DataFrame) -> DataFrame:
    return ends.select("qid", F.explode(F.array(F.struct(F.lit("s").alias("side"), F.col("s").alias("v")), F.struct(F.lit("t").alias("side"), F.col("t").alias("v")))).alias("e")).select("qid", "e.side", "e.v")


def _fold_maps(rows: DataFrame, ends: DataFrame) -> DataFrame:
    steps = rows.groupBy("qid", "side").agg(F.array_sort(F.collect_list(F.struct((-F.col("depth")).alias("o"), "w", "u", "d"))).alias("steps"))
    steps = _sides(ends).join(steps, ["qid", "side"], "left")

    def relax(acc, x):
        through = F.try_element_at(acc, x["w"]) + x["d"]
        better = through.isNotNull() & (through < F.coalesce(F.try_element_at(acc, x["u"]), F.lit((1 << 62))))
        return F.when(better, F.map_concat(F.map_filter(acc, lambda k, _: k != x["u"]), F.create_map(x["u"], through))).otherwise(acc)

    reach = F.aggregate(F.coalesce("steps", F.array().cast("array<struct<o:int,w:bigint,u:bigint,d:bigint>>")), F.create_map("v", F.lit(0).cast("bigint")), relax)
    return steps.select("qid", "side", F.explode(reach).alias("v", "d"))


def _level_steps(rows: DataFrame, ends: DataFrame) -> DataFrame:
    from lcroute.session import discard, materialize

    rows = materialize(rows, "steps")
    reach = materialize(_sides(ends).withColumn("d", F.lit(0).cast("long")), "reach")
    for (depth,) in sorted(rows.select("depth").distinct().collect(), reverse=True):
        now = rows.where(F.col("depth") == depth).select("qid", "side", F.col("w").alias("v"), "u", F.col("d").alias("add"))
        more = now.join(reach, ["qid", "side", "v"]).select("qid", "side", F.col("u").alias("v"), (F.col("d") + F.col("add")).alias("d"))
        following = materialize(reach.union(more).groupBy("qid", "side", "v").agg(F.min("d").alias("d")), "reach")
        discard(reach)
        reach = following
    return reach


def query_quadratic(ftree: DataFrame, bags: DataFrame, queries: DataFrame) -> DataFrame:
    """The earlier climb: every step relaxes all members of the parent bag."""
    return query_tree(ftree, bags, queries, gained_only=False)


def work_counters(bags: DataFrame, queries: DataFrame, gained_only: bool = True) -> DataFrame:
    """(qid, bags, relaxations): the machine-independent work of each climb."""
    chains = chain_rows(bags, _ends(queries))
    steps = chains.groupBy("qid").agg(F.count("*").alias("bags"))
    relaxed = needed_pairs(chains, gained_only).groupBy("qid").agg(F.count("*").alias("relaxations"))
    return steps.join(relaxed, "qid", "left").select("qid", "bags", F.coalesce("relaxations", F.lit(0)).alias("relaxations"))


def query_segments(ftree: DataFrame, bags: DataFrame, queries: DataFrame, directed: bool = False) -> DataFrame:
    """(qid, dist, ord, a, b, mask): each answer as the index pairs that its climb uses."""
    ship_package(queries.sparkSession)
    ends = _ends(queries)
    rows = masked_entries(ftree, needed_pairs(chain_rows(bags, ends)), ends, directed)

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        first = pdf.iloc[0]
        reach, via = _climb(pdf, {"s": first["s"], "t": first["t"]})
        both = [(d + reach["t"][v], v) for v, d in reach["s"].items() if v in reach["t"]]
        out = []
        if both:
            dist, at = min(both)
            left, v = [], at
            while v != first["s"]:
                left.append((via["s"][v], v))
                v = via["s"][v]
            hops, v = left[::-1], at
            while v != first["t"]:
                hops.append((v, via["t"][v]))
                v = via["t"][v]
            out = [(first["qid"], dist, f"{i:06d}", a, b, first["mask"]) for i, (a, b) in enumerate(hops)]
        return pd.DataFrame(out, columns=["qid", "dist", "ord", "a", "b", "mask"])

    return rows.join(ends, "qid").groupBy("qid").applyInPandas(fold, "qid long, dist long, ord string, a long, b long, mask long")


def restore_paths(ftree: DataFrame, bags: DataFrame, edges: DataFrame, segments: DataFrame, directed: bool = False) -> DataFrame:
    """(qid, pos, u, v, w, mask, eid): the edges of each path in order. Every round replaces
    a segment that isn't an edge by the two that its entry joins; a masked lookup under the
    entry's own masks finds them, since entries they came from may have been pruned."""
    from lcroute.session import discard, materialize

    ranks = bags.select(F.col("v").alias("x"), "rank")
    entries = ftree.select(F.col("v").alias("owner"), F.col("u").alias("other"), F.col("dir").alias("way"), F.col("mask").alias("em"), "dist", "via", "m1", "m2", "eid")
    done, left = None, materialize(segments.select("qid", "ord", "a", "b", "mask"), "segments")
    while not left.isEmpty():
        r = left.join(ranks.select(F.col("x").alias("a"), F.col("rank").alias("ra")), "a").join(ranks.select(F.col("x").alias("b"), F.col("rank").alias("rb")), "b")
        fore = F.col("ra") < F.col("rb")
        r = r.select("qid", "ord", "a", "b", "mask", fore.alias("fore"), F.when(fore, F.col("a")).otherwise(F.col("b")).alias("owner"), F.when(fore, F.col("b")).otherwise(F.col("a")).alias("other"))
        r = r.withColumn("way", F.when(F.col("fore"), 0).otherwise(1) if directed else F.lit(0))
        m = r.join(entries, ["owner", "other", "way"]).where(F.col("em").bitwiseAND(F.bitwise_not("mask")) == 0)
        best = m.groupBy("qid", "ord", "a", "b", "fore").agg(F.min(F.struct("dist", F.bit_count("em").alias("bits"), "em", "via", "m1", "m2", "eid")).alias("e"))
        flip = ~F.col("fore") if not directed else F.lit(False)
        best = best.select("qid", "ord", "a", "b", "e.via", "e.eid", F.when(flip, F.col("e.m2")).otherwise(F.col("e.m1")).alias("ma"), F.when(flip, F.col("e.m1")).otherwise(F.col("e.m2")).alias("mb"))
        best = materialize(best, "segments")
        now = best.where("via = -1").select("qid", "ord", "a", "b", "eid")
        done = now if done is None else done.union(now)
        halves = F.array(F.struct(F.concat("ord", F.lit("0")).alias("ord"), "a", F.col("via").alias("b"), F.col("ma").alias("mask")), F.struct(F.concat("ord", F.lit("1")).alias("ord"), F.col("via").alias("a"), "b", F.col("mb").alias("mask")))
        following = materialize(best.where("via <> -1").select("qid", F.explode(halves).alias("h")).select("qid", "h.ord", "h.a", "h.b", "h.mask"), "segments")
        discard(left)
        left = following
    schema = "qid long, pos int, u long, v long, w long, mask long, eid long"
    if done is None:
        return segments.sparkSession.createDataFrame([], schema)
    place = Window.partitionBy("qid").orderBy("ord")
    return done.join(edges.select("eid", "w", "mask"), "eid").select("qid", (F.row_number().over(place) - 1).alias("pos"), F.col("a").alias("u"), F.col("b").alias("v"), "w", "mask", "eid")


def query_paths(ftree: DataFrame, bags: DataFrame, edges: DataFrame, queries: DataFrame, directed: bool = False) -> DataFrame:
    """Shortest paths as edge rows in order; see restore_paths."""
    return restore_paths(ftree, bags, edges, query_segments(ftree, bags, queries, directed), directed)


def profile_query(ftree: DataFrame, bags: DataFrame, pairs: DataFrame) -> DataFrame:
    """(qid, mask, dist): the whole frontier between s and t, for all masks at once. Joins
    and prunes frontiers along the climb. Undirected graphs."""
    ship_package(pairs.sparkSession)
    ends = pairs.select("qid", "s", "t")
    need = needed_pairs(chain_rows(bags, ends)).select("qid", "side", "depth", "w", "u", "owner", "other")
    rows = need.join(ftree.select(F.col("v").alias("owner"), F.col("u").alias("other"), "mask", "dist"), ["owner", "other"]).join(ends, "qid")

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        from lcroute.plans import intask

        first = pdf.iloc[0]
        reach = {"s": {first["s"]: [(0, 0, -1, 0, 0, 0)]}, "t": {first["t"]: [(0, 0, -1, 0, 0, 0)]}}
        for (_, side), step in sorted(pdf.groupby(["depth", "side"]), key=lambda x: -x[0][0]):
            known, gained = reach[side], {}
            for (w, u), e in step.groupby(["w", "u"]):
                if w in known:
                    own = [(int(d), int(m), -1, 0, 0, 0) for m, d in zip(e["mask"], e["dist"])]
                    gained[u] = intask.prune(gained.get(u, []) + intask.join(known[w], own, 0))
            known.update(gained)
        found: list = []
        for v, f in reach["s"].items():
            if v in reach["t"]:
                found = intask.prune(found + intask.join(f, reach["t"][v], 0))
        return pd.DataFrame([(first["qid"], m, d) for d, m, *_ in found], columns=["qid", "mask", "dist"])

    found = rows.groupBy("qid").applyInPandas(fold, "qid long, mask long, dist long")
    same = ends.where("s = t").select("qid", F.lit(0).cast("long").alias("mask"), F.lit(0).cast("long").alias("dist"))
    return found.join(same.select("qid"), "qid", "left_anti").union(same)


def minimal_mask(profile: DataFrame, low: float, high: float) -> DataFrame:
    """(qid, mask, dist): the smallest label set whose distance lies in [low, high), the
    least mask among equals."""
    inside = profile.where((F.col("dist") >= low) & (F.col("dist") < high))
    best = inside.groupBy("qid").agg(F.min(F.struct(F.bit_count("mask").alias("bits"), "mask", "dist")).alias("b"))
    return best.select("qid", "b.mask", "b.dist")


def materialize_hubs(ftree: DataFrame, bags: DataFrame) -> DataFrame:
    """(v, hub, mask, dist): frontiers from every vertex to all of its ancestors and itself,
    so that a query is one join. Undirected graphs. The core of each component is one task;
    then each subtree of the bags' cut is one, given what its top bag's members and the
    ancestors above it have among themselves."""
    from lcroute.session import materialize

    ship_package(ftree.sparkSession)
    schema = "v long, hub long, mask long, dist long"

    def grown(tree_rows, rows, given) -> pd.DataFrame:
        from lcroute.plans import intask

        f: dict = {}
        for v, u, m, d in zip(*(rows[c].tolist() for c in ("v", "u", "mask", "dist"))):
            f.setdefault((v, u), []).append((d, m, -1, 0, 0, 0))
        hubs: dict = {}
        for v, u, m, d in given:
            hubs.setdefault(v, {}).setdefault(u, []).append((d, m, -1, 0, 0, 0))
        up = {int(v): [int(x) for x in bag[1:]] for v, bag in zip(tree_rows["v"], tree_rows["bag"])}
        out = []
        for v in tree_rows.sort_values("rank", ascending=False)["v"].tolist():
            own: dict = {v: [(0, 0, -1, 0, 0, 0)]}
            near = [(u, f[v, u]) for u in up[v] if (v, u) in f]
            for a in hubs[up[v][0]] if up[v] else ():  # the parent's hubs are all ancestors
                best: dict = {}
                if (v, a) in f:  # complete as it is
                    own[a] = f[v, a]
                    continue
                for u, e in near:
                    rest = hubs.get(u, {}).get(a) or hubs.get(a, {}).get(u)
                    if rest:
                        intask._collect(best, e, rest, 0)
                if best:
                    own[a] = intask._undominated(best)
            hubs[v] = own
            out += [(v, a, m, d) for a, e in own.items() for d, m, *_ in e]
        return pd.DataFrame(out, columns=["v", "hub", "mask", "dist"])

    def core(key, tree_rows, rows):
        return grown(tree_rows, rows, ())

    def below(key, tree_rows, rows):
        known = rows[rows["given"]]
        return grown(tree_rows, rows[~rows["given"]], zip(*(known[c].tolist() for c in ("v", "u", "mask", "dist"))))

    at = ["component", "subtree"]
    parts = 4 * ftree.sparkSession.sparkContext.defaultParallelism
    tree = bags.select("component", "subtree", "v", "rank", "bag")
    entries = materialize(ftree.select("component", "v", "u", "mask", "dist").join(bags.select("v", "subtree"), "v"), "entries")
    top = tree.where("subtree = -1").groupBy("component").cogroup(entries.where("subtree = -1").groupBy("component")).applyInPandas(core, schema)
    top = materialize(top, "core-hubs")
    heads = bags.where("v = subtree and parent is not null").select("component", "subtree", "parent", F.slice("bag", 2, 1 << 20).alias("m"))
    above = heads.join(top.select(F.col("v").alias("parent"), F.col("hub").alias("v")).distinct(), "parent").drop("parent")
    given = above.join(top, "v").where(F.array_contains("m", F.col("v")) | F.array_contains("m", F.col("hub")))
    given = given.select("component", "subtree", "v", F.col("hub").alias("u"), "mask", "dist", F.lit(True).alias("given"))
    rows = entries.where("subtree <> -1").select("component", "subtree", "v", "u", "mask", "dist", F.lit(False).alias("given")).union(given)
    rows = materialize(rows, "hub-rows")
    low = tree.where("subtree <> -1").repartition(parts, *at)
    return top.union(low.groupBy(*at).cogroup(rows.repartition(parts, *at).groupBy(*at)).applyInPandas(below, schema))


def query_hubs(hubs: DataFrame, queries: DataFrame) -> DataFrame:
    allowed = F.col("hm").bitwiseAND(F.bitwise_not("mask")) == 0
    side = lambda end, d: queries.select("qid", F.col(end).alias("v"), "mask").join(hubs.select("v", "hub", F.col("mask").alias("hm"), "dist"), "v").where(allowed).groupBy("qid", "hub").agg(F.min("dist").alias(d))
    found = side("s", "ds").join(side("t", "dt"), ["qid", "hub"]).groupBy("qid").agg(F.min(F.col("ds") + F.col("dt")).alias("dist"))
    met = queries.select("qid", "s", "t").join(found, "qid", "left")
    return met.select("qid", F.when(F.col("s") == F.col("t"), F.lit(0).cast("long")).otherwise(F.col("dist")).alias("dist"))
