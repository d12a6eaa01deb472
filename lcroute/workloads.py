"""Query batches and experiment workloads, and the measures that compare methods."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from lcroute.operators.components import components
from lcroute.session import materialize

CUSTOMERS = 4_000_000_000
SUPPLIERS = 3_000_000_000
ALL_GEO = 1023


def batch_sql(n: int, base: int, count: str, masks: tuple[int, ...], dialect: str = "spark") -> str:
    """Arithmetic pairs over keys 1..count of one kind, masks in turn: the same text in both
    engines but for the row source."""
    rows = {"spark": f"(SELECT id AS k FROM range({n}))", "duckdb": f"(SELECT range AS k FROM range({n}))"}[dialect]
    turn = " ".join(f"WHEN {i} THEN {m}" for i, m in enumerate(masks))
    return f"""SELECT CAST(k AS BIGINT) AS qid, CAST({base + 1} + (k * 37) % n AS BIGINT) AS s, CAST({base + 1} + (k * 91 + 7) % n AS BIGINT) AS t,
  CAST(CASE k % {len(masks)} {turn} END AS BIGINT) AS mask FROM {rows} r, (SELECT count(*) AS n FROM {count}) c"""


def batch(spark: SparkSession, table: DataFrame, n: int, base: int = CUSTOMERS, masks: tuple[int, ...] = (ALL_GEO,)) -> DataFrame:
    return spark.sql(batch_sql(n, base, "{t}", masks), t=table)


def avoid(whole: int, *labels: int) -> int:
    for x in labels:
        whole &= ~(1 << x)
    return whole


def longest_distance(edges: DataFrame) -> int:
    """A lower bound of the longest shortest distance by two sweeps, per component in one
    task; the largest of them."""
    import pandas as pd

    from lcroute.operators.decomposition import with_components
    from lcroute.plans import intask

    def sweep(pdf: pd.DataFrame) -> pd.DataFrame:
        arcs = intask.arcs_of(list(zip(*(pdf[c].tolist() for c in ("eid", "u", "v", "w", "mask")))))
        start = min(arcs)
        for _ in range(2):
            far, _ = intask.dijkstra(arcs, start, -1)
            start, length = max(far.items(), key=lambda x: (x[1], x[0]))
        return pd.DataFrame({"d": [length]})

    found = with_components(edges.select("eid", "u", "v", "w", "mask")).groupBy("component").applyInPandas(sweep, "d long")
    return found.agg(F.max("d")).first()[0] or 0


def distance_groups(profile: DataFrame, longest: int, unit: int, groups: int = 10) -> DataFrame:
    """(grp, qid, mask, dist): for each pair's frontier and each distance band, the smallest
    label set whose distance lies in the band; band i ends at (longest/unit)^(i/groups)."""
    ratio = max(longest / unit, 1.0)
    bands = F.explode(F.array(*[F.struct(F.lit(i).alias("grp"), F.lit(unit * ratio ** ((i - 1) / groups)).alias("low"), F.lit(unit * ratio ** (i / groups)).alias("high")) for i in range(1, groups + 1)]))
    inside = profile.select("*", bands.alias("band")).where((F.col("dist") >= F.col("band.low")) & (F.col("dist") < F.col("band.high")))
    best = inside.groupBy(F.col("band.grp").alias("grp"), "qid").agg(F.min(F.struct(F.bit_count("mask").alias("bits"), "mask", "dist")).alias("b"))
    return best.select("grp", "qid", "b.mask", "b.dist")


def label_sets(labels: int, sets: int) -> list[tuple[int, int, int]]:
    """(size, number, mask): for each size the same number of label sets, runs of labels in
    steps of three from different starts."""
    step = 3 if labels % 3 else 1
    out = []
    for size in range(1, labels + 1):
        for k in range(sets if size < labels else 1):
            out.append((size, k, sum(1 << ((labels - 1 - i * step - k * 5) % labels) for i in range(size))))
    return out


def mask_size_groups(edges: DataFrame, labels: int, per_group: int, sets: int = 2) -> DataFrame:
    """(qid, s, t, mask, size): for each size of label set and each set of that size,
    per_group / sets pairs that reach each other. Ends are members of the largest component
    under the set, the first 2 * per_group in the order of a digest of their ids."""
    groups = [(i, size, k, mask, per_group // (sets if size < labels else 1)) for i, (size, k, mask) in enumerate(label_sets(labels, sets))]
    every = edges.sparkSession.createDataFrame(groups, "i long, size int, k int, allowed long, c long")
    # The graphs of all sets side by side, their vertices moved apart: one search for components.
    step = (edges.agg(F.max(F.greatest("u", "v"))).first()[0] or 0) + 1
    own = edges.join(F.broadcast(every.select("i", "allowed")), F.col("mask").bitwiseAND(F.bitwise_not("allowed")) == 0)
    placed = components(own.select((F.col("u") + F.col("i") * step).alias("a"), (F.col("v") + F.col("i") * step).alias("b")))
    placed = placed.select(F.expr(f"node div {step}").alias("i"), (F.col("node") % step).alias("v"), "component")
    sizes = placed.groupBy("i", "component").agg(F.count("*").alias("n"))
    largest = sizes.groupBy("i").agg(F.max(F.struct("n", (-F.col("component")).alias("back"))).alias("b")).select("i", (-F.col("b.back")).alias("component"), F.least("b.n", F.lit(2 * per_group)).alias("n"))
    first = Window.partitionBy("i").orderBy(F.md5(F.col("v").cast("string")), "v")
    members = placed.join(F.broadcast(largest), ["i", "component"]).withColumn("p", F.row_number().over(first)).where(F.col("p") <= 2 * per_group)
    members = materialize(members.select("i", "v", (F.col("p") - 1).cast("long").alias("p")), "members")
    asked = every.join(largest.select("i", "n"), "i").withColumn("r", F.explode(F.sequence(F.lit(0).cast("long"), F.col("c") - 1)))
    ends = lambda name, at: members.select("i", F.col("v").alias(name), F.col("p").alias(at))
    asked = asked.withColumn("ps", F.col("r") % F.col("n")).withColumn("pt", (F.col("r") * 7 + 1) % F.col("n"))
    asked = asked.join(ends("s", "ps"), ["i", "ps"]).join(ends("t", "pt"), ["i", "pt"])
    return asked.select((F.col("size") * 1_000_000 + F.col("k") * 100_000 + F.col("r")).alias("qid"), "s", "t", F.col("allowed").alias("mask"), "size")


def mask_size_sql(labels: int, per_group: int, sets: int = 2) -> str:
    """The same groups for DuckDB, as common table expressions that end in q; needs g."""
    values = ", ".join(f"({size}, {k}, CAST({mask} AS BIGINT), {per_group // (sets if size < labels else 1)})" for size, k, mask in label_sets(labels, sets))
    return f"""ms(size, k, mask, c) AS (VALUES {values}),
  ma AS MATERIALIZED (SELECT ms.mask, u, v FROM g JOIN ms ON (g.mask & ~ms.mask) = 0 UNION ALL SELECT ms.mask, v, u FROM g JOIN ms ON (g.mask & ~ms.mask) = 0),
  mc(mask, v, c) USING KEY (mask, v) AS (SELECT DISTINCT mask, u, u FROM ma UNION
    SELECT ma.mask, ma.v, min(mc.c) FROM mc JOIN ma ON ma.mask = mc.mask AND ma.u = mc.v JOIN recurring.mc AS old ON old.mask = ma.mask AND old.v = ma.v WHERE mc.c < old.c GROUP BY ma.mask, ma.v),
  ml AS (SELECT mask, c FROM (SELECT mask, c, row_number() OVER (PARTITION BY mask ORDER BY count(*) DESC, c) AS p FROM mc GROUP BY mask, c) x WHERE p = 1),
  mi AS (SELECT mc.mask, mc.v, row_number() OVER (PARTITION BY mc.mask ORDER BY md5(CAST(mc.v AS VARCHAR)), mc.v) - 1 AS p FROM mc JOIN ml ON ml.mask = mc.mask AND ml.c = mc.c),
  mn AS (SELECT mask, least(count(*), {2 * per_group}) AS n FROM mi GROUP BY mask),
  q AS MATERIALIZED (SELECT CAST(ms.size * 1000000 + ms.k * 100000 + i AS BIGINT) AS qid, a.v AS s, b.v AS t, ms.mask, ms.size
    FROM ms JOIN mn ON mn.mask = ms.mask, (SELECT range AS i FROM range({per_group})) r, mi a, mi b
    WHERE i < ms.c AND a.mask = ms.mask AND b.mask = ms.mask AND a.p = i % n AND b.p = (i * 7 + 1) % n)"""


def reachability_share(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """(size, share): part of the queries whose ends meet in the graph of their labels."""
    from lcroute.operators.baselines import online_local

    found = queries.join(online_local(edges, queries), "qid")
    return found.groupBy(F.bit_count("mask").alias("size")).agg(F.count("*").alias("n"), F.count("dist").alias("reached"))


def timed(run) -> tuple[float, object]:
    start = time.perf_counter()
    result = run()
    return time.perf_counter() - start, result


def timed_build(build) -> tuple[float, DataFrame]:
    """(seconds, index) of a builder whose rows are all forced and held in storage."""
    return timed(lambda: materialize(build(), "timed-build"))


def speedup(baseline: float, ours: float) -> float:
    """How many times less time ours takes than the baseline."""
    return baseline / ours


def timed_queries(methods: dict, groups: DataFrame, group: str) -> list[tuple]:
    """[(group, method, seconds per query)]: each method forced over each group's batch."""
    out = []
    for (g,) in sorted(groups.select(group).distinct().collect()):
        part = groups.where(F.col(group) == g)
        n = part.count()
        for name, run in methods.items():
            seconds, _ = timed(lambda: run(part).write.format("noop").mode("overwrite").save())
            out.append((g, name, seconds / max(n, 1)))
    return out


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """(n, equal): how many answers of two methods agree; null agrees with null."""
    both = a.select("qid", F.col("dist").alias("da")).join(b.select("qid", F.col("dist").alias("db")), "qid", "full")
    return both.agg(F.count("*").alias("n"), F.count_if(F.col("da").eqNullSafe(F.col("db"))).alias("equal"))


def graph_stats(edges: DataFrame) -> DataFrame:
    ends = edges.select(F.explode(F.array("u", "v")).alias("v")).agg(F.count_distinct("v").alias("n"))
    return edges.agg(F.count("*").alias("m"), F.count_distinct("label").alias("labels")).join(ends)


def index_size(spark: SparkSession, path: str) -> int:
    """Bytes that an index takes in storage."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getContentSummary(target).getLength()


def bound_check(bags: DataFrame, ftree: DataFrame, counters: DataFrame) -> DataFrame:
    """(bound, holds): entries <= n * width * rho, and relaxations of every climb at most
    2 * (height + 1) * (width + 1)^2, the loosest of the bounds on a climb."""
    from lcroute.operators.decomposition import tree_stats
    from lcroute.operators.index import frontier_stats

    t, f = tree_stats(bags).first(), frontier_stats(ftree).first()
    worst = counters.agg(F.max("relaxations")).first()[0] or 0
    rows = [("entries", f["entries"] <= t["n"] * t["width"] * f["rho"]), ("relaxations", worst <= 2 * t["height_nodes"] * (t["width"] + 1) ** 2)]
    return bags.sparkSession.createDataFrame(rows, "bound string, holds boolean")
