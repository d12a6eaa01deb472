"""Relational operators that a user of the routing methods needs beside them, each with its
SQL. Integer weights and full tie-breaks keep results equal in any engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from lcroute.functions.frontier import frontier_agg
from lcroute.operators import labels as L
from lcroute.operators.baselines import k_nearest
from lcroute.queries import _F_SQL, _GEO, _ONLINE, _ORD, _graph, _least_rows, _read, _search, batch, geo, index
from lcroute.session import scratch_path
from lcroute.sources import graphs as G
from lcroute.streaming import roads
from lcroute.workloads import CUSTOMERS, batch_sql

QUERIES: dict = {}
ORACLES: dict = {}
_WITH = f"WITH g AS MATERIALIZED ({_GEO})"
_OWITH = f"WITH g AS MATERIALIZED ({_ORD})"


def add(name: str, sql: str | None):
    def wrap(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return wrap


def on_geo(name: str, sql: str):
    """Register a function of the geographic graph."""

    def wrap(f):
        add(name, f"{_WITH} {sql}")(lambda spark, sf_dir: f(geo(spark, sf_dir)))
        return f

    return wrap


def on_ord(name: str, sql: str):
    """Register a function of the graph with orders."""

    def wrap(f):
        add(name, f"{_OWITH} {sql}")(lambda spark, sf_dir: f(_graph(spark, sf_dir, "ord", G.ordered())))
        return f

    return wrap


def on_table(name: str, table: str, sql: str):
    def wrap(f):
        add(name, sql)(lambda spark, sf_dir: f(_read(spark, sf_dir, table)))
        return f

    return wrap


long_ = lambda c: c.cast("long")

# Projections, filters, predicates.

on_geo("induce_mask", "SELECT eid, label FROM g WHERE (mask & ~CAST(1000 AS BIGINT)) = 0")(lambda g: L.induce(g, F.lit(1000).cast("long")).select("eid", "label"))
on_geo("avoid_label", "SELECT eid, u, v FROM g WHERE label <> 0")(lambda g: g.where("label <> 0").select("eid", "u", "v"))
on_geo("edges_between_weights", "SELECT eid, w FROM g WHERE w BETWEEN 1000 AND 30000")(lambda g: g.where(F.col("w").between(1000, 30000)).select("eid", "w"))
on_geo("in_list_labels", "SELECT eid, label FROM g WHERE label IN (0, 2, 4)")(lambda g: g.where(F.col("label").isin(0, 2, 4)).select("eid", "label"))
on_geo("case_category", "SELECT eid, CASE WHEN label = 0 THEN 'A1' WHEN label <= 2 THEN 'A2' WHEN label <= 4 THEN 'A3' ELSE 'A4' END AS category FROM g")(lambda g: g.select("eid", L.geo_category(F.col("label")).alias("category")))
on_geo("like_category", "SELECT eid, label FROM g WHERE regexp_matches(CASE WHEN label = 0 THEN 'A1' WHEN label <= 2 THEN 'A2' WHEN label <= 4 THEN 'A3' ELSE 'A4' END, '^A[23]$')")(lambda g: g.where(L.geo_category(F.col("label")).rlike("^A[23]$")).select("eid", "label"))
on_geo("subset_predicate", "SELECT eid, (mask & ~CAST(31 AS BIGINT)) = 0 AS allowed FROM g")(lambda g: g.select("eid", (F.col("mask").bitwiseAND(F.lit(~31).cast("long")) == 0).alias("allowed")))
on_geo("null_unreachable", "SELECT eid, coalesce(CASE WHEN label >= 5 THEN w END, -1) AS d, CASE WHEN label >= 5 THEN w END IS NULL AS missing FROM g")(
    lambda g: g.select("eid", F.coalesce(F.when(F.col("label") >= 5, F.col("w")), F.lit(-1)).alias("d"), F.when(F.col("label") >= 5, F.col("w")).isNull().alias("missing"))
)

# Joins.


def _two(g: DataFrame, hint: str) -> DataFrame:
    a = g.select(F.col("v").alias("m"), F.col("eid").alias("e1"), F.col("w").alias("w1"), F.col("mask").alias("k1"))
    b = g.select(F.col("u").alias("m"), F.col("eid").alias("e2"), F.col("w").alias("w2"), F.col("mask").alias("k2"))
    return a.hint(hint).join(b, "m").select("e1", "e2", (F.col("w1") + F.col("w2")).alias("w"), F.col("k1").bitwiseOR(F.col("k2")).alias("mask"))


_TWO = "SELECT a.eid AS e1, b.eid AS e2, a.w + b.w AS w, a.mask | b.mask AS mask FROM g a JOIN g b ON a.v = b.u"
on_geo("join_two_hop", _TWO)(lambda g: _two(g, "shuffle_hash"))
on_geo("join_two_hop_merge", _TWO)(lambda g: _two(g, "merge"))


@on_geo("join_broadcast_labels", "SELECT g.eid, d.freq FROM g JOIN (SELECT label, count(*) AS freq FROM g GROUP BY label) d ON d.label = g.label")
def _(g):
    return g.join(F.broadcast(g.groupBy("label").agg(F.count("*").alias("freq"))), "label").select("eid", "freq")


@on_geo("join_mask_theta", "SELECT CAST(m.m AS BIGINT) AS allowed, count(*) AS n, CAST(sum(w) AS BIGINT) AS w FROM g JOIN (SELECT range AS m FROM range(1, 1024, 41)) m ON (g.mask & ~m.m) = 0 GROUP BY 1")
def _(g):
    masks = g.sparkSession.range(1, 1024, 41).withColumnRenamed("id", "allowed")
    hit = F.col("mask").bitwiseAND(F.bitwise_not("allowed")) == 0
    return g.join(F.broadcast(masks), hit).groupBy("allowed").agg(F.count("*").alias("n"), F.sum("w").alias("w"))


@add("join_rank_range", f"{_WITH}, d AS (SELECT v, count(*) AS d FROM (SELECT u AS v FROM g UNION ALL SELECT v FROM g) x GROUP BY v), p AS (SELECT v, row_number() OVER (ORDER BY d, v) AS r FROM d) SELECT g.eid, CAST(b.r - a.r AS BIGINT) AS gap FROM g JOIN p a ON a.v = g.u JOIN p b ON b.v = g.v AND a.r < b.r")
def _(spark, sf_dir):
    g = geo(spark, sf_dir)
    d = g.select(F.explode(F.array("u", "v")).alias("x")).groupBy("x").agg(F.count("*").alias("d"))
    p = d.select("x", F.row_number().over(Window.orderBy("d", "x")).alias("r"))
    a, b = p.select(F.col("x").alias("u"), F.col("r").alias("ra")), p.select(F.col("x").alias("v"), F.col("r").alias("rb"))
    return g.join(a, "u").join(b, "v").where("ra < rb").select("eid", long_(F.col("rb") - F.col("ra")).alias("gap"))


@on_geo("join_distance_band", "SELECT g.eid, b.i FROM g JOIN (SELECT CAST(range AS BIGINT) AS i, CAST(pow(4, range) AS BIGINT) AS low, CAST(pow(4, range + 1) AS BIGINT) AS high FROM range(12)) b ON g.w >= b.low AND g.w < b.high")
def _(g):
    bands = g.sparkSession.range(12).select(F.col("id").alias("i"), F.pow(F.lit(4), "id").cast("long").alias("low"), F.pow(F.lit(4), F.col("id") + 1).cast("long").alias("high"))
    return g.join(F.broadcast(bands), (F.col("w") >= F.col("low")) & (F.col("w") < F.col("high"))).select("eid", "i")


@add("join_asof_next_event", "SELECT a.event_id, min(b.event_id) AS next_id FROM events a JOIN events b ON b.user_id = a.user_id + 1 AND b.event_id > a.event_id GROUP BY a.event_id")
def _(spark, sf_dir):
    """As-of join by one sort: the first later event of the next user, by a window over the
    union of both sides, without a range join."""
    e = _read(spark, sf_dir, "events")
    asks = e.select((F.col("user_id") + 1).alias("usr"), "event_id", F.lit(1).alias("ask"))
    both = e.select(F.col("user_id").alias("usr"), "event_id", F.lit(0).alias("ask")).union(asks)
    ahead = Window.partitionBy("usr").orderBy("event_id").rowsBetween(1, Window.unboundedFollowing)
    found = both.withColumn("next_id", F.first(F.when(F.col("ask") == 0, F.col("event_id")), ignorenulls=True).over(ahead))
    return found.where("ask = 1 and next_id is not null").select("event_id", "next_id")


@add("join_interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.event_id > a.event_id AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, sf_dir):
    e = _read(spark, sf_dir, "events")
    a, b = e.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta")), e.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    return a.join(b, "user_id").where((F.col("b") > F.col("a")) & (F.col("tb") <= F.col("ta") + F.expr("INTERVAL 1 HOUR"))).select("a", "b")


@add("join_left_unreachable", f"{_WITH} SELECT c.c_custkey, count(g.eid) AS n FROM customer c LEFT JOIN g ON g.u = 4000000000 + c.c_custkey AND g.label = 9 GROUP BY c.c_custkey")
def _(spark, sf_dir):
    c = _read(spark, sf_dir, "customer").select("c_custkey", (F.col("c_custkey") + 4_000_000_000).alias("u"))
    return c.join(geo(spark, sf_dir).where("label = 9").select("u", "eid"), "u", "left").groupBy("c_custkey").agg(F.count("eid").alias("n"))


@on_geo("join_semi_bridge", "SELECT eid FROM g WHERE u IN (SELECT v FROM (SELECT u AS v, label FROM g UNION SELECT v, label FROM g) x GROUP BY v HAVING count(*) > 2)")
def _(g):
    ends = g.select(F.explode(F.array("u", "v")).alias("u"), "label").distinct().groupBy("u").count().where("count > 2")
    return g.join(ends, "u", "left_semi").select("eid")


@on_geo("join_anti_isolated", "SELECT DISTINCT u AS x FROM g WHERE u NOT IN (SELECT u FROM g WHERE label = 5 UNION SELECT v FROM g WHERE label = 5)")
def _(g):
    own = g.where("label = 5").select(F.explode(F.array("u", "v")).alias("x")).distinct()
    return g.select(F.col("u").alias("x")).distinct().join(own, "x", "left_anti")


@on_geo("join_full_compare", "SELECT coalesce(a.x, b.x) AS x, coalesce(a.n, 0) AS outs, coalesce(b.n, 0) AS ins FROM (SELECT u AS x, count(*) AS n FROM g GROUP BY u) a FULL JOIN (SELECT v AS x, count(*) AS n FROM g GROUP BY v) b ON a.x = b.x")
def _(g):
    a, b = g.groupBy(F.col("u").alias("x")).agg(F.count("*").alias("outs")), g.groupBy(F.col("v").alias("x")).agg(F.count("*").alias("ins"))
    return a.join(b, "x", "full").select("x", F.coalesce("outs", F.lit(0)).alias("outs"), F.coalesce("ins", F.lit(0)).alias("ins"))


@on_geo("join_self_neighbors", "SELECT a.u, a.v AS a, b.v AS b FROM g a JOIN g b ON a.u = b.u AND a.v < b.v")
def _(g):
    return g.select("u", F.col("v").alias("a")).join(g.select("u", F.col("v").alias("b")), "u").where("a < b")


@on_geo("lateral_best_edge", "SELECT u, eid, w FROM (SELECT u, eid, w, row_number() OVER (PARTITION BY u ORDER BY w, eid) AS r FROM g WHERE label >= 3) x WHERE r = 1")
def _(g):
    """The lightest allowed edge of each vertex by a lateral subquery."""
    return g.sparkSession.sql(
        "SELECT x.u, l.eid, l.w FROM (SELECT DISTINCT u FROM {g} WHERE label >= 3) x, LATERAL (SELECT e.eid, e.w FROM {g} e WHERE e.u = x.u AND e.label >= 3 ORDER BY e.w, e.eid LIMIT 1) l", g=g
    )


# Aggregations.

on_geo("agg_degree", "SELECT u, count(*) AS n, CAST(sum(w) AS BIGINT) AS w FROM g GROUP BY u")(lambda g: g.groupBy("u").agg(F.count("*").alias("n"), F.sum("w").alias("w")))
on_ord("agg_parallel_min", "SELECT u, v, min(w) AS w, arg_min(eid, w * 1000000 + eid) AS eid FROM g GROUP BY u, v")(lambda g: g.groupBy("u", "v").agg(F.min("w").alias("w"), F.min_by("eid", F.col("w") * 1000000 + F.col("eid")).alias("eid")))
on_geo("agg_bit_or_hosts", "SELECT u, bit_or(mask) AS hosts, CAST(bit_count(bit_or(mask)) AS INTEGER) AS n FROM g GROUP BY u")(lambda g: g.groupBy("u").agg(F.bit_or("mask").alias("hosts")).withColumn("n", F.bit_count("hosts")))
on_geo("agg_distinct_labels", "SELECT u, count(DISTINCT label) AS n FROM g GROUP BY u")(lambda g: g.groupBy("u").agg(F.count_distinct("label").alias("n")))
on_geo("agg_sort_string", "SELECT label, max(CAST(u AS VARCHAR)) AS m FROM g GROUP BY label")(lambda g: g.groupBy("label").agg(F.max(F.col("u").cast("string")).alias("m")))
on_geo("agg_rollup", "SELECT label, u % 3 AS part, count(*) AS n FROM g GROUP BY ROLLUP (label, u % 3)")(lambda g: g.withColumn("part", F.col("u") % 3).rollup("label", "part").agg(F.count("*").alias("n")))
on_geo("agg_cube", "SELECT label, u % 3 AS part, count(*) AS n FROM g GROUP BY CUBE (label, u % 3)")(lambda g: g.withColumn("part", F.col("u") % 3).cube("label", "part").agg(F.count("*").alias("n")))
on_geo("agg_grouping_sets", "SELECT label, u % 3 AS part, count(*) AS n FROM g GROUP BY GROUPING SETS ((label), (u % 3), ())")(
    lambda g: g.withColumn("part", F.col("u") % 3).groupingSets([["label"], ["part"], []], "label", "part").agg(F.count("*").alias("n"))
)
on_geo("agg_pivot_labels", "SELECT u % 5 AS part, count(*) FILTER (label = 5) AS l5, count(*) FILTER (label = 6) AS l6, count(*) FILTER (label = 7) AS l7 FROM g GROUP BY 1")(
    lambda g: g.groupBy((F.col("u") % 5).alias("part")).pivot("label", [5, 6, 7]).agg(F.count("eid")).select("part", *[F.coalesce(str(i), F.lit(0)).alias(f"l{i}") for i in (5, 6, 7)])
)
on_geo("agg_percentile_weight", "SELECT label, quantile_cont(CAST(w AS DOUBLE), 0.5) AS p FROM g GROUP BY label")(lambda g: g.groupBy("label").agg(F.percentile("w", 0.5).alias("p")))
on_geo("agg_rho", "SELECT max(n) AS rho, CAST(sum(n) AS DOUBLE) / count(*) AS rho_avg FROM (SELECT u, v, count(DISTINCT label) AS n FROM g GROUP BY u, v) x")(
    lambda g: g.groupBy("u", "v").agg(F.count_distinct("label").alias("n")).agg(F.max("n").alias("rho"), (F.sum("n").cast("double") / F.count("*")).alias("rho_avg"))
)
on_geo("agg_having_bridge", "SELECT u, count(DISTINCT label) AS n FROM g GROUP BY u HAVING count(DISTINCT label) > 1")(lambda g: g.groupBy("u").agg(F.count_distinct("label").alias("n")).where("n > 1"))
on_geo("agg_listagg_path", "SELECT label, string_agg(CAST(eid AS VARCHAR), '-' ORDER BY eid) AS p FROM g WHERE label <= 2 GROUP BY label")(lambda g: g.where("label <= 2").groupBy("label").agg(F.array_join(F.transform(F.sort_array(F.collect_list("eid")), lambda x: x.cast("string")), "-").alias("p")))
on_geo("agg_approx_distinct", "SELECT label, count(DISTINCT u) AS n, true AS near FROM g GROUP BY label")(
    lambda g: g.groupBy("label").agg(F.count_distinct("u").alias("n"), F.approx_count_distinct("u").alias("a")).select("label", "n", (F.abs(F.col("a") - F.col("n")) <= 1 + 0.2 * F.col("n")).alias("near"))
)


@add("agg_frontier", f"WITH {_F_SQL} SELECT k, mask, dist FROM p")
def _(spark, sf_dir):
    rows = _least_rows(spark, sf_dir)
    return rows.groupBy("k").agg(frontier_agg(F.col("mask"), F.col("dist")).alias("f")).select("k", F.inline("f"))


@add("agg_percentile_frontier_size", f"WITH {_F_SQL} SELECT quantile_cont(CAST(n AS DOUBLE), 0.5) AS half, quantile_cont(CAST(n AS DOUBLE), 0.9) AS most FROM (SELECT k, count(*) AS n FROM p GROUP BY k) x")
def _(spark, sf_dir):
    sizes = _least_rows(spark, sf_dir).groupBy("k").agg(F.size(frontier_agg(F.col("mask"), F.col("dist"))).alias("n"))
    return sizes.agg(F.percentile("n", 0.5).alias("half"), F.percentile("n", 0.9).alias("most"))



# Windows.


def _by_u():
    return Window.partitionBy("u").orderBy("w", "eid")



@add("win_chain_lag", "SELECT o_orderkey, date_diff('day', lag(o_orderdate) OVER w, o_orderdate) AS gap FROM (SELECT o_orderkey, o_custkey, CAST(o_orderdate AS DATE) AS o_orderdate FROM orders) o WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(spark, sf_dir):
    o = _read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.to_date("o_orderdate").alias("d"))
    return o.select("o_orderkey", long_(F.datediff("d", F.lag("d").over(Window.partitionBy("o_custkey").orderBy("d", "o_orderkey")))).alias("gap"))


on_geo("win_lead_gap", "SELECT eid, lead(w) OVER (PARTITION BY u ORDER BY w, eid) - w AS gap FROM g")(lambda g: g.select("eid", (F.lead("w").over(_by_u()) - F.col("w")).alias("gap")))
on_geo("win_rank_degree", "SELECT u, d, rank() OVER (ORDER BY d) AS r, dense_rank() OVER (ORDER BY d) AS dr, row_number() OVER (ORDER BY d, u) AS rn FROM (SELECT u, count(*) AS d FROM g GROUP BY u) x")(
    lambda g: g.groupBy("u").agg(F.count("*").alias("d")).select("u", "d", long_(F.rank().over(Window.orderBy("d"))).alias("r"), long_(F.dense_rank().over(Window.orderBy("d"))).alias("dr"), long_(F.row_number().over(Window.orderBy("d", "u"))).alias("rn"))
)
on_geo("win_ntile_buckets", "SELECT label, ntile(3) OVER (ORDER BY n DESC, label) AS b FROM (SELECT label, count(*) AS n FROM g GROUP BY label) x")(lambda g: g.groupBy("label").agg(F.count("*").alias("n")).select("label", long_(F.ntile(3).over(Window.orderBy(F.desc("n"), "label"))).alias("b")))
on_geo("win_running_weight", "SELECT eid, CAST(sum(w) OVER (PARTITION BY label ORDER BY eid ROWS UNBOUNDED PRECEDING) AS BIGINT) AS run FROM g")(lambda g: g.select("eid", F.sum("w").over(Window.partitionBy("label").orderBy("eid").rowsBetween(Window.unboundedPreceding, 0)).alias("run")))
on_geo("win_moving_avg", "SELECT eid, avg(w) OVER (PARTITION BY label ORDER BY eid ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS m FROM g")(lambda g: g.select("eid", F.avg("w").over(Window.partitionBy("label").orderBy("eid").rowsBetween(-3, 3)).alias("m")))
on_geo("win_first_last", "SELECT eid, first_value(eid) OVER w AS f, last_value(eid) OVER w AS l FROM g WINDOW w AS (PARTITION BY u ORDER BY w, eid ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda g: g.select("eid", F.first("eid").over(_by_u().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("f"), F.last("eid").over(_by_u().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("l"))
)
on_geo("win_percent_rank", "SELECT label, percent_rank() OVER (ORDER BY n, label) AS p, cume_dist() OVER (ORDER BY n, label) AS c FROM (SELECT label, count(*) AS n FROM g GROUP BY label) x")(
    lambda g: g.groupBy("label").agg(F.count("*").alias("n")).select("label", F.percent_rank().over(Window.orderBy("n", "label")).alias("p"), F.cume_dist().over(Window.orderBy("n", "label")).alias("c"))
)
on_geo("win_nth_value", "SELECT eid, nth_value(eid, 2) OVER (PARTITION BY u ORDER BY w, eid ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM g")(
    lambda g: g.select("eid", F.nth_value("eid", 2).over(_by_u().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"))
)
on_geo("win_lru_rank", "SELECT label, row_number() OVER (ORDER BY used DESC, label) AS place FROM (SELECT label, max(eid) AS used FROM g GROUP BY label) x")(lambda g: g.groupBy("label").agg(F.max("eid").alias("used")).select("label", long_(F.row_number().over(Window.orderBy(F.desc("used"), "label"))).alias("place")))


@add("win_range_7d", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY d RANGE BETWEEN 7 PRECEDING AND CURRENT ROW) AS n FROM (SELECT o_orderkey, o_custkey, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS d FROM orders) o")
def _(spark, sf_dir):
    o = _read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("d"))
    return o.select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("d").rangeBetween(-7, 0)).alias("n"))


# Sorts, limits, top-k.

on_geo("sort_frontier_order", "SELECT eid, row_number() OVER (ORDER BY w, bit_count(mask), mask, eid) AS place FROM g")(lambda g: g.select("eid", long_(F.row_number().over(Window.orderBy("w", F.bit_count("mask"), "mask", "eid"))).alias("place")))
on_geo("topk_heaviest_edges", "SELECT eid, w FROM g ORDER BY w DESC, eid LIMIT 10")(lambda g: g.orderBy(F.desc("w"), "eid").limit(10).select("eid", "w"))
on_geo("topk_per_label", "SELECT label, eid, w FROM (SELECT label, eid, w, row_number() OVER (PARTITION BY label ORDER BY w DESC, eid) AS r FROM g) x WHERE r <= 3")(
    lambda g: g.withColumn("r", F.row_number().over(Window.partitionBy("label").orderBy(F.desc("w"), "eid"))).where("r <= 3").select("label", "eid", "w")
)
on_geo("offset_page", "SELECT eid FROM g ORDER BY eid LIMIT 20 OFFSET 40")(lambda g: g.orderBy("eid").offset(40).limit(20).select("eid"))
on_geo("sort_within_partitions", "SELECT eid, label, w FROM g")(lambda g: g.repartition(4, "label").sortWithinPartitions("label", "w").select("eid", "label", "w"))

# Set operations.

# The vertices at which edges of two labels end, once for each such edge.
_ends_sql = lambda i: f"(SELECT unnest([u, v]) AS u FROM g WHERE label = {i})"
_U5, _U6 = f"SELECT u FROM {_ends_sql(5)} a", f"SELECT u FROM {_ends_sql(6)} b"
_sets = lambda g: tuple(g.where(f"label = {i}").select(F.explode(F.array("u", "v")).alias("u")) for i in (5, 6))
on_geo("set_union_arcs", "SELECT u, v FROM g UNION ALL SELECT v, u FROM g")(lambda g: g.select("u", "v").union(g.select("v", "u")))
on_geo("set_union_distinct", f"{_U5} UNION {_U6}")(lambda g: _sets(g)[0].union(_sets(g)[1]).distinct())
on_geo("set_intersect_vertices", f"{_U5} INTERSECT {_U6}")(lambda g: _sets(g)[0].intersect(_sets(g)[1]))
on_geo("set_except_edges", f"{_U5} EXCEPT {_U6}")(lambda g: _sets(g)[0].subtract(_sets(g)[1]))
on_geo("set_except_all", f"{_U5} EXCEPT ALL {_U6}")(lambda g: _sets(g)[0].exceptAll(_sets(g)[1]))
on_geo("set_intersect_all", f"{_U5} INTERSECT ALL {_U6}")(lambda g: _sets(g)[0].intersectAll(_sets(g)[1]))
on_geo("array_set_ops", "SELECT u, list_sort(list_intersect(a, b)) AS both, len(a) AS n FROM (SELECT u, list(DISTINCT label) AS a, list(DISTINCT label) FILTER (w > 200) AS b FROM g GROUP BY u) x WHERE b IS NOT NULL")(
    lambda g: g.groupBy("u").agg(F.collect_set("label").alias("a"), F.collect_set(F.when(F.col("w") > 200, F.col("label"))).alias("b")).where(F.size("b") > 0).select("u", F.sort_array(F.array_intersect("a", "b")).alias("both"), long_(F.size("a")).alias("n"))
)

# Scalar functions.


@on_table("fn_string", "customer", "SELECT c_custkey, lower(substr(c_name, 1, 4)) AS head, lpad(CAST(c_custkey AS VARCHAR), 8, '0') AS code, regexp_replace(c_name, '[0-9]+', '#') AS masked, c_mktsegment || '/' || CAST(c_nationkey AS VARCHAR) AS tag, levenshtein(c_name, 'Customer') AS far FROM customer")
def _(c):
    return c.select(
        "c_custkey", F.lower(F.substring("c_name", 1, 4)).alias("head"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("code"), F.regexp_replace("c_name", "[0-9]+", "#").alias("masked"),
        F.concat_ws("/", "c_mktsegment", F.col("c_nationkey").cast("string")).alias("tag"), long_(F.levenshtein("c_name", F.lit("Customer"))).alias("far"),
    )


@on_table("fn_date", "orders", "SELECT o_orderkey, CAST(date_trunc('month', CAST(o_orderdate AS DATE)) AS DATE) AS m, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, year(CAST(o_orderdate AS DATE)) AS y FROM orders")
def _(o):
    d = F.to_date("o_orderdate")
    return o.select("o_orderkey", F.trunc(d, "month").alias("m"), long_(F.datediff(d, F.lit("1992-01-01").cast("date"))).alias("days"), long_(F.year(d)).alias("y"))


on_geo("fn_math", "SELECT eid, CAST(floor(log10(w)) AS BIGINT) AS band, greatest(w, 1000) AS g, abs(w - 5000) AS a, CAST(round(sqrt(w)) AS BIGINT) AS r FROM g")(
    lambda g: g.select("eid", F.floor(F.log10("w")).alias("band"), F.greatest("w", F.lit(1000).cast("long")).alias("g"), F.abs(F.col("w") - 5000).alias("a"), F.round(F.sqrt("w")).cast("long").alias("r"))
)
on_geo("fn_bits", "SELECT eid, CAST(1 AS BIGINT) << label AS m, CAST(bit_count(~mask & 1023) AS INTEGER) AS others, xor(mask, CAST(1023 AS BIGINT)) AS flip FROM g")(
    lambda g: g.select("eid", F.expr("shiftleft(1L, label)").alias("m"), F.bit_count(F.bitwise_not("mask").bitwiseAND(F.lit(1023))).alias("others"), F.col("mask").bitwiseXOR(F.lit(1023).cast("long")).alias("flip"))
)
on_geo("fn_arrays", "SELECT u, list_sort(list(w)) AS ws, CAST(list_sum(list(w)) AS BIGINT) AS s, len(list_filter(list(w), lambda x: x > 300)) AS heavy FROM g GROUP BY u")(
    lambda g: g.groupBy("u").agg(F.sort_array(F.collect_list("w")).alias("ws")).select("u", "ws", F.aggregate("ws", F.lit(0).cast("long"), lambda a, x: a + x).alias("s"), long_(F.size(F.filter("ws", lambda x: x > 300))).alias("heavy"))
)
on_geo("fn_maps", "SELECT u, CAST(count(*) FILTER (label = 5) AS BIGINT) AS five FROM g GROUP BY u HAVING count(*) FILTER (label = 5) > 0")(
    lambda g: g.groupBy("u", "label").agg(F.count("*").alias("n")).groupBy("u").agg(F.map_from_entries(F.collect_list(F.struct("label", "n"))).alias("m")).select("u", F.try_element_at("m", F.lit(5)).alias("five")).where("five is not null")
)
on_geo("fn_json", "SELECT eid, '{\"u\":' || CAST(u AS VARCHAR) || ',\"w\":' || CAST(w AS VARCHAR) || '}' AS j FROM g")(lambda g: g.select("eid", F.to_json(F.struct("u", "w")).alias("j")))


_K_OUT = "SELECT qid, v, d AS dist, place FROM (SELECT r.qid, r.v, r.d, row_number() OVER (PARTITION BY r.qid ORDER BY r.d, r.v) AS place FROM r JOIN q ON q.qid = r.qid WHERE r.v <> q.s) x WHERE place <= 5"


@add("k_nearest_allowed", _search(_GEO, batch_sql(8, CUSTOMERS, "customer", (991, 1023), "duckdb"), out=_K_OUT))
def _(spark, sf_dir):
    """The five vertices nearest to each source along allowed roads."""
    return k_nearest(geo(spark, sf_dir), batch(spark, sf_dir, 8, (991, 1023)), 5)


# Streams: replayed from Parquet with availableNow, results as a table.


def _replay(spark: SparkSession, sf_dir: str, build, mode: str = "append") -> DataFrame:
    """Run a streaming query over the events table to its end and return what it wrote."""
    from lcroute.session import scratch_path

    # A folder is what a file stream reads; one file is taken by a glob that matches only it.
    schema = _read(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "*").parquet(f"{sf_dir}/[e]vents.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    target = scratch_path(spark, "stream")
    if mode == "append":
        q = build(stream).writeStream.outputMode("append").format("parquet").option("path", target).option("checkpointLocation", f"{target}-state").trigger(availableNow=True).start()
    else:
        # Complete results replace the table at every batch.
        write = lambda df, _: df.write.mode("overwrite").parquet(target)
        q = build(stream).writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{target}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(target)


_TRAFFIC = "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2"


@add("stream_traffic_tumbling", _TRAFFIC)
def _(spark, sf_dir):
    return _replay(spark, sf_dir, lambda s: s.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour"), "event_type").count(), "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", F.col("count").alias("n"))


@add("stream_traffic_sliding", "SELECT time_bucket(INTERVAL 15 MINUTE, ts) - to_minutes(15 * k) AS start, event_type, count(*) AS n FROM events, (SELECT range AS k FROM range(4)) s GROUP BY 1, 2")
def _(spark, sf_dir):
    return _replay(spark, sf_dir, lambda s: s.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour", "15 minutes"), "event_type").count(), "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", F.col("count").alias("n"))


@add("stream_sessions", """WITH o AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
  s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS i FROM o) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, i""")
def _(spark, sf_dir):
    return _replay(spark, sf_dir, lambda s: s.withWatermark("ts", "10 minutes").groupBy(F.session_window("ts", "30 minutes"), "user_id").count(), "complete").select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), F.col("count").alias("n"))


def _batches(spark: SparkSession, *parts: DataFrame) -> DataFrame:
    """A stream that brings each part as a micro-batch of its own, in order."""
    folder = scratch_path(spark, "arrivals")
    for i, part in enumerate(parts):
        part.coalesce(1).write.parquet(f"{folder}/part={i}")
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/part=*")


def _run(frame: DataFrame) -> DataFrame:
    """Append a stream's rows to a table until its input ends; the table."""
    target = scratch_path(frame.sparkSession, "stream")
    frame.writeStream.outputMode("append").format("parquet").option("path", target).option("checkpointLocation", f"{target}-state").trigger(availableNow=True).start().awaitTermination()
    return frame.sparkSession.read.schema(frame.schema).parquet(target)


def _timed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@add("stream_dedup_late", "SELECT event_id FROM events WHERE ts >= (SELECT max(ts) FROM events) - INTERVAL 2 DAY")
def _(spark, sf_dir):
    """The last two days arrive first, with some rows twice, then a part of them, then every
    event. What is older than the watermark of a day, known since the first arrival, comes too
    late there; the rest has been seen."""
    e = _timed(spark, sf_dir).select("event_id", "ts")
    recent = e.join(e.agg(F.max("ts").alias("last")), F.col("ts") >= F.col("last") - F.expr("INTERVAL 2 DAY")).select("event_id", "ts")
    stream = _batches(spark, recent.union(recent.where("event_id % 3 = 0")), recent.where("event_id % 3 = 1"), e)
    return _run(stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


@add("stream_edge_log", """WITH e AS (SELECT event_id, user_id, ts, CAST(floor(epoch_us(ts) / 1000000) AS BIGINT) AS s, CAST(length(event_type) AS INTEGER) AS kind FROM events),
  n AS (SELECT event_id AS u, lead(event_id) OVER w AS v, lead(s) OVER w - s + 1 AS w, kind AS label FROM e WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) SELECT u, v, w, label FROM n WHERE v IS NOT NULL""")
def _(spark, sf_dir):
    """Arcs between consecutive events of a user; the log arrives in two parts."""
    e = _timed(spark, sf_dir).select("event_id", "ts", "user_id", F.length("event_type").alias("kind"))
    half = e.agg(F.percentile_approx("event_id", 0.5)).first()[0]
    return _run(roads.edge_log(_batches(spark, e.where(F.col("event_id") <= half), e.where(F.col("event_id") > half))))


@add("stream_query_serving", _ONLINE)
def _(spark, sf_dir):
    """A stream of questions answered from a static index."""
    asked = batch(spark, sf_dir)
    target = scratch_path(spark, "served")
    roads.serve_queries(_batches(spark, asked.where("qid < 12"), asked.where("qid >= 12")), *index(spark, sf_dir), target, f"{target}-state").awaitTermination()
    return spark.read.schema("qid long, dist long").parquet(target)


@add("stream_weight_overlay", "SELECT event_id % 100 AS eid, arg_max(event_id % 977 + 1, event_id) AS w FROM events GROUP BY 1")
def _(spark, sf_dir):
    """Weights of edges as the last micro-batch that names them leaves them."""
    e = _read(spark, sf_dir, "events").select((F.col("event_id") % 100).alias("eid"), (F.col("event_id") % 977 + 1).alias("w"), F.col("event_id").alias("ts"))
    half = e.agg(F.percentile_approx("ts", 0.5)).first()[0]
    target = scratch_path(spark, "overlay")
    keep = lambda latest, number: latest.withColumn("number", F.lit(number)).write.mode("append").parquet(target)
    roads.overlay_weights(_batches(spark, e.where(F.col("ts") <= half), e.where(F.col("ts") > half)), keep, f"{target}-state").awaitTermination()
    return spark.read.parquet(target).groupBy("eid").agg(F.max_by("w", "number").alias("w"))


@add("stream_stream_trip", "SELECT a.user_id, a.event_id AS start_id, b.event_id AS end_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, sf_dir):
    """Purchases within an hour after a click of the same user, both sides streams."""
    e = _timed(spark, sf_dir).select("event_id", "ts", "user_id", "event_type")
    side = lambda kind: _batches(spark, e.where(F.col("event_type") == kind)).drop("event_type")
    return _run(roads.trips(side("click"), side("purchase")))
