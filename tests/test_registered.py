"""Registered queries read their whole tables: results against brute force in Python."""

from lcroute import queries as core, relational, workloads as W
from lcroute.plans import intask
from lcroute.sources import graphs as G

from conftest import SF


def pareto(pairs):
    """Members of a set of (mask, dist) that no other one dominates."""
    best: dict = {}
    for mask, dist in pairs:
        best[mask] = min(dist, best.get(mask, dist))
    return {(m, d) for m, d in best.items() if not any(o != m and o & ~m == 0 and e <= d for o, e in best.items())}


def test_frontier_queries_read_every_order(spark):
    groups: dict = {}
    for r in spark.read.parquet(f"{SF}/orders.parquet").select("o_custkey", "o_orderpriority", "o_totalprice").collect():
        groups.setdefault(r[0] % 50, []).append((1 << int(r[1][0]) | 1 << r[0] % 3, round(r[2] * 100)))
    kept = {k: pareto(rows) for k, rows in groups.items()}
    flat = lambda f: {(k, m, d) for k, e in f.items() for m, d in e}
    got = lambda name: [tuple(r) for r in core.QUERIES[name](spark, SF).collect()]
    assert set(got("q_frontier_prune")) == flat(kept)
    joined = {k: pareto((m | n, d + e) for m, d in f for n, e in f) for k, f in kept.items()}
    assert set(got("q_frontier_join")) == flat(joined)
    least = lambda f, allowed: min((d for m, d in f if m & ~allowed == 0), default=None)
    assert set(got("q_frontier_lookup")) == {(k, a, least(f, a)) for k, f in kept.items() for a in range(0, 64, 9)}
    assert set(got("q_frontier_sql_functions")) == {(k, len(f), least(f, 30)) for k, f in kept.items()}


def test_every_event_asks_for_the_next_one(spark):
    rows = [tuple(r) for r in spark.read.parquet(f"{SF}/events.parquet").select("event_id", "user_id").collect()]
    later = lambda e, u: min((x for x, y in rows if y == u + 1 and x > e), default=None)
    want = {(e, later(e, u)) for e, u in rows}
    got = relational.QUERIES["join_asof_next_event"](spark, SF).collect()
    assert {tuple(r) for r in got} == {w for w in want if w[1] is not None} and len(got) == len({e for e, n in want if n is not None})


def test_every_linked_pair_of_the_web_is_asked(spark):
    links: dict = {}
    for r in core._graph(spark, SF, "web", G.web()).collect():
        links.setdefault((r.u, r.v), []).append(r)
    # Links go from pages to targets only, so a route is one link.
    want = []
    for qid, pair in enumerate(sorted(links), 1):
        own = links[pair]
        allowed = 15 - min(r["mask"] for r in own) * (min(r.eid for r in own) % 2)
        want.append((qid, min((r.w for r in own if r["mask"] & ~allowed == 0), default=None)))
    got = core.QUERIES["q_directed_web"](spark, SF).select("qid", "dist").collect()
    assert sorted(tuple(r) for r in got) == want


def test_searches_and_definition_meet_the_customers(spark):
    arcs = intask.arcs_of([(r.eid, r.u, r.v, r.w, r["mask"]) for r in core.geo(spark, SF).collect()])
    asked = core.batch(spark, SF).collect()
    want = {(r.qid, intask.dijkstra(arcs, r.s, r["mask"])[0].get(r.t)) for r in asked}
    assert all(r.s > W.CUSTOMERS and r.t > W.CUSTOMERS for r in asked)
    for name in ("q_online_relaxation", "q_tree_definition"):
        assert {tuple(r) for r in core.QUERIES[name](spark, SF).select("qid", "dist").collect()} == want
