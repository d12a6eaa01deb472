"""Vertex cuts of a tree decomposition and the invariants that the method rests on."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from lcroute.operators.query import chain_rows


def separator(bags: DataFrame, pairs: DataFrame) -> DataFrame:
    """(qid, cut): the bag of the lowest common ancestor, which every s-t path crosses when
    neither end is an ancestor of the other."""
    from lcroute.operators.decomposition import lca

    return lca(bags, pairs).join(bags.select(F.col("v").alias("lca"), F.col("bag").alias("cut")), "lca").select("qid", "cut")


def cut_distance(to_s: DataFrame, to_t: DataFrame) -> DataFrame:
    """(qid, dist): the least sum over a cut of (qid, x, dist) from either end."""
    both = to_s.select("qid", "x", F.col("dist").alias("a")).join(to_t.select("qid", "x", F.col("dist").alias("b")), ["qid", "x"])
    return both.groupBy("qid").agg(F.min(F.col("a") + F.col("b")).alias("dist"))


def check_chain_lemmas(bags: DataFrame) -> DataFrame:
    """(lemma, violations): all vertices in the bags from a vertex to its root number at most
    depth + 1, and the vertices gained at the steps of a climb are disjoint."""
    ends = bags.select(F.col("v").alias("qid"), F.col("v").alias("s"), F.col("root").alias("t"))
    chains = chain_rows(bags, ends).where("side = 's'")
    sizes = chains.select("qid", F.explode("bag").alias("x")).groupBy("qid").agg(F.count_distinct("x").alias("n"))
    depth = bags.select(F.col("v").alias("qid"), "depth")
    large = sizes.join(depth, "qid").where("n > depth + 1").agg(F.count("*").alias("violations"))
    gained = chains.where("below is not null").select("qid", F.explode(F.array_except("bag", "below")).alias("x"))
    twice = gained.groupBy("qid", "x").count().where("count > 1").agg(F.count("*").alias("violations"))
    return large.select(F.lit("chain size").alias("lemma"), "violations").union(twice.select(F.lit("disjoint gains"), "violations"))


def preserved_multigraph(partials: DataFrame, bags: DataFrame, eliminated: int) -> DataFrame:
    """(u, v, mask, dist): the graph left after a number of eliminations, an edge for each
    entry of the partial frontiers between vertices not yet eliminated."""
    left = bags.where(F.col("rank") >= eliminated).select("v")
    return partials.join(left, "v").where("dir = 0").select(F.col("v").alias("u"), F.col("u").alias("v"), "mask", "dist")
