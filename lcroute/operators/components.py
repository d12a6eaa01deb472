"""Connected components of an edge table by repeated contraction."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, functions as F

from lcroute.plans import intask
from lcroute.session import discard, materialize, ship_package

#: Edges that are left to one task: contraction halves what is left, so the rounds above are
#: as many as the logarithm of the edges over this bound.
CORE_EDGES = 16_000
#: Edges between pieces that the growth of regions takes to one task, as arrays of numbers.
GROWN_EDGES = 1_000_000


def contracted(given: DataFrame, max_rounds: int, core_edges: int) -> tuple[list[DataFrame], DataFrame]:
    """The images (at, low) of each round and the edges (a, b) left, at most core_edges, of
    given distinct edges without loops: a node is mapped to one that it can reach."""
    images, edges = [], given
    while edges.count() > core_edges:
        if len(images) == max_rounds:
            raise RuntimeError(f"components: not settled after {max_rounds} rounds")
        both = edges.union(edges.select("b", "a"))
        salt = len(images) // 2
        place = lambda c: F.struct(F.xxhash64(c, F.lit(salt)).alias("digest"), F.col(c).alias("node"))  # noqa: E731, B023
        image = both.groupBy("a").agg(F.min(place("b")).alias("first")).select(F.col("a").alias("at"), F.least(place("a"), "first")["node"].alias("low"))
        image = materialize(image, "image")
        half = edges.join(image, edges.a == image["at"]).select(F.col("low").alias("a"), "b")
        moved = half.join(image, half.b == image["at"]).select("a", F.col("low").alias("b"))
        moved = moved.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        moved = materialize(moved, "edges")
        if edges is not given:
            discard(edges)
        images.append(image)
        edges = moved
    return images, edges


def components(edges: DataFrame, max_rounds: int = 64, core_edges: int = CORE_EDGES) -> DataFrame:
    """(node, component): the smallest node that each node of edges (a, b) can reach.

    Every round maps each node to the first of itself and its neighbours and contracts the
    graph to these images. First is by a digest of the node, a new one every other round: by
    the nodes themselves a path in their order would lose one of them a round, by digests it
    loses half; stars vanish in the two rounds that share a digest. Once at most core_edges
    edges are left, one task joins them. The images compose to the components at the end.
    Nodes without an edge don't appear. Each round's tables are written to the shared folder.
    """
    ship_package(edges.sparkSession)
    given = materialize(edges.select("a", "b").where("a is not null and b is not null and a <> b").distinct(), "edges")
    labels = given.select(F.explode(F.array("a", "b")).alias("node")).distinct().withColumn("component", F.col("node"))
    images, edges = contracted(given, max_rounds, core_edges)

    def core(_, pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame(list(intask.united(zip(pdf["a"].tolist(), pdf["b"].tolist())).items()), columns=["at", "low"])

    images.append(materialize(edges.groupBy().applyInPandas(core, "at long, low long"), "image"))
    for image in images:
        labels = labels.join(image, labels.component == image["at"], "left").select("node", F.coalesce("low", "component").alias("component"))
    if len(images) > 1:  # a contracted component goes by a node that needn't be its smallest
        labels = materialize(labels, "labels")
        least = labels.groupBy("component").agg(F.min("node").alias("least"))
        named = labels.join(least, "component").select("node", F.col("least").alias("component"))
    else:
        named = labels
    named = materialize(named, "labels")
    discard(given, edges, *images, *([labels] if len(images) > 1 else []))
    return named


def regions(edges: DataFrame, size: int, core_edges: int = GROWN_EDGES, max_rounds: int = 64) -> DataFrame:
    """(v, region): the vertices of edges(u, v) in regions of about `size` near vertices.

    The graph is contracted as for its components, but only to core_edges edges; what is
    left, pieces of vertices with a common neighbour and how many each has, is grown breadth-first to regions
    in one task, and small rests join a neighbour. A piece is never cut, so a region may be
    larger than asked for, and without the neighbour it needn't be connected."""
    ship_package(edges.sparkSession)
    given = materialize(edges.select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b")).where("a <> b").distinct(), "edges")
    nodes = edges.select(F.explode(F.array("u", "v")).alias("v")).where("v is not null").distinct().withColumn("piece", F.col("v"))
    images, left = contracted(given, max_rounds, core_edges)
    for image in images:
        nodes = nodes.join(image, nodes.piece == image["at"], "left").select("v", F.coalesce("low", "piece").alias("piece"))
    nodes = materialize(nodes, "pieces")
    sizes = nodes.groupBy("piece").agg(F.count("*").alias("n")).where("n > 1")

    def run(_, pdf: pd.DataFrame, many: pd.DataFrame) -> pd.DataFrame:
        weights = dict(zip(many["piece"].tolist(), many["n"].tolist()))
        a, b = pdf["a"].to_numpy(), pdf["b"].to_numpy()
        ids, region = intask.grow(a, b, size, weights)
        return pd.DataFrame({"at": ids, "region": intask.absorb(a, b, ids, region, size, weights)})

    one = F.lit(0).alias("one")
    grown = left.groupBy(one).cogroup(sizes.groupBy(one)).applyInPandas(run, "at long, region long")
    out = nodes.join(materialize(grown, "grown"), F.col("piece") == F.col("at"), "left").select("v", F.coalesce("region", "piece").alias("region"))
    out = materialize(out, "regions")
    discard(given, nodes, left, *images)
    return out
