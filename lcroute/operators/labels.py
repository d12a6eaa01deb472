"""Labels of a graph: dictionary, merging by frequency, buckets, induced subgraphs."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window, functions as F


def label_dictionary(edges: DataFrame, label_col: str = "label", category: Column | None = None) -> DataFrame:
    """(label, name, category, freq): codes by falling frequency, ties by name."""
    counted = edges.groupBy(F.col(label_col).alias("name")).agg(F.count("*").alias("freq"))
    kind = category if category is not None else F.lit(None).cast("string")
    order = Window.orderBy(F.desc("freq"), "name")
    return counted.select((F.row_number().over(order) - 1).alias("label"), "name", kind.alias("category"), "freq")


def geo_category(label: Column) -> Column:
    """The four main road classes of the derived geographic graph."""
    return F.when(label == 0, "A1").when(label <= 2, "A2").when(label <= 4, "A3").otherwise("A4")


def induce(edges: DataFrame, mask: int | Column) -> DataFrame:
    """Edges whose label is allowed. Given a whole mask, the label list goes into the filter
    as well, so that a table partitioned by label is pruned."""
    if isinstance(mask, int):
        return edges.where(F.col("label").isin([b for b in range(63) if mask >> b & 1]))
    return edges.where(F.col("mask").bitwiseAND(F.bitwise_not(mask)) == 0)


def arcs(edges: DataFrame, directed: bool = False) -> DataFrame:
    forward = edges.select("eid", "u", "v", "w", "label", "mask")
    return forward if directed else forward.unionByName(forward.select("eid", F.col("v").alias("u"), F.col("u").alias("v"), "w", "label", "mask"))


def neighbors(edges: DataFrame) -> DataFrame:
    return arcs(edges).groupBy("u").agg(F.sort_array(F.collect_set("v")).alias("neighbors"))


def degree(edges: DataFrame) -> DataFrame:
    return arcs(edges).groupBy("u").agg(F.count_distinct("v").alias("degree"))


def merge_labels(dictionary: DataFrame, target: int, within: str = "category") -> DataFrame:
    """(label, new_label): merge two neighbouring labels of least difference in frequency,
    never across categories, until target labels (or no such pair) are left. The dictionary
    has a row per label, so the loop runs on the driver and its result joins back."""
    rows = dictionary.collect()
    groups = [([r["label"]], r["freq"], r[within]) for r in rows]
    names = {r["label"]: str(r["name"]) for r in rows}
    while len(groups) > target:
        best = None
        for kind in {g[2] for g in groups}:
            own = sorted((g for g in groups if g[2] == kind), key=lambda g: (g[1], min(names[x] for x in g[0])))
            for a, b in zip(own, own[1:]):
                key = (b[1] - a[1], a[1], min(names[x] for x in a[0]))
                if best is None or key < best[0]:
                    best = (key, a, b)
        if best is None:
            break
        _, a, b = best
        groups = [g for g in groups if g is not a and g is not b] + [(a[0] + b[0], a[1] + b[1], a[2])]
    groups.sort(key=lambda g: (str(g[2]), -g[1], min(g[0])))
    out = [(x, i) for i, g in enumerate(groups) for x in sorted(g[0])]
    return dictionary.sparkSession.createDataFrame(pd.DataFrame(out, columns=["label", "new_label"]), "label int, new_label int")


def bucket_labels(dictionary: DataFrame, n_frequent: int, n_buckets: int, balance: str = "labels") -> DataFrame:
    """(label, code, frequent): the n_frequent most frequent labels keep a code of their own,
    the others share n_buckets, even by number of labels or ("edges") by their frequencies."""
    by_freq = Window.orderBy(F.desc("freq"), "name")
    ranked = dictionary.withColumn("place", F.row_number().over(by_freq) - 1)
    rare = Window.orderBy(F.desc("freq"), "name")
    if balance == "labels":
        share = F.ntile(n_buckets).over(rare) - 1
    else:
        ahead = F.coalesce(F.sum("freq").over(rare.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        share = F.least(F.floor(ahead * n_buckets / F.sum("freq").over(Window.partitionBy())), F.lit(n_buckets - 1))
    frequent = ranked.where(F.col("place") < n_frequent).select("label", F.col("place").cast("int").alias("code"), F.lit(True).alias("frequent"))
    return frequent.union(ranked.where(F.col("place") >= n_frequent).select("label", (share + n_frequent).cast("int").alias("code"), F.lit(False)))


def recode(edges: DataFrame, mapping: DataFrame, code: str) -> DataFrame:
    """Edges under new label codes; the mapping has a row per label and is broadcast."""
    to = mapping.select("label", F.col(code).alias("to"))
    out = edges.join(F.broadcast(to), "label").withColumn("label", F.col("to").cast("int")).drop("to")
    return out.withColumn("mask", F.expr("shiftleft(1L, label)")).select("eid", "u", "v", "w", "label", "mask")


def validate_edges(edges: DataFrame) -> DataFrame:
    """(problem, n): edges that the data model rejects."""
    return edges.agg(
        F.count_if(F.col("w").isNull() | (F.col("w") <= 0)).alias("weight not positive"),
        F.count_if(F.col("label").isNull() | (F.col("label") < 0) | (F.col("label") > 62)).alias("label out of range"),
        F.count_if(F.col("u").isNull() | F.col("v").isNull()).alias("end missing"),
        F.count_if(F.col("u") == F.col("v")).alias("self-loop"),
    ).unpivot([], ["weight not positive", "label out of range", "end missing", "self-loop"], "problem", "n")


def is_allowed_path(paths: DataFrame, queries: DataFrame, answers: DataFrame) -> DataFrame:
    """(qid, ok): every path runs from s to t, hangs together, uses allowed labels only and
    weighs what the answer says. paths: (qid, pos, u, v, w, mask)."""
    step = Window.partitionBy("qid").orderBy("pos")
    joined = paths.withColumn("next", F.lead("u").over(step))
    per = joined.groupBy("qid").agg(
        F.min_by("u", "pos").alias("first"), F.max_by("v", "pos").alias("last"), F.sum("w").alias("weight"), F.bit_or("mask").alias("used"), F.bool_and(F.col("next").isNull() | (F.col("next") == F.col("v"))).alias("whole")
    )
    met = queries.join(answers, "qid").join(per, "qid", "left")
    ok = (F.col("first") == F.col("s")) & (F.col("last") == F.col("t")) & F.col("whole") & (F.col("weight") == F.col("dist")) & (F.col("used").bitwiseAND(F.bitwise_not("mask")) == 0)
    none = F.col("first").isNull() & (F.col("dist").isNull() | (F.col("s") == F.col("t")))
    return met.select("qid", F.coalesce(ok, none).alias("ok"))
