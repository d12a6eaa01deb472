"""Frontier algebra: Pareto sets of (label mask, distance).

A frontier is an ARRAY<STRUCT<mask, dist>> sorted by (dist, bit count, mask) in which no
member is dominated: another with a subset of its labels and no larger distance. The sorted
order makes one pass enough to prune, and makes a masked lookup its first hit. The same
operations exist on exploded rows, where the shuffle does the grouping.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

TYPE = "array<struct<mask:bigint,dist:bigint>>"


def mask_of(labels: Column) -> Column:
    """Bit mask of an array of label codes 0..62."""
    return F.aggregate(labels, F.lit(0).cast("bigint"), lambda m, x: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), x.cast("int"))))


def is_subset(a: Column, b: Column) -> Column:
    return a.bitwiseAND(F.bitwise_not(b)) == 0


def dominates(x: Column, y: Column) -> Column:
    return is_subset(x["mask"], y["mask"]) & (x["dist"] <= y["dist"])


def _sorted(f: Column) -> Column:
    keyed = F.transform(f, lambda x: F.struct(x["dist"].alias("dist"), F.bit_count(x["mask"]).alias("bits"), x["mask"].alias("mask")))
    return F.array_sort(F.array_distinct(keyed))


def frontier_prune(f: Column) -> Column:
    """Drop every dominated member; equal members count once."""
    kept = F.aggregate(
        _sorted(f),
        F.array().cast(TYPE),
        lambda acc, x: F.when(F.exists(acc, lambda y: is_subset(y["mask"], x["mask"])), acc).otherwise(F.concat(acc, F.array(F.struct(x["mask"].alias("mask"), x["dist"].alias("dist"))))),
    )
    return kept


def frontier_join(a: Column, b: Column) -> Column:
    """Every way to go by a and then by b: unions of masks, sums of distances."""
    pairs = F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: F.struct(x["mask"].bitwiseOR(y["mask"]).alias("mask"), (x["dist"] + y["dist"]).alias("dist")))))
    return frontier_prune(pairs)


def frontier_merge(a: Column, b: Column) -> Column:
    return frontier_prune(F.concat(a, b))


def frontier_lookup(f: Column, mask: Column) -> Column:
    """Smallest distance under a mask: the first allowed member, null where there is none."""
    allowed = F.filter(f, lambda x: is_subset(x["mask"], mask))
    return F.when(F.size(allowed) > 0, allowed[0]["dist"])


def frontier_agg(mask: Column, dist: Column) -> Column:
    """Aggregate of (mask, dist) rows to one frontier."""
    return frontier_prune(F.collect_list(F.struct(mask.cast("bigint").alias("mask"), dist.cast("bigint").alias("dist"))))


def path_rows(hops: DataFrame) -> DataFrame:
    """(qid, path): the edge rows of each path as one array in order, no longer than the
    path. Repeated rows of a position count once."""
    hop = F.struct("pos", "eid", "u", "v", "w", "mask")
    return hops.groupBy("qid").agg(F.array_sort(F.collect_set(hop)).alias("path"))


def path_weight(path: Column) -> Column:
    """Sum of the weights along a path; 0 for the empty path, null for none."""
    return F.aggregate(path, F.lit(0).cast("bigint"), lambda total, x: total + x["w"])


def path_mask(path: Column) -> Column:
    """Union of the labels along a path; empty for the empty path, null for none."""
    return F.aggregate(path, F.lit(0).cast("bigint"), lambda labels, x: labels.bitwiseOR(x["mask"]))


def frontier_join_rows(a: DataFrame, b: DataFrame, on: str) -> DataFrame:
    """Row form over a shared vertex: columns u, mask, dist of a and v, mask, dist of b."""
    x = a.select(F.col(on), "u", F.col("mask").alias("ma"), F.col("dist").alias("da"))
    y = b.select(F.col(on), "v", F.col("mask").alias("mb"), F.col("dist").alias("db"))
    return x.join(y, on).select("u", "v", F.col("ma").bitwiseOR(F.col("mb")).alias("mask"), (F.col("da") + F.col("db")).alias("dist"))


def frontier_prune_rows(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Row form of the prune. The first aggregate runs partly before the shuffle and leaves a
    row per mask; only those meet in the fold."""
    least = rows.groupBy(*keys, "mask").agg(F.min("dist").alias("dist"))
    folded = least.groupBy(*keys).agg(frontier_agg(F.col("mask"), F.col("dist")).alias("f"))
    return folded.select(*keys, F.explode("f").alias("e")).select(*keys, F.col("e.mask").alias("mask"), F.col("e.dist").alias("dist"))


def register(spark: SparkSession) -> None:
    """The algebra as SQL functions. They are SQL expressions themselves, so the optimizer
    inlines them; no Python runs for a row."""
    subset = "({a} & ~{b}) = 0"
    prune = (
        "aggregate(array_sort(array_distinct(transform({f}, x -> struct(x.dist AS dist, bit_count(x.mask) AS bits, x.mask AS mask)))), "
        f"cast(array() AS {TYPE}), (acc, x) -> if(exists(acc, y -> (y.mask & ~x.mask) = 0), acc, concat(acc, array(struct(x.mask AS mask, x.dist AS dist)))))"
    )
    pairs = "flatten(transform(a, x -> transform(b, y -> struct(x.mask | y.mask AS mask, x.dist + y.dist AS dist))))"
    for text in (
        f"mask_subset(a BIGINT, b BIGINT) RETURNS BOOLEAN RETURN {subset.format(a='a', b='b')}",
        f"frontier_prune(f {TYPE}) RETURNS {TYPE} RETURN {prune.format(f='f')}",
        f"frontier_join(a {TYPE}, b {TYPE}) RETURNS {TYPE} RETURN {prune.format(f=pairs)}",
        f"frontier_lookup(f {TYPE}, m BIGINT) RETURNS BIGINT RETURN try_element_at(filter(f, x -> (x.mask & ~m) = 0), 1).dist",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
