"""Table functions: all label sets of an alphabet, and the edges on a stored path."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="mask: bigint, size: int")
class AllMasks:
    def eval(self, labels: int):
        for mask in range(1 << labels):
            yield mask, mask.bit_count()


@udtf(returnType="pos: int, u: bigint, v: bigint")
class PathHops:
    def eval(self, vertices: list):
        for i, (u, v) in enumerate(zip(vertices or [], (vertices or [])[1:])):
            yield i, u, v


def register(spark: SparkSession) -> None:
    spark.udtf.register("all_masks", AllMasks)
    spark.udtf.register("path_hops", PathHops)
