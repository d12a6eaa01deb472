"""python -m lcroute.cli build|query: build an index from road files, answer queries."""

from __future__ import annotations

import argparse

from pyspark.sql import SparkSession

from lcroute.operators import decomposition as D, index as I, query as Q
from lcroute.sources.files import read_road_text


def main(arguments: list[str] | None = None) -> None:
    top = argparse.ArgumentParser(prog="lcroute", description=__doc__)
    commands = top.add_subparsers(dest="command", required=True)
    b = commands.add_parser("build")
    b.add_argument("roads")
    b.add_argument("index")
    b.add_argument("--layout", default="arc", choices=["arc", "csv", "json"])
    b.add_argument("--method", default="rounds", choices=["rounds", "strict"])
    b.add_argument("--subtree", type=int, default=512)
    q = commands.add_parser("query")
    q.add_argument("index")
    q.add_argument("queries", help="Parquet with qid, s, t, mask")
    q.add_argument("answers")
    q.add_argument("--engine", default="arrow", choices=["arrow", "hof", "sync"])
    a = top.parse_args(arguments)
    spark = SparkSession.builder.getOrCreate()
    if a.command == "build":
        edges, bad = read_road_text(spark, a.roads, a.layout)
        print(f"{bad.count()} lines rejected")
        bags = D.decompose(edges, a.method, largest=a.subtree)
        I.write_index(I.build(edges, bags), bags, a.index)
    else:
        ftree, bags = I.read_index(spark, a.index)
        Q.query_tree(ftree, bags, spark.read.parquet(a.queries), a.engine).write.parquet(a.answers)


if __name__ == "__main__":
    main()
