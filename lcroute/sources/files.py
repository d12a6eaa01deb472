"""Graphs from and to files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from lcroute.sources.graphs import numbered

EDGE_FIELDS = "u BIGINT, v BIGINT, w BIGINT, label INT"


def read_road_text(spark: SparkSession, path: str, layout: str = "arc", delimiter: str = ",") -> tuple[DataFrame, DataFrame]:
    """(edges, bad lines) of road files.

    layout "arc": lines `a <u> <v> <w> <label>`, comments start with c, a problem line with
    p. "csv": u, v, w, label with the delimiter. "json": one object a line. Lines that don't
    parse, or have no positive weight or a self-loop, come back apart with their text.
    """
    lines = spark.read.text(path)
    if layout == "arc":
        body = lines.where(~F.col("value").rlike(r"^\s*([cp]\b.*)?$"))
        cells = F.split(F.trim("value"), r"\s+")
        part = lambda i, t: F.expr(f"try_cast(try_element_at(split(trim(value), '\\\\s+'), {i}) AS {t})")
        parsed = body.select("value", F.when(cells[0] == "a", F.struct(part(2, "BIGINT").alias("u"), part(3, "BIGINT").alias("v"), part(4, "BIGINT").alias("w"), part(5, "INT").alias("label"))).alias("e"))
    elif layout == "csv":
        body = lines.where(F.trim("value") != "")
        parsed = body.select("value", F.from_csv("value", EDGE_FIELDS, {"sep": delimiter, "mode": "PERMISSIVE"}).alias("e"))
    elif layout == "json":
        body = lines.where(F.trim("value") != "")
        parsed = body.select("value", F.from_json("value", EDGE_FIELDS).alias("e"))
    else:
        raise ValueError(layout)
    good = F.coalesce((F.col("e.w") > 0) & (F.col("e.u") != F.col("e.v")) & (F.col("e.label") >= 0), F.lit(False))
    edges = numbered(parsed.where(good).select("e.u", "e.v", "e.w", "e.label"), ["u", "v", "label", "w"])
    edges = edges.select("eid", "u", "v", "w", "label", F.expr("shiftleft(1L, label)").alias("mask"))
    return edges, parsed.where(~good).select(F.col("value").alias("line"))


def write_edges(edges: DataFrame, path: str, form: str = "parquet", by_label: bool = True) -> None:
    """Write a graph as parquet, orc, csv or json; by label, so that a label filter prunes."""
    writer = edges.write.mode("overwrite")
    if by_label:
        writer = writer.partitionBy("label")
    writer.format(form).options(**({"header": "true"} if form == "csv" else {})).save(path)


def save_bucketed(ftree: DataFrame, table: str, buckets: int = 8) -> None:
    """Catalog table bucketed by owner, so that pair lookups join without a shuffle."""
    ftree.write.mode("overwrite").bucketBy(buckets, "v").sortBy("v", "u").saveAsTable(table)
