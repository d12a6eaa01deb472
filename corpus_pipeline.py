"""A corpus pipeline over `documents`: toxicity, language identification, near-duplicates,
benchmark decontamination and mixing. Every stage reads what its predecessor wrote."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from lcroute.llm import decontaminate, langid, mixing, neardup, toxicity
from lcroute.llm.common import table
from lcroute.session import discard, materialize, ship_package

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier chain calls toxic go."""
    ship_package(spark)
    docs = docs.select(*COLUMNS)
    return toxicity.keep_clean(docs, toxicity.learn(docs, table(spark, sf_dir, "labels")))


def drop_unidentified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without letters or far from every language go."""
    ship_package(spark)
    return langid.keep_identified(docs.select(*COLUMNS))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: the one with the smallest doc_id. Rows that repeat
    a doc_id stay or go together; rows without one stay."""
    ship_package(spark)
    docs = docs.select(*COLUMNS)
    verdicts = neardup.near_duplicates(docs).groupBy("doc_id").agg(F.max("kept").alias("kept"))
    gone = materialize(verdicts.where("not kept").select(F.col("doc_id").alias("gone")), "gone")
    few = gone.count() <= neardup.BROADCAST_IDS
    return docs.join(F.broadcast(gone) if few else gone, F.col("doc_id") == F.col("gone"), "left_anti")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    ship_package(spark)
    return decontaminate.keep_uncontaminated(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with how often and how far the mix repeats them; those it takes no word of go."""
    return mixing.mix(docs.select(*COLUMNS), keep=COLUMNS).where("taken > 0")


STAGES = [
    ("toxicity", drop_toxic),
    ("language identification", drop_unidentified),
    ("near-duplicates", drop_near_duplicates),
    ("benchmark decontamination", drop_contaminated),
    ("source mixing", mix_sources),
]

#: The classifiers of the first stages have no SQL form; the tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        kept = materialize(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        discard(docs)
        docs = kept
    return STAGES[-1][1](spark, docs, sf_dir)
