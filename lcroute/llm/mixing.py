"""Mixing sources to target weights by capped water-filling, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from lcroute.session import materialize

WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
SEED = "mix-1"
BROADCAST_SOURCES = 100_000


def text_words() -> Column:
    return F.coalesce(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def seeded(salt: str, key: Column) -> Column:
    """A number in [0, 1) with 20 bits that depends on the seed and the key alone."""
    digest = F.md5(F.concat(F.lit(f"{SEED}/{salt}/"), F.coalesce(key.cast("string"), F.lit(""))))
    return F.conv(F.substring(digest, 1, 5), 16, 10).cast("double") / F.lit(1048576.0)


def targets(sized: DataFrame, weights=WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """source, source_size, target: shares of all words by weight, no source beyond
    max_epochs times its size.

    Sources fill in the order of cap / weight. One is clamped while its cap lies below its
    share of what the clamped ones before it have left; the rest share the remainder by
    weight. That prefix is the fixed point of clamping and resharing again and again, found
    from running sums over the source table (one row per source) in exact integers.
    """
    number = "decimal(38,0)"
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), ((place - 1) % len(weights) + 1).cast("int"))
    per = per.withColumn("weight", weight.cast(number)).withColumn("cap", (F.col("source_size") * max_epochs).cast(number))
    order = Window.orderBy((F.col("cap").cast("double") / F.col("weight").cast("double")).asc(), F.col("source").asc_nulls_last())
    before, whole = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    none = F.lit(0).cast(number)
    per = (
        per.withColumn("left_size", (F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(before), none)).cast(number))
        .withColumn("left_weight", (F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), none)).cast(number))
        .withColumn("full", F.col("cap") * F.col("left_weight") < F.col("weight") * F.col("left_size"))
    )
    rest_size = F.sum("source_size").over(whole) - F.sum(F.when(F.col("full"), F.col("cap")).otherwise(none)).over(whole)
    rest_weight = F.sum("weight").over(whole) - F.sum(F.when(F.col("full"), F.col("weight")).otherwise(none)).over(whole)
    per = per.withColumn("rest_size", rest_size.cast(number)).withColumn("rest_weight", rest_weight.cast(number))
    share = (F.col("weight") * F.col("rest_size")).cast("double") / F.col("rest_weight").cast("double")
    return per.select("source", "source_size", F.when(F.col("full"), F.col("cap").cast("double")).otherwise(share).alias("target"))


def mix(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), weights=WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """The kept columns of every document with size (words), source_size, target (both of
    its source), taken (words the mix takes of it), repeats, part_words and part_start.

    Every document of a source repeats target / source_size times: `repeats` whole times and
    one fractional repetition, a span of part_words words from word part_start on. The seed
    and doc_id alone decide where the span lies and how its length is rounded, so reruns
    agree, each source's taken words differ from its target by rounding only, and no
    document exceeds max_epochs times its size.

    A null text has size 0; a null source is a source of its own, placed last; repeated rows
    count each; a table without words gives targets of 0. Sources are matched by a broadcast
    join up to BROADCAST_SOURCES of them and by a shuffled join beyond, which Spark splits
    where one source holds many of the rows.
    """
    slim = set(keep) <= {"doc_id", "source"}
    sized = docs.withColumn("size", text_words())
    if slim:
        sized = materialize(sized.select("doc_id", "source", "size"), "sized")
    plan = materialize(targets(sized.select("source", "size"), weights, max_epochs), "targets")
    plan = plan.withColumnRenamed("source", "of_source")
    known = F.broadcast(plan) if plan.count() <= BROADCAST_SOURCES else plan
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size").cast("double")).otherwise(0.0)
    mixed = (
        sized.join(known, F.col("source").eqNullSafe(F.col("of_source")), "left")
        .withColumn("rate", rate)
        .withColumn("taken", F.floor(F.col("size").cast("double") * F.col("rate") + seeded("round", F.col("doc_id"))).cast("long"))
        .withColumn("taken", F.when(F.col("size") > 0, F.least("taken", F.col("size") * max_epochs)).otherwise(F.lit(0).cast("long")))
        .withColumn("repeats", F.floor("rate").cast("int"))
        .withColumn("part_words", F.col("taken") - F.col("repeats") * F.col("size"))
        .withColumn("part_start", F.floor(seeded("start", F.col("doc_id")) * (F.col("size") - F.col("part_words") + 1)).cast("long"))
    )
    return mixed.select(*keep, "size", F.coalesce("source_size", F.lit(0).cast("long")).alias("source_size"), F.coalesce("target", F.lit(0.0)).alias("target"), "taken", "repeats", "part_words", "part_start")
