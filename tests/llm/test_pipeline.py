"""The corpus pipeline against a step-by-step version in plain Python."""

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

import corpus_pipeline
from lcroute.llm import decontaminate, langid, mixing, toxicity
from test_operators import brute_components, full_alignment  # noqa: F401

SF = "/root/testdata/sf0.001"


def test_stages_against_plain_python(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    chain = toxicity.learn(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    _, toxic = toxicity.decide(chain, pa.array([r.text for r in rows.values()]))
    left = {i: r for (i, r), t in zip(rows.items(), toxic) if not t}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    assert np.mean([labels[i] == 0 for i in left if i in labels]) > 0.95

    one = corpus_pipeline.drop_toxic(spark, docs, SF)
    assert {r.doc_id for r in one.collect()} == set(left) and one.columns == docs.columns

    frame = spark.createDataFrame([tuple(r) for r in left.values()], docs.schema)
    two = corpus_pipeline.drop_unidentified(spark, frame, SF)
    model = langid.learn(frame)
    left = {i: r for i, r in left.items() if not model.predict([r.text])[2][0]}
    assert {r.doc_id for r in two.collect()} == set(left)

    frame = spark.createDataFrame([tuple(r) for r in left.values()], docs.schema)
    three = corpus_pipeline.drop_near_duplicates(spark, frame, SF)
    comp, _ = brute_components([(i, r.text) for i, r in left.items()])
    left = {i: r for i, r in left.items() if comp[i] == i}
    assert {r.doc_id for r in three.collect()} == set(left)

    frame = spark.createDataFrame([tuple(r) for r in left.values()], docs.schema)
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    found = {r.doc_id for r in decontaminate.contaminated(frame, bench).collect()}
    items = [r.text for r in bench.collect()]
    assert all(i in found for i, r in left.items() if any(t in r.text for t in items))
    four = corpus_pipeline.drop_contaminated(spark, frame, SF)
    left = {i: r for i, r in left.items() if i not in found}
    assert {r.doc_id for r in four.collect()} == set(left)

    frame = spark.createDataFrame([tuple(r) for r in left.values()], docs.schema)
    five = corpus_pipeline.mix_sources(spark, frame, SF)
    want = {r.doc_id: r.taken for r in mixing.mix(frame).where("taken > 0").collect()}
    assert {r.doc_id: r.taken for r in five.collect()} == want
    assert {r.doc_id for r in corpus_pipeline.run(spark, SF).collect()} == set(want)


def test_stages_take_odd_rows(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    odd = spark.createDataFrame([(None, None, None, None, None), (1, "", "en", None, 0), (2, "the and of it", None, "a", 1), (2, "the and of it", None, "a", 1)], schema).withColumn("kept", F.lit(False))
    for frame in (odd, odd.limit(0)):
        for _, stage in corpus_pipeline.STAGES:
            assert stage(spark, frame, SF).count() <= 4
