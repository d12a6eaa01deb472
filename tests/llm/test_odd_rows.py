"""Repeated rows, null keys, ties and very long texts, for the operators one by one."""

import os

import pytest
from pyspark.sql import functions as F

from lcroute.llm import decontaminate, langid, licenses, mixing, toxicity, urlfilter
from test_operators import DOCS, contained, docs_of


def test_repeated_rows_and_null_ids_in_mixing(spark):
    rows = [(1, "a b c", "x", "s", 0)] * 2 + [(None, "d e", "x", "s", 0)] * 2 + [(2, None, "x", None, 0)]
    got = mixing.mix(spark.createDataFrame(rows, DOCS)).collect()
    assert sorted((str(r.doc_id), r.size, r.source_size, r.taken) for r in got) == [("1", 3, 10, 3)] * 2 + [("2", 0, 0, 0)] + [("None", 2, 10, 2)] * 2


def test_repeated_pages_count_each(spark):
    rows = [(1, "http://x.org/fr/a", None)] * 2 + [(None, "http://x.org/en", ""), (None, "http://x.org/en", "")]
    got = urlfilter.judge(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert sorted((str(r.page_id), r.rule) for r in got) == [("1", "org/fr/")] * 2 + [("None", None)] * 2


def test_repeated_documents_in_searches(spark):
    template = licenses.TEMPLATES["bsd-3-clause-endorsement"]
    item = "one of the longer sentences that a benchmark would ask about today"
    docs = docs_of(spark, [f"x {template} y", f"x {template} y", f"z {item} w", f"z {item} w", f"z {item} w"], [1, 1, 2, None, None])
    assert sorted((str(r.doc_id), r.license) for r in licenses.scan_licenses(docs).collect()) == [("1", "bsd-3-clause-endorsement")] * 2
    bench = spark.createDataFrame([(5, item), (5, item), (None, item)], "item_id long, text string")
    found = decontaminate.contaminated(docs, bench).collect()
    assert sorted((str(r.doc_id), r.item_id, r.score) for r in found) == [("2", 5, 1.0)] * 2 + [("None", 5, 1.0)] * 4
    assert [r.doc_id for r in decontaminate.keep_uncontaminated(docs, bench).collect()] == [1, 1]


def test_labels_that_disagree_and_repeated_documents(spark):
    labels = spark.createDataFrame([(1, 1, 0), (1, 0, 1), (2, 1, 0), (None, 0, 0)], "doc_id long, quality int, toxic int")
    docs = docs_of(spark, ["bad words here", "bad words here", "good words there", None], [1, 1, 2, None])
    chain = toxicity.learn(docs, labels)
    assert len(toxicity.judge(docs, chain).collect()) == 4 and toxicity.keep_clean(docs, chain).columns == docs.columns


def test_ties_between_languages_go_to_the_smaller(spark):
    texts = ["same words in both"] * 12
    rows = [(i, t, "zz" if i % 2 else "aa", "s", 0) for i, t in enumerate(texts)]
    assert {r.lang_pred for r in langid.identify(spark.createDataFrame(rows, DOCS)).collect()} == {"aa"}


def test_very_long_texts(spark):
    filler = " ".join(f"word{i % 977} other{i % 641}" for i in range(150_000))  # about 2 MB
    item = "a question that stands once at the far end of a very long text"
    long_text = f"{filler} {item}. {licenses.TEMPLATES['isc-text']}"
    docs = docs_of(spark, [long_text, "short one"])
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    assert [(r.doc_id, r.item_id, r.score) for r in decontaminate.contaminated(docs, bench).collect()] == [(0, 1, 1.0)]
    assert [(r.doc_id, r.license, r.containment) for r in licenses.scan_licenses(docs).collect()] == [(0, "isc-text", 1.0)]
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    assert toxicity.judge(docs, toxicity.learn(docs, labels)).count() == 2
    assert {r.doc_id for r in langid.identify(docs).collect()} == {0, 1}
    assert {r.doc_id: r.size for r in mixing.mix(docs).collect()}[0] == len(long_text.split())


@pytest.mark.skipif(not os.path.isdir("/usr/share/common-licenses"), reason="no license texts here")
def test_whole_license_bodies_from_a_folder(spark, tmp_path):
    for name in ("Apache-2.0", "MPL-2.0", "GPL-3"):
        (tmp_path / name).write_text(open(f"/usr/share/common-licenses/{name}").read())
    templates = licenses.read_templates(spark, f"file://{tmp_path}")
    assert sorted(templates) == ["Apache-2.0", "GPL-3", "MPL-2.0"]
    words = templates["GPL-3"].split()
    texts = ["head " + templates["Apache-2.0"] + " tail", " ".join(words[: len(words) * 8 // 10]), " ".join(words[: len(words) // 2]), "none"]
    got = {(r.doc_id, r.license) for r in licenses.scan_licenses(docs_of(spark, texts), templates).collect()}
    assert got == {(i, n) for i, t in enumerate(texts) for n, l in templates.items() if contained(t, l) >= licenses.CONTAINED} == {(0, "Apache-2.0"), (1, "GPL-3")}
