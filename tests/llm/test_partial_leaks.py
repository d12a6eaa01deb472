import random

from lcroute.llm import decontaminate


def test_a_half_in_many_documents_is_found_beside_a_rare_rest(spark):
    rng = random.Random(7)
    item = ["".join(rng.choice("klmnop") for _ in range(6)) for _ in range(40)]
    texts = [f"doc {i} {rng.random()} {' '.join(item[:20])} tail {i}" for i in range(60)]
    texts += [f"whole {i} {' '.join(item)} end" for i in range(2)] + [f"clean {i} text of its own" for i in range(30)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    got = {r.doc_id: r.score for r in decontaminate.contaminated(docs, bench).collect()}
    assert set(got) == set(range(62)) and got[0] == 0.5 and got[60] == 1.0
    kept = decontaminate.keep_uncontaminated(docs, bench)
    assert sorted(r.doc_id for r in kept.collect()) == list(range(62, 92))
