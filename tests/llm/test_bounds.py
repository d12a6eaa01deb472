"""Operators whose work is cut by size give the same results whatever the cut."""

import random

import numpy as np
import pytest

from lcroute.llm import decontaminate, neardup, topk
from test_operators import brute_components, brute_top, docs_of


def test_many_query_blocks_and_mixed_lengths(spark, monkeypatch):
    monkeypatch.setattr(topk, "QUERY_BLOCK", 7)
    monkeypatch.setattr(topk, "QUERY_ROWS", 3)
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(5, 6)) * 3
    rows = [(i, (centres[i % 5] + rng.normal(size=6) * 0.3).astype(np.float32).tolist()) for i in range(240)]
    odd = [(1000 + i, [1.0] * n) for i, n in enumerate([3, 5, 5, 7, 1])]
    frame = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>")
    got = sorted(map(tuple, topk.search(frame, "vec_id % 5 = 0").collect()))
    assert got == brute_top(rows, 10, 5)


def test_packed_blocks_hold_every_pivot_once():
    first, several = topk._packed({0: 3, 1: 4, 2: 30, 3: 1, 4: 6, 5: 5}, 10)
    assert several == {0: 1, 1: 1, 2: 3, 3: 1, 4: 1, 5: 1}
    assert first[0] == first[1] and len({*range(first[2], first[2] + 3)} & {first[0], first[3], first[4], first[5]}) == 0
    assert first[3] == first[4] != first[5]


def test_scores_beyond_64_bits_are_clipped(spark):
    rows = [(0, [1e16, 1e16]), (1, [1e16, 1e16]), (2, [-1e16, -1e16]), (3, [3.0, 0.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = [tuple(r) for r in topk.search(frame, "vec_id = 0").orderBy("rank").collect()]
    assert [(g[2]) for g in got] == [1, 3, 2] and got[0][3] == 2**63 - 1 and got[2][3] == -(2**63)


def test_a_query_id_with_two_vectors_asks_with_the_least(spark):
    frame = spark.createDataFrame([(0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [5.0, 0.0]), (2, [0.0, 5.0])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in topk.search(frame, "vec_id = 0").orderBy("rank").collect()] == [(0, 1, 2, 1024 * 5120), (0, 2, 1, 0)]


def test_benchmark_in_many_blocks(spark, monkeypatch):
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    items = [[word() for _ in range(25)] for _ in range(12)]
    texts = [" ".join([word() for _ in range(60)] + (items[i % 12] if i % 2 else []) + [word() for _ in range(40)]) for i in range(36)]
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(items)], "item_id long, text string")
    docs = docs_of(spark, texts + [None, "", texts[1]], [*range(36), 36, None, None])
    one = sorted(map(str, decontaminate.contaminated(docs, bench).collect()))
    kept = sorted(map(str, decontaminate.keep_uncontaminated(docs, bench).collect()))
    monkeypatch.setattr(decontaminate, "BLOCK_BYTES", 500)
    assert sorted(map(str, decontaminate.contaminated(docs, bench).collect())) == one and len(one) == 19
    assert sorted(map(str, decontaminate.keep_uncontaminated(docs, bench).collect())) == kept and len(kept) == 20


def test_contamination_by_the_whole_definition(spark):
    """Against every pair: a shared five-word gram and a full alignment of all words. Here
    each gram is in so few documents that all are seeds."""
    from test_operators import full_alignment

    rng = random.Random(21)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    items = [[word() for _ in range(rng.randrange(5, 30))] for _ in range(8)]
    texts = []
    for i in range(60):
        own = list(items[i % 8])
        a = rng.randrange(len(own))
        part = own[a:] + own[:a] if i % 3 == 0 else own[: max(1, len(own) * (i % 10 + 1) // 10)]
        for _ in range(rng.randrange(3)):
            part[rng.randrange(len(part))] = word()
        texts.append([word() for _ in range(rng.randrange(30))] + part + [word() for _ in range(rng.randrange(30))])
    grams = lambda w: {tuple(w[k : k + 5]) for k in range(len(w) - 4)}
    want = {}
    for d, t in enumerate(texts):
        for i, w in enumerate(items):
            score = full_alignment(t, w)
            if grams(t) & grams(w) and score >= decontaminate.least_score(len(w)):
                want[d, i] = score / (decontaminate.MATCH * len(w))
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(items)], "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.score for r in decontaminate.contaminated(docs_of(spark, [" ".join(t) for t in texts]), bench).collect()}
    assert got == want and 20 < len(want) < 60


@pytest.mark.parametrize("shingles", [200, 1 << 20])
def test_near_duplicate_blocks_by_size(spark, monkeypatch, shingles):
    monkeypatch.setattr(neardup, "BLOCK_SHINGLES", shingles)
    rng = random.Random(15)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    base = [word() for _ in range(120)]
    rows = []
    for i in range(90):
        own = base[: 60 + i % 60]
        for _ in range(rng.randrange(4)):
            own[rng.randrange(len(own))] = word()
        rows.append(" ".join(own))
    want, _ = brute_components(list(enumerate(rows)))
    assert {r.doc_id: r.component_id for r in neardup.near_duplicates(docs_of(spark, rows)).collect()} == want
