"""The toxicity chain and the language model against versions in plain Python."""

import math
import random
import re

import numpy as np
import pyarrow as pa
import pytest

from lcroute.llm import bytetext, langid, toxicity
from test_operators import DOCS, docs_of

WORDS = [f"{a}{b}" for a in ("al", "bek", "corda", "dumila", "estorando") for b in ("x", "yy", "zon", "wer")]


def sample(n, seed):
    rng = random.Random(seed)
    labels, texts = [], []
    for i in range(n):
        q, t = int(i % 4 == 0), int(i % 3 == 0)
        own = [rng.choice(WORDS[:14]) for _ in range(rng.randrange(20, 60))]
        own += [WORDS[15]] * (2 * q if rng.random() < 0.7 else rng.randrange(2)) + [WORDS[17]] * (2 * t if rng.random() < 0.9 else 0)
        rng.shuffle(own)
        texts.append(" ".join(own).title())
        labels.append([q, t])
    return texts, np.array(labels)


def plain_densities(text):
    """{(kind, word or beginning): count / (words + SMOOTH)}"""
    words = [w.lower() for w in re.findall(r"[0-9A-Za-z]+", text)]
    out: dict = {}
    for w in words:
        for f in [("word", w), *[(k, w[:k]) for k in toxicity.BEGINNINGS if len(w) >= k]]:
            out[f] = out.get(f, 0) + 1
    return {f: c / (len(words) + toxicity.SMOOTH) for f, c in out.items()}


def plain_fit(rows, dense, y):
    """One logistic model over named features, by the same steps in dense form."""
    names = sorted({f for r in rows for f in r}, key=str)
    x = np.array([[r.get(f, 0.0) for f in names] for r in rows])
    n, rate = len(y), y.mean()
    ratio = np.log(((x * y[:, None]).sum(0) / (n * rate) + toxicity.FLOOR) / ((x * (1 - y)[:, None]).sum(0) / (n * (1 - rate)) + toxicity.FLOOR))
    scale = np.where(((x > 0).sum(0) >= toxicity.MIN_DOCS) & (np.abs(ratio) > 0.5), np.abs(ratio), 0) * 100
    x = x * scale
    w, d, b = np.zeros(len(names)), np.zeros(dense.shape[1]), math.log(rate / (1 - rate))
    gw, gd, gb = np.full(len(w), 1e-8), np.full(len(d), 1e-8), 1e-8
    for _ in range(toxicity.STEPS):
        r = (1 / (1 + np.exp(-(x @ w + dense @ d + b))) - y) / n
        grad = np.where(scale > 0, x.T @ r + toxicity.DECAY * w, 0)
        gw += grad**2
        w -= 0.3 * grad / np.sqrt(gw)
        g = dense.T @ r + toxicity.DECAY * d
        gd += g**2
        d -= 0.3 * g / np.sqrt(gd)
        gb += r.sum() ** 2
        b -= 0.3 * r.sum() / math.sqrt(gb)
    weights = dict(zip(names, w * scale))
    return lambda rows, dense: 1 / (1 + np.exp(-(np.array([sum(v * weights.get(f, 0) for f, v in r.items()) for r in rows]) + dense @ d + b)))


def test_chain_equals_plain_models_with_out_of_fold_inputs():
    texts, y = sample(240, 4)
    folds = np.arange(240) * 7 % toxicity.FOLDS
    rows = [plain_densities(t) for t in texts]
    none = np.zeros((240, 0))
    first = plain_fit(rows, none, y[:, 0].astype(float))
    outside = np.zeros(240)
    for f in range(toxicity.FOLDS):
        own, held = np.flatnonzero(folds != f), np.flatnonzero(folds == f)
        part = plain_fit([rows[i] for i in own], none[own], y[own, 0].astype(float))
        outside[held] = part([rows[i] for i in held], none[held])
    second = plain_fit(rows, outside[:, None], y[:, 1].astype(float))
    asked, _ = sample(60, 9)
    asked += ["", "unknown only", WORDS[17]]
    plain = [plain_densities(t) for t in asked]
    want_first = first(plain, np.zeros((len(asked), 0)))
    want = np.column_stack([want_first, second(plain, want_first[:, None])])
    chain = toxicity.Chain.fit(texts, y, folds)
    got, toxic = toxicity.decide(chain, pa.array(asked))
    assert np.abs(got - want).max() < 1e-4
    assert (toxic == ((want[:, 1] >= 0.5) & np.array([bool(t) for t in asked]))).all()
    # The later model was not fitted on the first one's answers about its own training rows.
    assert np.abs(outside - first(rows, none)).max() > 1e-3


def test_learning_doesnt_depend_on_the_order_of_rows(spark):
    texts, y = sample(60, 2)
    rows = [(i // 2, t, "en", "s", 0) for i, t in enumerate(texts)]  # every doc_id twice
    labels = spark.createDataFrame([(i, 1 - int(q), int(t)) for i, (q, t) in enumerate(y[:30])] + [(0, 0, 1), (None, 0, 1)], "doc_id long, quality int, toxic int")
    one = toxicity.learn(spark.createDataFrame(rows, DOCS), labels)
    two = toxicity.learn(spark.createDataFrame(rows[::-1], DOCS).repartition(3), labels)
    assert all((a.weights == b.weights).all() and a.bias == b.bias for a, b in zip(one.models, two.models))
    small = toxicity.learn(spark.createDataFrame(rows, DOCS), labels, sample_bytes=600)
    assert not all((a.weights == b.weights).all() for a, b in zip(one.models, small.models))


def plain_grams(text):
    c = [0, *[ord(x) if x.isalpha() else 0 for x in text.lower()], 0]
    hashed = lambda v: int(bytetext.mix(np.array([v % (1 << 64)], dtype=np.uint64))[0]) % langid.DIMENSIONS
    out = np.zeros(langid.DIMENSIONS)
    for a, b, d in zip(c, c[1:], c[2:]):
        if b:
            out[hashed((a << 42) ^ (b << 21) ^ d)] += 1
            out[hashed((b << 21) ^ d ^ (1 << 63))] += 1
    return out


@pytest.mark.parametrize("segment", [7, 64, 1 << 18])
def test_grams_whatever_the_segment(monkeypatch, segment):
    monkeypatch.setattr(langid, "SEGMENT", segment)
    texts = ["Die Größe, der Tag", "", None, "a", "1 2 3", "xy" * 100, "naïve 日本語 text! " * 9]
    counts, letters = langid.gram_counts(texts)
    assert (counts == np.stack([plain_grams(t or "") for t in texts])).all()
    assert letters.tolist() == [sum(x.isalpha() for x in (t or "").lower()) for t in texts]


def test_nearest_centroid_equals_plain_python():
    rng = random.Random(8)
    syllables = {"aa": ["lo", "mi", "ta", "re"], "bb": ["sch", "ung", "kei", "der"], "cc": ["que", "oux", "eau", "ble"]}
    text = lambda l, n: " ".join("".join(rng.choice(syllables[l]) for _ in range(rng.randrange(1, 4))) for _ in range(n))
    langs = [l for l in syllables for _ in range(20)]
    texts = [text(l, 30) for l in langs]
    model = langid.Model.fit(texts, langs)
    raw = np.stack([plain_grams(t) for t in texts])
    idf = np.log((1 + len(texts)) / (1 + (raw > 0).sum(0))) + 1
    unit = lambda v: v / max(np.linalg.norm(v), 1e-300)
    x = np.stack([unit(np.log1p(r) * idf) for r in raw])
    for i, l in enumerate(sorted(syllables)):
        own = model.centroids[model.owner == i]
        assert len(own) == langid.CENTROIDS and np.abs(np.linalg.norm(own, axis=1) - 1).max() < 1e-5
        rows = x[[k for k, y in enumerate(langs) if y == l]]
        nearest = [max(range(len(own)), key=lambda j: r @ own[j]) for r in rows]
        for j in set(nearest):  # each centroid is the direction of the mean of its own rows
            assert unit(rows[[k for k, n in enumerate(nearest) if n == j]].mean(0)) @ own[j] > 0.999
    asked = [text(l, 25) for l in syllables for _ in range(5)] + ["lo", "zzz kkk www " * 12, "12 34", ""]
    pred, score, rejected = model.predict(asked)
    for t, p, s, r in zip(asked, pred, score, rejected):
        v = unit(np.log1p(plain_grams(t)) * idf)
        like = [float(v @ c) for c in model.centroids]
        letters = sum(c.isalpha() for c in t)
        if not letters:
            assert (p, s, r) == (langid.UNKNOWN, 0.0, True)
            continue
        best = max(range(len(like)), key=lambda j: like[j])
        assert p == model.languages[model.owner[best]] and abs(s - min(1, max(0, like[best]))) < 1e-5
        part = langid.REJECT_PART if letters >= langid.LONG_LETTERS else langid.SHORT_PART
        assert r == (s < part * model.least[model.owner[best]])
    assert not rejected[:15].any() and rejected[16]


def test_unlearned_languages_and_gibberish_are_rejected(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.learn(d)
    rng = random.Random(1)
    letters = "abcdefghijklmnopqrstuvwxyz"
    odd = [
        " ".join("".join(rng.choice(letters) for _ in range(rng.randrange(3, 10))) for _ in range(60)),
        "Tämä on suomenkielinen teksti, jossa kerrotaan kaupungin historiasta ja ihmisistä, jotka asuvat siellä vielä tänäkin päivänä.",
        "To jest tekst po polsku o historii miasta i ludziach, którzy wciąż mieszkają na jego ulicach i placach od wielu lat.",
        "for (int i = 0; i < n; ++i) { if (buf[i] != NULL) { free(buf[i]); buf[i] = NULL; count++; } } return status; /* done with buffers */ struct node *next = head;",
        "aGVsbG8gd29ybGQgdGhpcyBpcyBiYXNlNjQgZW5jb2RlZCB0ZXh0IHRoYXQgZ29lcyBvbiBhbmQgb24gZm9yZXZlcg" * 2,
    ]
    assert model.predict(odd)[2].all()
    kept = [r.text for r in d.where("text is not null").collect() if sum(c.isalpha() for c in r.text) >= langid.LONG_LETTERS]
    assert model.predict(kept[:400])[2].sum() == 0


def test_learning_languages_twice_gives_one_model(spark):
    rows = [(i // 2, f"{'der die das' if i % 3 else 'the and of'} text {i} " * 5, "de" if i % 3 else "en", "s", 0) for i in range(60)]
    one, two = langid.learn(spark.createDataFrame(rows, DOCS)), langid.learn(spark.createDataFrame(rows[::-1], DOCS).repartition(3))
    assert (one.centroids == two.centroids).all() and (one.least == two.least).all()
    assert langid.learn(docs_of(spark, ["a" * 500] * 9), sample_bytes=100).languages == []
