"""Pieces of texts have the tokens of the whole texts, wherever they are cut."""

import random

import pytest

from lcroute.llm import tokencount

P = pytest.importorskip("lcroute._tokenizer_assets")
ALPHABETS = ["ab ", "ab  \n\t", "aé ▁x ", "word1 ▁▁ ", "ñ日本 語_ ﷺ ﬁ", "Σσ ́a ", "a<s> </s>b", "A b_c. d"]


def _random_texts(seed, n=240, longest=400):
    rng = random.Random(seed)
    out = []
    for i in range(n):
        alphabet = ALPHABETS[i % len(ALPHABETS)]
        out.append("".join(rng.choice(alphabet) for _ in range(rng.randrange(longest))) + rng.choice(["", " ", "  ", "\n", "▁"]))
    return out


@pytest.mark.parametrize("size", [5, 17, 60])
@pytest.mark.parametrize("name", ["piece_bpe_32k.model", "byte_bpe_50k.json"])
def test_random_texts_in_small_chunks(name, size, monkeypatch):
    monkeypatch.setattr(tokencount.chunks, "__defaults__", (size,))
    path = P.path(name)
    data = open(path, "rb").read()
    texts = _random_texts(size)
    lengths, _ = tokencount._encoder(name, data)
    assert tokencount.count_lengths(texts, name, data) == lengths(texts)


def test_a_last_space_after_a_cut_counts(spark):
    import sentencepiece

    path = P.path("piece_bpe_32k.model")
    own = sentencepiece.SentencePieceProcessor(model_file=path)
    texts = ["x" * 16384 + " ", "x" * 16383 + " y ", "x " * 8192, "ab " * 6000 + "▁ ", "é" * 16384 + " é"]
    frame = spark.createDataFrame(list(enumerate(texts)) + [(None, None), (None, None)], "doc_id long, text string")
    got = tokencount.count_tokens(frame, path).collect()
    assert {r.doc_id: r.n_tokens for r in got if r.doc_id is not None} == {i: len(own.encode(t)) for i, t in enumerate(texts)}
    assert [(r.n_bytes, r.n_tokens) for r in got if r.doc_id is None] == [(0, 0)] * 2
