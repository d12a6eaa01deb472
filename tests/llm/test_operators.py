"""The training-data operators against brute force, on edge cases and on held-out rows."""

import hashlib
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from lcroute.llm import bytetext, decontaminate, langid, licenses, mixing, neardup, tokencount, topk, toxicity, urlfilter, warc

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, ids=None, extra=True):
    rows = [(i if ids is None else ids[i], t, "en", "s", 0) for i, t in enumerate(texts)]
    out = spark.createDataFrame(rows, DOCS)
    return out.withColumn("rep", F.lit(1)).withColumn("unit", F.lit("x")).withColumn("size", F.lit(9)).withColumn("score", F.lit(0.5)) if extra else out


def shingles(text):
    words = [re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in re.findall(r"[^\x20\x09-\x0D]+", text or "")]
    if not words:
        return set()
    return {tuple(words[i : i + 5]) for i in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)}


def brute_components(rows):
    sets = [(i, shingles(t)) for i, t in rows]
    comp = {i: i for i, _ in rows}
    changed = True
    links = [(a, b) for a, x in sets for b, y in sets if a < b and x and y and 100 * len(x & y) >= 75 * len(x | y)]
    while changed:
        changed = False
        for a, b in links:
            low = min(comp[a], comp[b])
            if comp[a] != low or comp[b] != low:
                comp[a] = comp[b] = low
                changed = True
    return comp, {i: len(s) for i, s in sets}


# Words and shingles.


@pytest.mark.parametrize("segment", [5, 64, 1 << 18])
def test_words_equal_a_regex_whatever_the_segment(monkeypatch, segment):
    monkeypatch.setattr(bytetext, "SEGMENT", segment)
    rng = random.Random(3)
    texts = [None, "", " \t\n\v\f\r", "Aé Bb c  D", "one", *("".join(rng.choice("aB é \n x") for _ in range(rng.randrange(200))) for _ in range(60))]
    found = bytetext.words(*bytetext.column_bytes(pa.array(texts)))
    whole = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in texts]
    assert found.counts().tolist() == [len(w) for w in whole]
    names = {}
    for h, w in zip(found.hashes.tolist(), (re.sub("[A-Z]", lambda m: m[0].lower(), w) for ws in whole for w in ws)):
        assert names.setdefault(w, h) == h
    assert len(set(names.values())) == len(names)
    hashes, at = bytetext.grams(found, 5)
    assert [len(set(hashes[a:b].tolist())) for a, b in zip(at[:-1], at[1:])] == [len(shingles(t)) for t in texts]


# 1. Near-duplicates.


def test_near_duplicates_equal_brute_force(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    base = [word() for _ in range(80)]
    passage = [word() for _ in range(40)]
    rows = [None, "", "   ", "a b", "A B", "a b c d e", " ".join(base), " ".join(base).upper()]
    for _ in range(220):  # a family of edited copies, more than two blocks of them
        own = list(base)
        for _ in range(rng.randrange(1, 5)):
            own[rng.randrange(len(own))] = word()
        rows.append(" ".join(own))
    rows += [" ".join(passage + [word() for _ in range(rng.randrange(20, 90))]) for _ in range(60)]
    rows += ["x" * 300_000 + " " + " ".join(base)]
    want, sizes = brute_components(list(enumerate(rows)))
    got = neardup.near_duplicates(docs_of(spark, rows)).collect()
    assert {r.doc_id: r.component_id for r in got} == want
    assert {r.doc_id: r.n_shingles for r in got} == sizes
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)
    assert 1 < len({c for i, c in want.items() if i >= 6}) < len(rows)


def test_near_duplicates_edges(spark):
    d = docs_of(spark, ["a b c d e f", "a b c d e f", "a b c d e f", None], [4, 4, None, 7])
    got = sorted((str(r.doc_id), r.component_id, r.kept) for r in neardup.near_duplicates(d).collect())
    assert got == [("4", 4, True), ("4", 4, True), ("7", 7, True), ("None", None, False)]
    assert neardup.near_duplicates(d.limit(0)).count() == 0


def test_union_estimate_is_exact_for_whole_sets():
    a, b = np.arange(10, dtype=np.uint64), np.arange(5, 15, dtype=np.uint64)
    pad = lambda x: np.concatenate([x, np.full(neardup.K - len(x), neardup._PAD)])[None]
    common, of = neardup.union_estimate(pad(a), pad(b))
    assert (common[0], of[0]) == (5, 15)


# 2. Mixing.


def test_mix_meets_targets(spark):
    rows = [(i, " ".join("w" * (1 + i % 40)), "x", s, 0) for i, s in enumerate(["a"] * 10 + ["b"] * 300 + ["c"] * 200 + [None] * 20)]
    d = spark.createDataFrame(rows, DOCS)
    got = mixing.mix(d).collect()
    again = mixing.mix(d).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, again))
    per, size, target = {}, {}, {}
    source = {r[0]: r[3] for r in rows}
    for r in got:
        s = source[r.doc_id]
        per[s] = per.get(s, 0) + r.taken
        size[s], target[s] = r.source_size, r.target
        assert r.taken <= 3 * r.size and r.taken == r.repeats * r.size + r.part_words and 0 <= r.part_start <= r.size
    total = sum(size.values())
    assert abs(sum(target.values()) - total) < 1e-6
    assert target["a"] == 3 * size["a"]  # clamped
    assert abs(target["b"] / 2 - target["c"] / 1) < 1e-6 or target["b"] == 3 * size["b"]
    assert all(abs(per[s] - target[s]) <= max(20, 0.02 * target[s]) for s in per)


def test_mix_edges(spark):
    d = docs_of(spark, [None, "", "a b"])
    assert {r.doc_id: r.taken for r in mixing.mix(d).collect()} == {0: 0, 1: 0, 2: 2}
    assert [r.taken for r in mixing.mix(docs_of(spark, [None, ""])).collect()] == [0, 0]
    assert mixing.mix(d.limit(0)).count() == 0


# 3. Toxicity.


def test_toxicity_held_out():
    rng = random.Random(1)
    words = ["w%d" % i for i in range(400)]
    bad = ["slur", "filth", "vile"]

    def text(toxic):
        own = [rng.choice(words) for _ in range(rng.randrange(60, 200))]
        for _ in range(len(own) // 30 if toxic else 0):
            own[rng.randrange(len(own))] = rng.choice(bad)
        return " ".join(own)

    y = np.array([[i % 3 == 0, i % 4 == 0] for i in range(900)])
    texts = [text(t) + (" low low" if q else "") for q, t in y]
    chain = toxicity.Chain.fit(texts[:600], y[:600].astype(int), np.arange(600) % toxicity.FOLDS)
    p, toxic = toxicity.decide(chain, pa.array(texts[600:]))
    assert p.shape == (300, 2)
    hit = (toxic & y[600:, 1]).sum()
    assert hit / y[600:, 1].sum() > 0.9 and hit / max(1, toxic.sum()) > 0.95


def test_toxicity_edges(spark):
    d = docs_of(spark, [None, "", "fine words here"], [0, None, 2])
    labels = spark.createDataFrame([(2, 1, 0)], "doc_id long, quality int, toxic int")
    chain = toxicity.learn(d, labels)
    assert [r.toxic for r in toxicity.judge(d, chain).collect()] == [False] * 3
    assert toxicity.keep_clean(d, chain).count() == 3 and toxicity.keep_clean(d, chain).columns == d.columns
    nothing = toxicity.learn(d, labels.limit(0))
    assert toxicity.judge(d.limit(0), nothing).count() == 0 and toxicity.judge(d, nothing).count() == 3


# 4. Decontamination.


def full_alignment(a, b):
    best, h = 0, [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a, 1):
        for j, y in enumerate(b, 1):
            h[i][j] = max(0, h[i - 1][j - 1] + (decontaminate.MATCH if x == y else decontaminate.MISMATCH), h[i - 1][j] + decontaminate.GAP, h[i][j - 1] + decontaminate.GAP)
            best = max(best, h[i][j])
    return best


def test_alignment_equals_the_full_table():
    rng = np.random.default_rng(2)
    for _ in range(60):
        a, b = rng.integers(0, 5, rng.integers(1, 30)).astype(np.uint64), rng.integers(0, 5, rng.integers(1, 20)).astype(np.uint64)
        assert decontaminate.align(a, b)[0] == full_alignment(a.tolist(), b.tolist())


def test_contamination_found_and_clean_left(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    items = [[word() for _ in range(30)] for _ in range(4)]
    noise = lambda n: [word() for _ in range(n)]
    edited = list(items[1])
    for i in (6, 13, 20):
        edited[i] = word()
    del edited[25]
    texts = [" ".join(noise(300) + items[0] + noise(300)), " ".join(noise(50) + edited), ", ".join(items[2]).upper(), " ".join(noise(400)), " ".join(noise(20) + items[3][:5] + noise(20)), None, "", "a b"]
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(items)] + [(7, None), (8, "")], "item_id long, text string")
    d = docs_of(spark, texts)
    got = {(r.doc_id, r.item_id): r.score for r in decontaminate.contaminated(d, bench).collect()}
    assert set(got) == {(0, 0), (1, 1), (2, 2)} and got[0, 0] == got[2, 2] == 1.0 and 0.6 < got[1, 1] < 1
    kept = decontaminate.keep_uncontaminated(d, bench)
    assert sorted(r.doc_id for r in kept.collect()) == [3, 4, 5, 6, 7] and kept.columns == d.columns
    assert decontaminate.contaminated(d, bench.limit(0)).count() == 0 and decontaminate.contaminated(d.limit(0), bench).count() == 0


def test_a_leak_in_most_documents_is_still_found(spark):
    rng = random.Random(4)
    item = " ".join("".join(rng.choice("klmnop") for _ in range(6)) for _ in range(20))
    texts = [f"doc {i} {rng.random()} {item} tail {i}" for i in range(80)] + [f"clean {i} text of its own" for i in range(40)]
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    assert decontaminate.contaminated(docs_of(spark, texts), bench).count() == 80


# 5. Token counts.


def test_token_counts_equal_the_library(spark):
    P = pytest.importorskip("lcroute._tokenizer_assets")
    import sentencepiece

    path = P.path("piece_bpe_32k.model")
    own = sentencepiece.SentencePieceProcessor(model_file=path)
    texts = [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").select("text").collect()]
    texts += [None, "", " ", "a  b ", "<s> x </s>", "é ﬁ ▁ y", "word " * 9000, "x" * 40_000, "  lead " * 5000]
    got = tokencount.count_tokens(docs_of(spark, texts), path).collect()
    assert {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in got} == {i: (len((t or "").encode()), n := len(own.encode(t or "")), n > 4096) for i, t in enumerate(texts)}


def test_json_vocabulary_splits_safely():
    P = pytest.importorskip("lcroute._tokenizer_assets")
    from tokenizers import Tokenizer

    path = P.path("byte_bpe_50k.json")
    own, data = Tokenizer.from_file(path), open(path, "rb").read()
    texts = ["It's a word's end.  two  spaces 42 times\n" * 900, "", "plain"]
    assert tokencount.count_lengths(texts, "byte_bpe_50k.json", data) == [len(own.encode(t, add_special_tokens=False)) for t in texts]


# 6. WARC.


def test_warc_round_trip(spark, tmp_path):
    big, small = "<p>é " * 400, "<i>"
    rows = [(1, "http://a/1", big), (2, "http://a/ 2\n", big), (3, None, small), (4, "", small), (5, "x", None), (5, "x", ""), (9, "http://a/9", big), (None, "n", big), (9, "http://a/9", big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("?")).withColumn("shard", F.lit(3))
    target = f"file://{tmp_path}/warc"
    manifest = warc.write_archives(pages, target, roll=600, shards=3)
    got = warc.read_archives(manifest, target, payloads=True).collect()
    want = []
    for i, _, html in rows:
        body = (html or "").encode()
        want.append((i, len(body), hashlib.sha1(body).hexdigest(), *(("revisit", 9) if html == big and i != 9 else ("response", None))))
    key = lambda r: tuple(map(str, r))
    assert sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in got), key=key) == sorted(want, key=key)
    assert all(r.payload == next((h or "").encode() for i, _, h in rows if i == r.page_id) for r in got if r.record_type == "response" and r.page_id in (3, 4))
    files = lambda m: sorted((r.path, r.records, r.sha1) for r in m.collect())
    assert len(files(manifest)) > 1
    again = warc.write_archives(pages, f"file://{tmp_path}/again", roll=600, shards=3)
    assert files(again) == files(manifest)
    assert warc.round_trip(pages.limit(0), f"file://{tmp_path}/none").count() == 0


def test_damaged_record_is_refused():
    import gzip

    data = gzip.decompress(warc.encode_record(1, 0, "http://a", b"payload", None))
    assert warc.decode_record(data)["payload"] == b"payload"
    with pytest.raises(ValueError):
        warc.decode_record(data.replace(b"payload", b"pa_load"))


# 7. URL filters.


def test_rules_and_trust(spark):
    rows = [
        (1, "http://A.example.NET/en/x?q", None), (2, "http://a.example.net/fr/x", None), (3, "https://example.com/de/", None), (4, "http://b.org/fr/y", '<a href="http://good.info/">'),
        (5, "http://good.info/p", '<a href="http://better.info/x">'), (6, "http://better.info", ""), (7, "http://bad.info/", '<a href="//x.net/p"> <a href="/own">'), (8, None, "x"), (9, "no host", "x"), (10, "http://x.net", None),
        (11, "http://x.net#f", None), (12, "http://notexample.com/de/z", None), (13, "http://x.net/p", None),
    ]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("rule", F.lit("?"))
    got = {r.page_id: r for r in urlfilter.judge(pages).collect()}
    assert [(got[i].rule, got[i].verdict) for i in (1, 2, 3, 4)] == [("example.net/en/", "allow"), ("net/", "block"), ("example.com/de/", "block"), ("org/fr/", "allow")]
    assert (got[1].host, got[1].path) == ("a.example.net", "/en/x") and (got[8].host, got[8].path, got[9].host, got[9].path) == ("", "", "", "")
    assert got[10].rule is None and got[10].path == "" and got[12].rule is None and got[8].verdict == got[9].verdict == "allow"
    assert got[5].trust > got[6].trust > 0 and got[5].verdict == "allow"
    assert got[7].distrust > got[7].trust and got[7].verdict == "block"
    assert urlfilter.judge(pages.limit(0)).count() == 0


def test_trust_goes_as_far_as_links_do(spark):
    """A chain of 25 hosts from a trusted page, a ring and a blocked end, against exact ranks."""
    link = lambda *hosts: "".join(f'<a href="http://{h}/">' for h in hosts)
    rows = [(0, "http://a.org/fr/x", link("h1.info"))] + [(i, f"http://h{i}.info/", link(f"h{i + 1}.info")) for i in range(1, 25)]
    rows += [(100 + i, f"http://r{i}.info/", link(f"r{(i + 1) % 5}.info", *["x.net"] * (i == 0))) for i in range(5)] + [(200, "http://x.net/", "")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    loose = urlfilter.UNIT // 500  # fewer rounds, the same way to stop
    got = {r.host: (r.trust, r.distrust) for r in urlfilter.judge(pages, tolerance=loose).collect()}
    for i in range(1, 24):
        exact = urlfilter.UNIT * 0.15 * 0.85**i
        assert abs(got[f"h{i}.info"][0] - exact) <= 50 and got[f"h{i}.info"][1] == 0
    back = {f"r{i}.info": [f"r{(i + 1) % 5}.info"] + ["x.net"] * (i == 0) for i in range(5)}
    indegree = {h: sum(h in to for to in back.values()) for h in [*back, "x.net"]}
    rank = {h: 0.0 for h in indegree}
    for _ in range(400):
        rank = {h: 0.85 * sum(rank[to] / indegree[to] for to in back.get(h, [])) + 0.15 * (h == "x.net") for h in rank}
    assert all(abs(got[h][1] / urlfilter.UNIT - r) < 0.012 for h, r in rank.items()) and got["r0.info"][1] > got["r4.info"][1] > got["r1.info"][1] > 0


# 8. Language identification.


def test_language_identification(spark):
    d = spark.read.parquet(f"{SF}/documents.parquet")
    got = langid.identify(d).join(d.select("doc_id", "lang"), "doc_id").where("held_out and not rejected").collect()
    assert np.mean([r.lang == r.lang_pred for r in got]) > 0.95
    assert all(0 <= r.score <= 1 for r in got)


def test_language_edges(spark):
    texts = ["der die das und nicht " * 5, "the and of with that " * 5, None, "", "123 !!", "the"] * 4
    rows = [(i, t, "de" if i % 6 == 0 else "en" if i % 6 == 1 else None, "s", 0) for i, t in enumerate(texts)] + [(None, "the and", "en", "s", 0)]
    d = spark.createDataFrame(rows, DOCS).withColumn("score", F.lit(9))
    got = langid.identify(d).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(rows) and by[None].held_out is False
    for i, t in enumerate(texts):
        if t is None or not any(c.isalpha() for c in t):
            assert (by[i].lang_pred, by[i].score, by[i].rejected) == ("und", 0.0, True)
    assert {by[i].lang_pred for i in (0, 6, 12)} == {"de"} and {by[i].lang_pred for i in (1, 7, 13)} == {"en"}
    kept = langid.keep_identified(d)
    assert kept.columns == d.columns and {r.doc_id for r in kept.collect()}.isdisjoint({2, 3, 4})
    none = spark.createDataFrame([(1, "abc", None, "s", 0)], DOCS)
    assert [r.lang_pred for r in langid.identify(none).collect()] == ["und"] and langid.identify(d.limit(0)).count() == 0


# 9. Top-k.


def brute_top(rows, k, every):
    vectors = [(i, [int(np.floor(1024.0 * float(x))) for x in v]) for i, v in rows]
    out = []
    for i, q in vectors:
        if i % every == 0:
            scored = sorted((-sum(a * b for a, b in zip(q, v)), j) for j, v in vectors if j != i)[:k]
            out += [(i, r + 1, j, -s) for r, (s, j) in enumerate(scored)]
    return sorted(out)


@pytest.mark.parametrize("copies", [0, 150])
def test_top_k_equals_brute_force(spark, copies):
    rng = np.random.default_rng(8)
    centres = rng.normal(size=(6, 8))
    rows = [(i, (centres[i % 6] * (1 + i % 3) + rng.normal(size=8) * 0.2).astype(np.float32).tolist()) for i in range(300)]
    rows += [(300 + i, rows[0][1]) for i in range(copies)]
    frame = spark.createDataFrame([(i, v, 0) for i, v in rows], "vec_id long, embedding array<float>, label int").withColumn("v", F.lit(1)).withColumn("d", F.lit(2))
    got = sorted(map(tuple, topk.search(frame, "vec_id % 20 = 0").collect()))
    assert got == brute_top(rows, 10, 20)


def test_top_k_edges(spark):
    schema = "vec_id long, embedding array<float>, label int"
    odd = [(0, [1.0, 2.0], 0), (1, [1.0, None], 0), (2, [float("nan"), 1.0], 0), (3, None, 0), (4, [float("inf"), 1.0], 0), (5, [-0.5, 0.25], 0), (None, [1.0, 1.0], 0), (6, [], 0)]
    got = topk.search(spark.createDataFrame(odd, schema), "vec_id % 100 = 0").collect()
    assert [tuple(r) for r in got] == [(0, 1, 5, -512 * 1024 + 256 * 2048)]
    assert topk.search(spark.createDataFrame([], schema), "vec_id % 100 = 0").count() == 0
    assert topk.search(spark.createDataFrame([(7, [1.0], 0)], schema), "vec_id % 100 = 0").count() == 0


# 10. Licenses.


def contained(text, template):
    def grams(t):
        w = re.findall(r"[0-9a-z\u0080-\U0010ffff]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)}

    t = grams(template)
    return len(t & grams(text)) / len(t)


def test_licenses_equal_whole_text_containment(spark):
    rng = random.Random(6)
    noise = lambda n: " ".join("".join(rng.choice("abcdefg") for _ in range(5)) for _ in range(n))
    names = sorted(licenses.TEMPLATES)
    texts = [noise(rng.randrange(5, 300)) + " " + licenses.TEMPLATES[n].upper() + " " + noise(rng.randrange(0, 300)) for n in names]
    cut = licenses.TEMPLATES["mit-permission"].split()
    texts += [noise(50), None, "", "MIT License", noise(9) + " " + " ".join(cut[: len(cut) * 9 // 10]) + " " + noise(9), noise(9) + " " + " ".join(cut[: len(cut) // 2])]
    got = {(r.doc_id, r.license) for r in licenses.scan_licenses(docs_of(spark, texts)).collect()}
    want = {(i, n) for i, t in enumerate(texts) for n in names if t and contained(t, licenses.TEMPLATES[n]) >= licenses.CONTAINED}
    assert got == want and len(want) >= len(names)
    assert licenses.scan_licenses(docs_of(spark, texts).limit(0)).count() == 0


def test_licenses_of_the_given_documents(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = {(r.doc_id, r.license) for r in licenses.scan_licenses(d).collect()}
    want = {(r.doc_id, n) for r in d.collect() for n, t in licenses.TEMPLATES.items() if contained(r.text or "", t) >= licenses.CONTAINED}
    assert got == want
