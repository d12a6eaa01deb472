"""Registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lcroute.llm import decontaminate, langid, licenses, mixing, neardup, tokencount, topk, toxicity, urlfilter, warc
from lcroute.llm.common import table


def op1_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"))


_OP1_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
         '[\x20\x09-\x0D]+'), lambda x: x <> '') AS l FROM documents),
s AS (SELECT doc_id, unnest(CASE WHEN len(l) = 0 THEN [] WHEN len(l) < 5 THEN [array_to_string(l, ' ')]
         ELSE list_distinct(list_transform(range(1, len(l) - 3), lambda i: array_to_string(l[i:i + 4], ' '))) END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT p.a, p.b FROM p JOIN n x ON x.doc_id = p.a JOIN n y ON y.doc_id = p.b WHERE 100 * c >= 75 * (x.n + y.n - c)),
r AS (SELECT doc_id AS a, doc_id AS b FROM w UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT w.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, m.c AS component_id, w.doc_id = m.c AS kept
FROM w LEFT JOIN n ON n.doc_id = w.doc_id JOIN (SELECT a, min(b) AS c FROM r GROUP BY a) m ON m.a = w.doc_id
"""


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


_OP2_SQL = rf"""
WITH d AS (SELECT doc_id, source, coalesce(len(list_filter(string_split_regex(text, '[\x20\x09-\x0D]+'), lambda x: x <> '')), 0) AS size FROM documents),
p AS (SELECT source, CAST(sum(size) AS HUGEINT) AS s, row_number() OVER (ORDER BY source ASC NULLS LAST) AS i FROM d GROUP BY source),
w AS (SELECT source, s, CAST([5, 2, 1][(i - 1) % 3 + 1] AS HUGEINT) AS w, 3 * s AS cap FROM p),
o AS (SELECT *, sum(s) OVER () - coalesce(sum(cap) OVER k, 0) AS ls, sum(w) OVER () - coalesce(sum(w) OVER k, 0) AS lw
      FROM w WINDOW k AS (ORDER BY CAST(cap AS DOUBLE) / CAST(w AS DOUBLE), source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
f AS (SELECT *, cap * lw < w * ls AS capped FROM o),
t AS (SELECT source, CAST(s AS BIGINT) AS source_size,
      CASE WHEN capped THEN CAST(cap AS DOUBLE) ELSE CAST(w * (sum(s) OVER () - sum(CASE WHEN capped THEN cap ELSE 0 END) OVER ()) AS DOUBLE)
        / CAST(sum(w) OVER () - sum(CASE WHEN capped THEN w ELSE 0 END) OVER () AS DOUBLE) END AS target FROM f),
m AS (SELECT d.doc_id, CAST(d.size AS BIGINT) AS size, t.source_size, t.target,
      CASE WHEN t.source_size > 0 THEN t.target / CAST(t.source_size AS DOUBLE) ELSE 0.0 END AS rate,
      CAST(CAST('0x' || substr(md5('{mixing.SEED}/round/' || coalesce(CAST(d.doc_id AS VARCHAR), '')), 1, 5) AS BIGINT) AS DOUBLE) / 1048576.0 AS u,
      CAST(CAST('0x' || substr(md5('{mixing.SEED}/start/' || coalesce(CAST(d.doc_id AS VARCHAR), '')), 1, 5) AS BIGINT) AS DOUBLE) / 1048576.0 AS v
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
k AS (SELECT *, CASE WHEN size > 0 THEN least(CAST(floor(size * rate + u) AS BIGINT), 3 * size) ELSE 0 END AS taken, CAST(floor(rate) AS INTEGER) AS repeats FROM m)
SELECT doc_id, size, source_size, target, taken, repeats, taken - repeats * size AS part_words,
  CAST(floor(v * (size - (taken - repeats * size) + 1)) AS BIGINT) AS part_start FROM k
"""


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lcroute import _tokenizer_assets

    return tokencount.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op7_url_trust(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge(table(spark, sf_dir, "pages"))


def _ranks_sql(name: str, edges: str, seed: str) -> str:
    """SQL of the ranks of every round, until their changes add up to no more than the
    tolerance; the last round has the result."""
    return f"""{name}_out AS (SELECT src, sum(weight) AS o FROM {edges} GROUP BY src),
{name}(k, host, r, before) AS (
  SELECT 0, host, CAST({seed} AS HUGEINT), CAST(0 AS HUGEINT) FROM masses WHERE {seed} > 0
  UNION ALL
  SELECT s.k + 1, x.host, CAST(sum(x.r) AS HUGEINT), CAST(sum(x.before) AS HUGEINT) FROM (
    SELECT e.dst AS host, p.r * {urlfilter.DAMP} * e.weight // (q.o * {urlfilter.DAMP_OF}) AS r, 0 AS before
      FROM {edges} e JOIN {name}_out q ON q.src = e.src JOIN {name} p ON p.host = e.src
    UNION ALL SELECT host, {seed} * {urlfilter.DAMP_OF - urlfilter.DAMP} // {urlfilter.DAMP_OF}, 0 FROM masses WHERE {seed} > 0
    UNION ALL SELECT host, 0, r FROM {name}) x, (SELECT max(k) AS k, sum(abs(r - before)) AS c FROM {name}) s
  WHERE s.c > {urlfilter.TOLERANCE} AND s.k < {urlfilter.MOST_ROUNDS} GROUP BY s.k, x.host),
{name}_last AS (SELECT host, r FROM {name} WHERE k = (SELECT max(k) FROM {name}))"""


def _rule_sql(value: str) -> str:
    rules = sorted(urlfilter.RULES, key=lambda r: -len(r[1] + r[2]))
    return "CASE " + " ".join(f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{h + p if value == 'rule' else v}'" for v, h, p in rules) + " END"


_HOST = r"coalesce(translate(regexp_extract({0}, '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '')"
_OP7_SQL = rf"""
WITH RECURSIVE p AS (SELECT page_id, html, {_HOST.format("url")} AS host, coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
j AS (SELECT page_id, host, path, {_rule_sql("rule")} AS rule, {_rule_sql("verdict")} AS ruled FROM p),
h AS (SELECT host AS src, unnest(list_distinct(regexp_extract_all(html, '{urlfilter.HREF.replace("'", "''")}', 1))) AS href FROM p),
l AS (SELECT src, dst, count(*) AS weight FROM (SELECT src, CASE WHEN starts_with(href, '//') THEN {_HOST.format("'x:' || href")}
      WHEN contains(split_part(href, '?', 1), '://') THEN {_HOST.format("href")} ELSE src END AS dst FROM h) WHERE src <> '' AND dst <> '' GROUP BY src, dst),
b AS (SELECT dst AS src, src AS dst, weight FROM l),
c AS (SELECT host, count(*) FILTER (ruled = 'allow') AS a, count(*) FILTER (ruled = 'block') AS x FROM j WHERE host <> '' GROUP BY host),
masses AS (SELECT host, CAST(a AS HUGEINT) * {urlfilter.UNIT} // greatest(sum(a) OVER (), 1) AS trusted, CAST(x AS HUGEINT) * {urlfilter.UNIT} // greatest(sum(x) OVER (), 1) AS distrusted FROM c),
{_ranks_sql("t", "l", "trusted")}, {_ranks_sql("d", "b", "distrusted")}
SELECT j.page_id, j.host, j.path, j.rule,
  coalesce(j.ruled, CASE WHEN coalesce(dd.r, 0) > coalesce(tt.r, 0) THEN 'block' ELSE 'allow' END) AS verdict,
  CAST(coalesce(tt.r, 0) AS BIGINT) AS trust, CAST(coalesce(dd.r, 0) AS BIGINT) AS distrust
FROM j LEFT JOIN t_last tt ON tt.host = j.host LEFT JOIN d_last dd ON dd.host = j.host
"""


def op9_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.search(table(spark, sf_dir, "embeddings"), "vec_id % 100 = 0")


_OP9_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_dot_product(CAST(q.e AS DOUBLE[]), CAST(c.e AS DOUBLE[])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT * FROM r WHERE rank <= 10
"""


def op3_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.judge(docs, toxicity.learn(docs, table(spark, sf_dir, "labels")))


def op6_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"))


_OP6_SQL = """
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS n, sha1(encode(coalesce(html, ''))) AS d FROM pages),
m AS (SELECT *, max(page_id) OVER (PARTITION BY d, n) AS top FROM p)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d AS payload_digest,
  CASE WHEN n >= 1000 AND page_id <> top THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN n >= 1000 AND page_id <> top THEN top END AS refers_to FROM m
"""


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op4_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(table(spark, sf_dir, "documents"))


QUERIES = {
    "op1_minhash_near_dedup": op1_minhash_near_dedup,
    "op2_source_mixing": op2_source_mixing,
    "op3_toxicity_chain": op3_toxicity_chain,
    "op4_benchmark_decontamination": op4_benchmark_decontamination,
    "op5_token_counts": op5_token_counts,
    "op6_warc_round_trip": op6_warc_round_trip,
    "op7_url_trust": op7_url_trust,
    "op8_language_id": op8_language_id,
    "op9_exact_top_k": op9_exact_top_k,
    "op10_license_scan": op10_license_scan,
}
ORACLES = {
    "op1_minhash_near_dedup": _OP1_SQL,
    "op2_source_mixing": _OP2_SQL,
    "op6_warc_round_trip": _OP6_SQL,
    "op7_url_trust": _OP7_SQL,
    "op9_exact_top_k": _OP9_SQL,
}
