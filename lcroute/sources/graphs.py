"""Road-like graphs derived from the given tables.

Every graph is one SQL text that Spark and DuckDB both run, with a {table} mark for each
table it reads. Spark's frames go in as parameters, so the plan is one lazy query.

Ranks that are windows without partition in the text range over few rows (label names,
regions). Spark numbers the edges by a range partition instead of the text's window.

Result columns: eid, u, v, w (> 0), label, mask = 1 << label. Undirected graphs have one row
per edge with u < v; directed ones one row per arc. Self-loops never appear.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession, functions as F

from lcroute.session import materialize

GEO_LABELS = 10
_STRIP = 8


def _geo_parts(strip: int, labels: str) -> str:
    street = {
        "skewed": "CASE WHEN k % 20 < 12 THEN 5 WHEN k % 20 < 16 THEN 6 WHEN k % 20 < 18 THEN 7 WHEN k % 20 < 19 THEN 8 ELSE 9 END",
        "uniform": "4 + place",
    }[labels]
    place = "JOIN seg ON seg.name = segment" if labels == "uniform" else ""
    return f"""
reg AS (SELECT CAST(r_regionkey AS BIGINT) AS k, (SELECT count(*) FROM {{region}}) AS n FROM {{region}}),
nat AS (SELECT CAST(n_nationkey AS BIGINT) AS k, CAST(n_regionkey AS BIGINT) AS r, (SELECT count(*) FROM {{nation}}) AS n FROM {{nation}}),
seg AS (SELECT name, row_number() OVER (ORDER BY name) AS place FROM (SELECT DISTINCT c_mktsegment AS name FROM {{customer}}) x),
sup AS (SELECT CAST(s_suppkey AS BIGINT) AS k, CAST(s_nationkey AS BIGINT) AS n, CAST(round(s_acctbal * 100) AS BIGINT) AS cents FROM {{supplier}}),
sch AS (SELECT k, cents, lead(k) OVER (PARTITION BY n ORDER BY k) AS k2, lead(cents) OVER (PARTITION BY n ORDER BY k) AS cents2 FROM sup),
cu0 AS (SELECT CAST(c_custkey AS BIGINT) AS k, CAST(c_nationkey AS BIGINT) AS n, c_mktsegment AS segment, CAST(round(c_acctbal * 100) AS BIGINT) AS cents FROM {{customer}}),
cu1 AS (SELECT k, n, cents, {street} AS street, row_number() OVER (PARTITION BY n ORDER BY k) - 1 AS rn, count(*) OVER (PARTITION BY n) AS c FROM cu0 {place}),
cus AS (SELECT k, n, cents, street, rn, c,
  lead(k) OVER (PARTITION BY n ORDER BY rn) AS kr, lead(cents) OVER (PARTITION BY n ORDER BY rn) AS cr,
  lead(k, {strip}) OVER (PARTITION BY n ORDER BY rn) AS kd, lead(cents, {strip}) OVER (PARTITION BY n ORDER BY rn) AS cd FROM cu1),
geo AS (
  SELECT 1000000000 + k AS a, 1000000000 + (k + 1) % n AS b, 500000 AS w, 0 AS label FROM reg
  UNION ALL SELECT 2000000000 + k, 1000000000 + r, 200000 + 1000 * k, 1 FROM nat
  UNION ALL SELECT 2000000000 + k, 2000000000 + (k + 5) % n, 150000, 2 FROM nat
  UNION ALL SELECT 3000000000 + k, 2000000000 + n, 20000 + abs(cents) % 50000, 3 FROM sup
  UNION ALL SELECT 3000000000 + k, 3000000000 + k2, 10000 + CAST(floor(abs(cents - cents2) / 10) AS BIGINT), 4 FROM sch WHERE k2 IS NOT NULL
  UNION ALL SELECT 4000000000 + k, 4000000000 + kr, 100 + CAST(floor(abs(cents - cr) / 100) AS BIGINT), street FROM cus WHERE kr IS NOT NULL AND rn % {strip} < {strip} - 1
  UNION ALL SELECT 4000000000 + k, 4000000000 + kd, 100 + CAST(floor(abs(cents - cd) / 100) AS BIGINT), street FROM cus WHERE kd IS NOT NULL
  UNION ALL SELECT 4000000000 + k, 2000000000 + n, 30000, 3 FROM cus WHERE rn = 0
  UNION ALL SELECT 4000000000 + k, 2000000000 + n, 30000, 3 FROM cus WHERE rn = c - 1 AND rn > 0)"""


#: Numbers of edges in the text; Spark's reader takes them out and numbers in parallel.
EID = "CAST(row_number() OVER (ORDER BY u, v, label, w) AS BIGINT) AS eid, "


def _finish(source: str, directed: bool = False) -> str:
    ends = "a AS u, b AS v" if directed else "least(a, b) AS u, greatest(a, b) AS v"
    return f"""
SELECT {EID}CAST(u AS BIGINT) AS u, CAST(v AS BIGINT) AS v,
  CAST(w AS BIGINT) AS w, CAST(label AS INT) AS label, CAST(power(2, label) AS BIGINT) AS mask
FROM (SELECT {ends}, w, label FROM {source} WHERE a <> b) norm"""


def geo(strip: int = _STRIP, labels: str = "skewed") -> str:
    return f"WITH {_geo_parts(strip, labels)} {_finish('geo')}"


_ORDERS = """
od AS (SELECT CAST(o_orderkey AS BIGINT) AS k, CAST(o_custkey AS BIGINT) AS c, CAST(o_orderdate AS DATE) AS d,
  9 + CAST(substr(o_orderpriority, 1, 1) AS INT) AS label FROM {orders}),
oc AS (SELECT k, c, d, label, lag(k) OVER (PARTITION BY c ORDER BY d, k) AS pk, lag(d) OVER (PARTITION BY c ORDER BY d, k) AS pd,
  lead(k) OVER (PARTITION BY c ORDER BY d, k) AS nk FROM od),
loops AS (
  SELECT 5000000000 + k AS a, 5000000000 + pk AS b, %s + 1 AS w, label FROM oc WHERE pk IS NOT NULL
  UNION ALL SELECT 5000000000 + k, 4000000000 + c, 1 + %s %% 90, label FROM oc WHERE pk IS NULL
  UNION ALL SELECT 5000000000 + k, 4000000000 + c, 1 + %s %% 90, label FROM oc WHERE nk IS NULL AND pk IS NOT NULL)"""


def ordered(strip: int = _STRIP, dialect: str = "spark") -> str:
    days = {"spark": "datediff({0}, {1})", "duckdb": "date_diff('day', {1}, {0})"}[dialect]
    first = days.format("d", "DATE '1992-01-01'")
    loops = _ORDERS % (days.format("d", "pd"), first, first)
    return f"WITH {_geo_parts(strip, 'skewed')}, {loops}, both_parts AS (SELECT * FROM geo UNION ALL SELECT * FROM loops) {_finish('both_parts')}"


def events(every: int = 16, dialect: str = "spark") -> str:
    micros = {"spark": "unix_micros(CAST({0} AS TIMESTAMP))", "duckdb": "epoch_us({0})"}[dialect].format("ts")
    first = {"spark": "first_value({0}, true)", "duckdb": "first_value({0} IGNORE NULLS)"}[dialect]
    ahead = "OVER (PARTITION BY usr ORDER BY t, ask, k ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING)"
    return f"""
WITH kinds AS (SELECT name, row_number() OVER (ORDER BY name) - 1 AS label FROM (SELECT DISTINCT event_type AS name FROM {{events}}) x),
ev AS (SELECT CAST(event_id AS BIGINT) AS k, CAST(user_id AS BIGINT) AS usr, {micros} AS t, label FROM {{events}} JOIN kinds ON kinds.name = event_type),
ec AS (SELECT k, usr, t, label, lead(k) OVER (PARTITION BY usr ORDER BY t, k) AS k2, lead(t) OVER (PARTITION BY usr ORDER BY t, k) AS t2,
  row_number() OVER (PARTITION BY usr ORDER BY t, k) AS rn FROM ev),
marks AS (SELECT usr + 1 AS usr, t, 1 AS ask, k, label FROM ec WHERE rn % {every} = 0
  UNION ALL SELECT usr, t, 0 AS ask, k, label FROM ec),
nexts AS (SELECT k, label, t, ask,
  {first.format("CASE WHEN ask = 0 THEN t END")} {ahead} AS t2, {first.format("CASE WHEN ask = 0 THEN k END")} {ahead} AS k2 FROM marks),
arcs AS (SELECT k AS a, k2 AS b, CAST(floor((t2 - t) / 1000000) AS BIGINT) + 1 AS w, label FROM ec WHERE k2 IS NOT NULL
  UNION ALL SELECT k, k2, CAST(floor((t2 - t) / 1000000) AS BIGINT) + 1, label FROM nexts WHERE ask = 1 AND k2 IS NOT NULL)
{_finish('arcs', True)}"""


def documents() -> str:
    return f"""
WITH dl AS (SELECT CAST(doc_id AS BIGINT) AS k, coalesce(source, '') AS source, CAST(n_chars AS BIGINT) AS n,
  CASE lang WHEN 'en' THEN 0 WHEN 'fr' THEN 1 WHEN 'de' THEN 2 ELSE 3 END AS label FROM {{documents}}),
names AS (SELECT name, row_number() OVER (ORDER BY name) AS s FROM (SELECT DISTINCT source AS name FROM dl) x),
dn AS (SELECT dl.*, s, row_number() OVER (PARTITION BY source ORDER BY k) AS rn FROM dl JOIN names ON names.name = dl.source),
dc AS (SELECT k, n, label, s, rn, lead(k) OVER (PARTITION BY s ORDER BY rn) AS k2, lead(n) OVER (PARTITION BY s ORDER BY rn) AS n2 FROM dn),
steps AS (SELECT k AS a, k2 AS b, 1 + abs(n - n2) AS w, label FROM dc WHERE k2 IS NOT NULL
  UNION ALL SELECT x.k, y.k, 1 + abs(x.n - y.n), x.label FROM dc x JOIN dc y ON y.s = x.s + 1 AND y.rn = x.rn WHERE x.rn % 25 = 1)
{_finish('steps')}"""


def conversations() -> str:
    return f"""
WITH tl AS (SELECT CAST(conv_id AS BIGINT) * 1000 + CAST(turn AS BIGINT) AS k, CAST(turn AS BIGINT) AS turn, CAST(conv_id AS BIGINT) AS c,
  CASE role WHEN 'system' THEN 0 WHEN 'user' THEN 1 ELSE 2 END AS label, 1 + length(text) AS w FROM {{conversations}}),
steps AS (SELECT x.k AS a, y.k AS b, x.w, x.label FROM tl x JOIN tl y ON y.c = x.c AND y.turn = x.turn + 1)
{_finish('steps', True)}"""


def web(dialect: str = "spark") -> str:
    links = {
        "spark": "SELECT page_id, url, p + 1 AS p, href FROM {pages} LATERAL VIEW posexplode(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS p, href",
        "duckdb": "SELECT page_id, url, unnest(range(1, len(l) + 1)) AS p, unnest(l) AS href FROM (SELECT page_id, url, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) AS l FROM {pages})",
    }[dialect]
    # A target is known by 52 bits of a digest of its address: no ranking of all addresses.
    digest = {"spark": "CAST(conv(substr(md5(href), 1, 13), 16, 10) AS BIGINT)", "duckdb": "CAST('0x' || substr(md5(href), 1, 13) AS BIGINT)"}[dialect]
    return f"""
WITH li AS ({links}),
ho AS (SELECT *, {digest} AS h FROM li),
steps AS (SELECT CAST(page_id AS BIGINT) AS a, 4503599627370496 + h AS b, p AS w,
  CASE WHEN contains(url, '/fr/') THEN 0 WHEN contains(url, '/en/') THEN 1 WHEN contains(url, '/de/') THEN 2 ELSE 3 END AS label FROM ho)
{_finish('steps', True)}"""


def big_alphabet(strip: int = _STRIP, dialect: str = "spark") -> str:
    """G_ord whose streets are labelled by segment and brand: far more than 63 labels."""
    days = {"spark": "datediff({0}, {1})", "duckdb": "date_diff('day', {1}, {0})"}[dialect]
    first = days.format("d", "DATE '1992-01-01'")
    loops = _ORDERS % (days.format("d", "pd"), first, first)
    brands = """
pairs AS (SELECT CAST(c_custkey AS BIGINT) AS k, c_mktsegment, p_brand
  FROM {customer} JOIN {part} ON p_partkey = c_custkey % (SELECT count(*) FROM {part}) + 1),
kinds AS (SELECT c_mktsegment AS ks, p_brand AS kb, row_number() OVER (ORDER BY c_mktsegment, p_brand) AS place FROM (SELECT DISTINCT c_mktsegment, p_brand FROM pairs) x),
cl AS (SELECT k, 14 + place AS street FROM pairs JOIN kinds ON ks = c_mktsegment AND kb = p_brand)"""
    return f"""WITH {_geo_parts(strip, 'skewed')}, {loops}, {brands},
steps AS (SELECT g.a, g.b, g.w, CASE WHEN g.label >= 5 THEN coalesce(cl.street, g.label) ELSE g.label END AS label FROM geo g LEFT JOIN cl ON g.a = 4000000000 + cl.k
  UNION ALL SELECT * FROM loops)
SELECT {EID}u, v, CAST(w AS BIGINT) AS w, CAST(label AS INT) AS label
FROM (SELECT least(a, b) AS u, greatest(a, b) AS v, w, label FROM steps WHERE a <> b) norm"""


def tables_of(sql: str) -> list[str]:
    return sorted(set(re.findall(r"\{(\w+)\}", sql)))


def numbered(rows: DataFrame, by: list[str], name: str = "eid") -> DataFrame:
    """rows with their places from 1 in the order of some columns, without a task that sees
    them all: a range partition, sorted parts, and the running count of the parts' sizes (a
    row per part on the driver)."""
    placed = rows.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_at", F.monotonically_increasing_id())
    placed = materialize(placed, "numbered")
    sizes = placed.groupBy(F.shiftright("_at", 33).alias("_part")).agg(F.count("*").alias("n")).orderBy("_part").collect()
    starts, total = [], 0
    for r in sizes:
        starts.append((r["_part"], total + 1))
        total += r["n"]
    offsets = rows.sparkSession.createDataFrame(starts, "_part long, _start long")
    within = F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    found = placed.withColumn("_part", F.shiftright("_at", 33)).join(F.broadcast(offsets), "_part")
    return found.select((F.col("_start") + within).alias(name), *rows.columns)


def read_graph(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """The graph of a SQL text over the Parquet tables of a folder."""
    zone = spark.conf.get("spark.sql.session.timeZone")
    # Timestamps without a zone are read as UTC. Casts take their zone when they are analysed.
    spark.conf.set("spark.sql.session.timeZone", "UTC")
    try:
        edges = spark.sql(sql.replace(EID, ""), **{t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in tables_of(sql)})
        return numbered(edges, ["u", "v", "label", "w"])
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)


def for_duckdb(sql: str) -> str:
    return sql.format(**{t: t for t in tables_of(sql)})
