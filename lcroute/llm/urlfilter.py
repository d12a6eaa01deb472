"""URL verdicts: domain and path rules, and trust that spreads over host links.

Everything here is DataFrame functions; ranks are whole numbers of millionths of a
millionth, so sums don't depend on their order and reruns agree exactly.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, functions as F

from lcroute.session import discard, materialize

#: verdict, host, path of each rule.
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
UNIT = 1_000_000_000_000
DAMP_OF, DAMP = 100, 85
#: Ranks have converged once their changes of a round add up to no more than this, a millionth
#: of the whole mass ...
TOLERANCE = UNIT // 1_000_000
#: ... which they do after this many rounds at the latest, but for rounding to whole numbers:
#: the first changes add up to two masses at most, and each round damps them.
MOST_ROUNDS = math.ceil(math.log(TOLERANCE / (2 * UNIT)) / math.log(DAMP / DAMP_OF))
HREF = r"""(?i)<a\s[^>]*?href\s*=\s*["']?([^"'\s>]*)"""


def ascii_lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_of(url: Column) -> Column:
    return F.coalesce(ascii_lower(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_columns(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, null where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for what, where, start in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == where) | host.endswith("." + where)) & path.startswith(start)
        rule = F.when(fits, F.lit(where + start)).otherwise(rule)
        verdict = F.when(fits, F.lit(what)).otherwise(verdict)
    return rule, verdict


def host_links(pages: DataFrame) -> DataFrame:
    """(src, dst, weight): links between hosts, counted. A relative link points to the own
    host, one that starts with // to the host named there."""
    href = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(HREF), 1)))
    absolute = F.when(F.col("href").startswith("//"), F.concat(F.lit("x:"), "href")).otherwise(F.col("href"))
    target = F.when(F.substring_index("href", "?", 1).contains("://") | F.col("href").startswith("//"), host_of(absolute)).otherwise(F.col("host"))
    return (
        pages.select("host", href.alias("href"))
        .select(F.col("host").alias("src"), target.alias("dst"))
        .where("src <> '' and dst <> ''")
        .groupBy("src", "dst")
        .agg(F.count("*").alias("weight"))
    )


def spread(links: DataFrame, seeds: DataFrame, tolerance: int = TOLERANCE) -> DataFrame:
    """(host, rank): personalised PageRank of integer seed masses (host, seed) over
    (src, dst, weight), repeated until the changes of a round add up to no more than the
    tolerance. Mass at a host without links stays out of the next round.

    A round is one shuffled join and one sum by host, which holds the rank of the round
    before as well; its rows are as many as the reached hosts."""
    out = links.groupBy("src").agg(F.sum("weight").alias("out"))
    shares = materialize(links.join(out, "src").select("src", "dst", "weight", "out"), "shares")
    none = F.lit(0).cast("long")
    rank = materialize(seeds.select("host", F.col("seed").alias("rank"), none.alias("before")), "rank")
    for _ in range(MOST_ROUNDS):
        passed = (
            shares.join(rank, shares.src == rank.host)
            .select(F.col("dst").alias("host"), F.expr(f"cast(cast(rank as decimal(38,0)) * {DAMP} * weight div (out * {DAMP_OF}) as bigint)").alias("rank"), none.alias("before"))
        )
        fresh = seeds.select("host", F.expr(f"seed * {DAMP_OF - DAMP} div {DAMP_OF}").alias("rank"), none.alias("before"))
        last = rank.select("host", none.alias("rank"), F.col("rank").alias("before"))
        following = materialize(passed.union(fresh).union(last).groupBy("host").agg(F.sum("rank").alias("rank"), F.sum("before").alias("before")), "rank")
        discard(rank)
        rank = following
        if (rank.agg(F.sum(F.abs(F.col("rank") - F.col("before")))).first()[0] or 0) <= tolerance:
            break
    discard(shares)
    slim = rank.select("host", "rank")
    slim._scratch = rank._scratch
    return slim


def judge(pages: DataFrame, rules=RULES, tolerance: int = TOLERANCE) -> DataFrame:
    """page_id, host, path, rule, verdict, trust, distrust of every page.

    Trusted seeds are the hosts of pages that a rule allows, blocked seeds those of pages
    that a rule blocks, each weighed by its pages. Trust flows along links; distrust flows
    against them, to hosts that link to blocked ones. Where no rule fits, a host's pages are
    blocked if more distrust than trust has reached it, else allowed (also where neither
    has). A url that is null or without :// has an empty host and path and is allowed.

    Null html has no links; repeated rows count each; an empty table gives no rows.
    """
    url, html = F.col("url").cast("string"), F.col("html").cast("string")
    parts = pages.select("page_id", host_of(url).alias("host"), path_of(url).alias("path"), html.alias("html"))
    rule, verdict = rule_columns(F.col("host"), F.col("path"), rules)
    ruled = parts.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("ruled"))
    links = materialize(host_links(parts), "links")
    per_host = materialize(
        ruled.where("host <> ''")
        .groupBy("host")
        .agg(F.count_if(F.col("ruled") == "allow").alias("allowed"), F.count_if(F.col("ruled") == "block").alias("blocked")),
        "hosts",
    )
    allowed, blocked = per_host.agg(F.sum("allowed"), F.sum("blocked")).first()
    masses = materialize(
        per_host.select(
            "host",
            F.expr(f"cast(cast(allowed as decimal(38,0)) * {UNIT} div {allowed or 1} as bigint)").alias("trusted"),
            F.expr(f"cast(cast(blocked as decimal(38,0)) * {UNIT} div {blocked or 1} as bigint)").alias("distrusted"),
        ),
        "masses",
    )
    trust = spread(links, masses.where("trusted > 0").select("host", F.col("trusted").alias("seed")), tolerance)
    backwards = links.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight")
    distrust = spread(backwards, masses.where("distrusted > 0").select("host", F.col("distrusted").alias("seed")), tolerance)
    scores = materialize(
        trust.select("host", F.col("rank").alias("trust"), F.lit(0).cast("long").alias("distrust"))
        .union(distrust.select("host", F.lit(0).cast("long").alias("trust"), F.col("rank").alias("distrust")))
        .groupBy("host")
        .agg(F.sum("trust").alias("trust"), F.sum("distrust").alias("distrust")),
        "scores",
    )
    discard(links, per_host, masses, trust, distrust)
    return ruled.join(scores, "host", "left").select(
        "page_id",
        "host",
        "path",
        "rule",
        F.coalesce("ruled", F.when(F.col("distrust") > F.col("trust"), "block").otherwise("allow")).alias("verdict"),
        F.coalesce("trust", F.lit(0).cast("long")).alias("trust"),
        F.coalesce("distrust", F.lit(0).cast("long")).alias("distrust"),
    )
