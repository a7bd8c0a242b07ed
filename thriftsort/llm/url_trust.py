"""URL filter by rules and by trust that spreads over the graph of host links.

Rules name a host (with its subdomains) and a path prefix; the longest that fits decides.
Where none fits, two personalised random walks decide for the whole host: trust starts at
hosts with allowed pages and follows links; distrust starts at hosts with blocked pages
and goes back along links, to those that link there. Mass at hosts without links ends
there. A host is blocked if distrust is more than `threshold` of both.

Everything is DataFrame operations: links are reduced to (source, target, links) before
any shuffle, ranks are staged tables, and the walk stops when no rank grows by more than a
share of `tolerance` of itself, however many steps that takes. Verdicts compare these ranks;
the trust and distrust that are shown are the same to 6 places. A seed's mass is the share of
its own pages with a verdict and isn't divided by the number of seeds, so that a host's two
ranks don't depend on how many seeds there are elsewhere. Without links the walk is its start.

Edge cases: a url that is null or has no ``://`` has host '' and path '' and is judged by
threshold 0 of nothing, thus allowed; null html has no links; repeated rows are judged
each; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from thriftsort.llm.common import discard, staged

LINK = r"(?i)(?:href|src)\s*=\s*[\"']?\s*(?:[a-z][a-z0-9+.-]*:)?//([^/?#\"'\s>]+)"
#: Share of its own mass by which a host may still grow when a walk ends.
TOLERANCE = 1e-8
Rule = tuple[str, str, str]


def lower_ascii(c: Column) -> Column:
    return F.translate(c, string.ascii_uppercase, string.ascii_lowercase)


def host_and_path(url: Column) -> tuple[Column, Column]:
    rest = F.when(F.coalesce(F.locate("://", url), F.lit(0)) > 0, F.substr(url, F.locate("://", url) + F.lit(3))).otherwise(F.lit(""))
    return lower_ascii(F.regexp_extract(rest, r"^[^/?#]*", 0)), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def rule_columns(host: Column, path: Column, rules: list[Rule]) -> tuple[Column, Column]:
    """(rule, verdict) of the longest fitting rule, or nulls. rules: (verdict, host, path)."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def host_links(pages: DataFrame) -> DataFrame:
    """(source, target, links) between different hosts."""
    host, _ = host_and_path(F.col("url"))
    target = F.explode(F.regexp_extract_all("html", F.lit(LINK), 1))
    return pages.select(host.alias("source"), target.alias("t")).select("source", lower_ascii(F.col("t")).alias("target")).where("source <> target and source <> '' and target <> ''").groupBy("source", "target").agg(F.count("*").alias("links"))


def walk(links: DataFrame, seeds: DataFrame, damping: float = 0.85, tolerance: float = TOLERANCE) -> DataFrame:
    """(host, mass): personalised PageRank along (source, target, links) from (host, mass).

    It ends when no host's mass grows by more than a share of `tolerance` of its own, so each host that
    links reach has mass.
    """
    rank = staged(seeds.select("host", (F.col("mass") * (1 - damping)).alias("mass")).withColumn("step", F.col("mass")))
    if links.isEmpty():
        return rank.select("host", "mass")
    out = links.groupBy("source").agg(F.sum("links").alias("out"))
    share = staged(links.join(out, "source").select(F.col("source").alias("host"), "target", (F.col("links") / F.col("out")).alias("share")))
    while True:
        # A host that grows by a small share passes on no larger one, so growth stays small from then on.
        flow = rank.where("step > 0").join(share, "host").select(F.col("target").alias("host"), (F.col("step") * F.col("share") * damping).alias("step"))
        both = rank.select("host", "mass", F.lit(0.0).alias("step")).unionByName(flow.select("host", F.col("step").alias("mass"), "step"))
        new = staged(both.groupBy("host").agg(F.sum("mass").alias("mass"), F.sum("step").alias("step")))
        discard(rank)
        rank = new
        if rank.where(F.col("step") > tolerance * F.col("mass")).isEmpty():
            return rank.select("host", "mass")


def judge(pages: DataFrame, rules: list[Rule], damping: float = 0.85, threshold: float = 0.5) -> DataFrame:
    """page_id, host, path, rule, verdict, trust, distrust."""
    host, path = host_and_path(F.col("url"))
    placed = pages.select("page_id", host.alias("host"), path.alias("path"))
    rule, ruled = rule_columns(F.col("host"), F.col("path"), rules)
    placed = placed.select("*", rule.alias("rule"), ruled.alias("ruled"))
    links = staged(host_links(pages))

    def seeds(verdict: str) -> DataFrame:
        # The seed of a host is the share of its pages with this verdict.
        per = placed.where("host <> ''").groupBy("host").agg((F.count_if(F.col("ruled") == verdict) / F.count("*")).alias("mass"))
        return per.where("mass > 0")

    trust = walk(links, seeds("allow"), damping)
    back = links.select(F.col("target").alias("source"), F.col("source").alias("target"), "links")
    distrust = walk(back, seeds("block"), damping)
    none = F.lit(0.0)
    both = trust.select("host", F.col("mass").alias("__for"), none.alias("__against")).unionByName(distrust.select("host", none.alias("__for"), F.col("mass").alias("__against")))
    hosts = staged(both.groupBy("host").agg(F.sum("__for").alias("__for"), F.sum("__against").alias("__against")))
    both = placed.join(hosts, "host", "left").fillna(0.0, ["__for", "__against"])
    # Only what is shown is rounded.
    by_host = F.when(F.col("__against") > threshold * (F.col("__for") + F.col("__against")), "block").otherwise("allow")
    return both.select("page_id", "host", "path", "rule", F.coalesce("ruled", by_host).alias("verdict"), F.round("__for", 6).alias("trust"), F.round("__against", 6).alias("distrust"))
