"""URL filters: host and path rules first, link-graph propagation for the rest.

A rule ``host/path`` fits its host and all subdomains where the url's path starts with the rule's
path; the longest fitting rule decides.  Urls without a rule get their host's verdict: trust flows
along links from hosts that allow rules name, distrust flows against links from hosts that block
rules name, each by the share of the host's known addresses, pages and link targets, that a rule
of this kind decides.  A rule on paths says nothing of its host's other pages: they get what links
bring, without the host's own share (a host that links to bad hosts is suspect).  Both are personalised PageRank on
the graph of distinct host pairs, but each host takes distrust by the shares of its own out-links:
how many others link to the same bad host has no say.  A host is blocked where its distrust is
over the threshold and over its trust.

The rule list is a parameter of the caller, held in the plan.  Links are absolute or scheme-
relative addresses in the pages' markup; links within a host do not count.  The mass of a host
without links goes nowhere.  Null urls, and urls without ``://``, have empty host and path, no
rule, and are allowed.  Null markup has no links.  Repeated pages each get a row; their links
count once.  An empty table gives an empty result; only the named columns are read.
"""

from __future__ import annotations

import string
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from repsample.llm.shared import written

ROUNDS = 12
DAMPING = 0.85
THRESHOLD = 0.02
LINK = r"""(?i)href\s*=\s*["']?((?:[a-z][a-z0-9+.\-]*:)?//[^\s"'<>]+)"""
_ADDRESS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def lower_ascii(x: Column) -> Column:
    return F.translate(x, string.ascii_uppercase, string.ascii_lowercase)


def host(url: Column) -> Column:
    return lower_ascii(F.coalesce(F.regexp_extract(url, _ADDRESS, 1), F.lit("")))


def path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, _ADDRESS, 2), F.lit(""))


def fits(rule: str, host_col: Column, path_col: Column) -> Column:
    name, _, rest = rule.partition("/")
    return ((host_col == name) | host_col.endswith("." + name)) & path_col.startswith("/" + rest)


def rule_of(rules: Sequence[tuple[str, str]], host_col: Column, path_col: Column) -> Column:
    """(rule, verdict) of the longest fitting rule, or null."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, rule in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        out = F.when(fits(rule, host_col, path_col), F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def links(pages: DataFrame, url_col: str, html_col: str) -> DataFrame:
    """(src, dst, path) of links between hosts."""
    link = F.explode(F.regexp_extract_all(F.col(html_col), F.lit(LINK), F.lit(1)))
    found = pages.where(F.col(html_col).contains("//")).select(host(F.col(url_col)).alias("src"), link.alias("to"))
    absolute = F.when(F.col("to").startswith("//"), F.concat(F.lit("http:"), F.col("to"))).otherwise(F.col("to"))
    return found.select("src", host(absolute).alias("dst"), path(absolute).alias("path")).where("src <> '' and dst <> '' and src <> dst")


def host_edges(pages: DataFrame, url_col: str, html_col: str) -> DataFrame:
    """Distinct (src, dst) host pairs of links between hosts."""
    return links(pages, url_col, html_col).select("src", "dst").distinct()


def rule_seeds(addresses: DataFrame, rules: Sequence[tuple[str, str]]) -> DataFrame:
    """(way, host, seed): the share of a host's distinct (host, path) addresses that rules allow and block."""
    said = F.coalesce(rule_of(rules, F.col("host"), F.col("path"))["verdict"], F.lit(""))
    of = addresses.where("host <> ''").distinct().groupBy("host").agg(F.avg((said == "allow").cast("double")).alias("trust"), F.avg((said == "block").cast("double")).alias("distrust"))
    return of.select("host", F.expr("stack(2, 'trust', trust, 'distrust', distrust) as (way, seed)")).where("seed > 0").select("way", "host", "seed")


def propagated(edges: DataFrame, seeds: DataFrame, rounds: int = ROUNDS, damping: float = DAMPING, own_links: bool = False) -> DataFrame:
    """(host, way, score): both propagations in one table.

    edges: (src, dst); seeds: (way, host) with way ``trust`` or ``distrust``, and
    their mass in a column seed, or else 1.  A host's distrust is
    split among those that link to it, or with own_links counted in full for each of them and
    divided by the number of hosts that the linker links to.  Each round is one
    join of the ranks with the edges and one sum; ranks are written to the shared folder every
    third round, so the plan stays short and a lost executor costs little."""
    forward = edges.select(F.lit("trust").alias("way"), F.col("src").alias("host"), F.col("dst").alias("to"))
    back = edges.select(F.lit("distrust").alias("way"), F.col("dst").alias("host"), F.col("src").alias("to"))
    both = forward.unionByName(back)
    split_at = F.when(F.lit(own_links) & (F.col("way") == "distrust"), F.col("to")).otherwise(F.col("host"))
    both = both.withColumn("split_at", split_at)
    both = written(both.join(both.groupBy("way", "split_at").agg(F.count(F.lit(1)).alias("links")), ["way", "split_at"]).drop("split_at"), "host-links")
    # masses do not add up to 1; what a linker gets of them with own_links is the same at every input size
    share = written(seeds.select("way", "host", (F.col("seed") if "seed" in seeds.columns else F.lit(1.0)).alias("seed")), "host-seeds")
    ranks = share.select("way", "host", F.col("seed").alias("score"))
    if both.isEmpty():
        return ranks.select("host", "way", (F.col("score") * (1 - damping)).alias("score"))
    for k in range(rounds):
        sent = ranks.join(both, ["way", "host"]).select("way", F.col("to").alias("host"), (F.col("score") / F.col("links") * damping).alias("score"))
        again = share.select("way", "host", (F.col("seed") * (1 - damping)).alias("score"))
        # rounded, so that the order of a sum does not show
        ranks = sent.unionByName(again).groupBy("way", "host").agg(F.round(F.sum("score"), 12).alias("score"))
        if k % 3 == 2:
            ranks = written(ranks, "host-ranks")
    return ranks.select("host", "way", "score")


def judged(pages: DataFrame, page_col: str, url_col: str, html_col: str, rules: Sequence[tuple[str, str]], threshold: float = THRESHOLD) -> DataFrame:
    """(page, host, path, rule, verdict, trust, distrust) of every page; trust and distrust as links bring them."""
    h, p = host(F.col(url_col)), path(F.col(url_col))
    named = pages.select(F.col(page_col), h.alias("host"), p.alias("path")).withColumn("found", rule_of(rules, F.col("host"), F.col("path")))
    linked = links(pages, url_col, html_col).select(F.col("dst").alias("host"), "path")
    seeds = written(rule_seeds(named.select("host", "path").unionByName(linked), rules), "rule-seeds")
    ranks = propagated(host_edges(pages, url_col, html_col), seeds, own_links=True).join(seeds, ["way", "host"], "left")
    # without the host's own share, which its pages have by their rules
    by_link = F.greatest(F.round(F.col("score") - (1 - DAMPING) * F.coalesce("seed", F.lit(0.0)), 12), F.lit(0.0))
    ranks = ranks.select("host", "way", by_link.alias("score")).groupBy("host").agg(
        F.coalesce(F.max(F.when(F.col("way") == "trust", F.col("score"))), F.lit(0.0)).alias("trust"),
        F.coalesce(F.max(F.when(F.col("way") == "distrust", F.col("score"))), F.lit(0.0)).alias("distrust"),
    )
    out = named.join(ranks, "host", "left").na.fill(0.0, ["trust", "distrust"])
    by_links = F.when((F.col("distrust") > threshold) & (F.col("distrust") > F.col("trust")), "block").otherwise("allow")
    return out.select(page_col, "host", "path", F.col("found.rule").alias("rule"), F.coalesce(F.col("found.verdict"), by_links).alias("verdict"), "trust", "distrust")
