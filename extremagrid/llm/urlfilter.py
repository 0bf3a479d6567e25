"""URL filters: rules, and trust that flows along links between hosts.

Personalised PageRank from trusted hosts along links, and distrust from blocked hosts
along reversed links: a host's distrust is the chance that a walk from it along its own
links, which goes on with the damping's chance at each host, ends at a blocked one. Who links
to blocked hosts is suspect, however many others do so too. Both run until they are settled to
a stated residual. A host is blocked if its distrust is above a threshold and above its trust.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .workspace import written

# Fixed values: (verdict, host, path) of the contract's rules.
RULES = [("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/")]
#: Share of rank that follows links; greatest change of any later round in a settled rank, as a share of the seeds' mass; rounds between two tables written.
DAMPING, RESIDUAL, ROUNDS_A_TABLE = 0.85, 1e-6, 4
#: A host's share of pages, judged by rules, that makes it a seed.
SEED_SHARE = 0.5
#: Distrust from which a host is blocked: 0.85 if all its links lead to blocked hosts, 1 for those.
LEAST_DISTRUST = 0.2
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Absolute and scheme-relative link targets up to the end of the host.
LINK = r"""[Hh][Rr][Ee][Ff]\s*=\s*["']?(?:[A-Za-z][A-Za-z0-9+.-]*:)?//([^/?#"'\s<>]+)"""


def url_parts(url: Column) -> tuple[Column, Column]:
    """(host, path) of a url; both empty for null or without `://`."""
    at = F.instr(url, "://")
    rest = url.substr(at + 3, F.length(url))
    known = F.coalesce(at > 0, F.lit(False))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.when(known, host).otherwise(""), F.when(known, path).otherwise("")


def judge(host: Column, path: Column, rules: list[tuple[str, str, str]] = RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits; null where none does."""
    rule = verdict = F.lit(None).cast("string")
    for said, where, under in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == where) | host.endswith("." + where)) & path.startswith(under)
        rule, verdict = F.when(fits, F.lit(where + under)).otherwise(rule), F.when(fits, F.lit(said)).otherwise(verdict)
    return rule, verdict


def host_edges(pages: DataFrame) -> DataFrame:
    """source, target, weight: links between different hosts, counted before they move."""
    found = pages.select(F.col("host").alias("source"), F.explode(F.regexp_extract_all("html", F.lit(LINK), F.lit(1))).alias("to"))
    edges = found.select("source", F.translate("to", UPPER, LOWER).alias("target")).where("source <> '' and source <> target")
    return edges.groupBy("source", "target").agg(F.count(F.lit(1)).alias("weight"))


def shares_of(edges: DataFrame) -> DataFrame:
    """source, target, share: a link's part of all links that leave its source."""
    totals = edges.groupBy("source").agg(F.sum("weight").alias("all"))
    return edges.join(totals, "source").select("source", "target", (F.col("weight") / F.col("all")).alias("share"))


def rounds_needed(damping: float = DAMPING, residual: float = RESIDUAL) -> int:
    """Rounds after which what still flows is below the residual in any graph: each round passes on `damping` of it."""
    return math.ceil(math.log(residual) / math.log(damping))


def propagate(shares: DataFrame, seeds: DataFrame, damping: float = DAMPING, residual: float = RESIDUAL) -> DataFrame:
    """host, rank: what flows from `seeds` (host, mass) along `shares` (source, target, share), with what stays at the seeds.

    The flow of a round is damping times what the round before it brought, shared out; rank is the sum of all
    flows, times 1 - damping. It ends when what flows is below `residual` of the seeds' mass, or nothing does.
    """
    flow = rank = seeds.select("host", F.col("mass").alias("rank"))
    most = rounds_needed(damping, residual)
    whole = seeds.agg(F.sum("mass")).first()[0] or 0.0
    for k in range(most):
        flow = shares.join(flow, F.col("host") == F.col("source")).groupBy(F.col("target").alias("host")).agg(F.sum(F.col("rank") * F.col("share") * damping).alias("rank"))
        if (k + 1) % ROUNDS_A_TABLE == 0 or k == 0:
            flow = written(flow, "flow")
            left = flow.agg(F.sum("rank")).first()[0] or 0.0
            rank = written(rank.unionByName(flow).groupBy("host").agg(F.sum("rank").alias("rank")), "rank")
            if left <= residual * whole:
                break
        else:
            rank = rank.unionByName(flow)
    return rank.groupBy("host").agg((F.sum("rank") * (1 - damping)).alias("rank"))


def suspicion(shares: DataFrame, blocked: DataFrame, damping: float = DAMPING, residual: float = RESIDUAL) -> DataFrame:
    """host, rank: 1 for hosts in `blocked` (host); for others, the chance that a walk along `shares` ends at one of those.

    A walk stops at its first blocked host, so links that leave blocked hosts do not count.
    """
    free = shares.join(blocked.select(F.col("host").alias("source")), "source", "left_anti")
    flow = rank = blocked.select("host", F.lit(1.0).alias("rank"))
    for k in range(rounds_needed(damping, residual)):
        flow = free.join(flow, F.col("host") == F.col("target")).groupBy(F.col("source").alias("host")).agg(F.sum(F.col("rank") * F.col("share") * damping).alias("rank"))
        if (k + 1) % ROUNDS_A_TABLE == 0 or k == 0:
            flow = written(flow, "flow")
            left = flow.agg(F.max("rank")).first()[0] or 0.0
            rank = written(rank.unionByName(flow).groupBy("host").agg(F.sum("rank").alias("rank")), "rank")
            if left <= residual:
                break
        else:
            rank = rank.unionByName(flow)
    return rank.groupBy("host").agg(F.sum("rank").alias("rank"))


def filter_urls(pages: DataFrame, rules: list[tuple[str, str, str]] = RULES) -> DataFrame:
    """One row for each row of `pages` (page_id, url, html; further columns are ignored).

    Returns page_id, host, path, rule (the longest that fits, else null), verdict (the rule's, else
    that of the page's host). Hosts without links or seeds are allowed, and so are pages without a
    host. Null html has no links. Equal rows, and rows with a null page_id, are judged each on its own.
    No rows: no rows.
    """
    host, path = url_parts(F.col("url").cast("string"))
    rows = pages.select("page_id", host.alias("host"), path.alias("path"), F.col("html").cast("string").alias("html"))
    rule, verdict = judge(F.col("host"), F.col("path"), rules)
    judged = rows.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("said"))
    edges = written(host_edges(rows), "edges")
    votes = judged.where("host <> ''").groupBy("host").agg(F.count(F.lit(1)).alias("n"), *(F.count(F.when(F.col("said") == v, 1)).alias(v) for v in ("allow", "block")))
    votes = written(votes, "votes")
    shares = written(shares_of(edges), "shares")
    seeds = {kind: votes.where(F.col(kind) > F.col("n") * SEED_SHARE).select("host") for kind in ("allow", "block")}
    trust = propagate(shares, seeds["allow"].withColumn("mass", F.lit(1.0))).withColumnRenamed("rank", "trust")
    distrust = suspicion(shares, seeds["block"]).withColumnRenamed("rank", "distrust")
    both = distrust.join(trust, "host", "left")
    bad = both.where((F.col("distrust") > F.coalesce("trust", F.lit(0.0))) & (F.col("distrust") >= LEAST_DISTRUST)).select("host", F.lit(True).alias("bad"))
    out = judged.join(bad, "host", "left")
    method = F.when(F.coalesce("bad", F.lit(False)), "block").otherwise("allow")
    return out.select("page_id", "host", "path", "rule", F.coalesce("said", method).alias("verdict"))
