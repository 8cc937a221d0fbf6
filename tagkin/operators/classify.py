"""Verdicts for clusters, sites and providers; blocklists, screening and redirects."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagkin.operators.homogeneity import per_cluster

DELTA_SPAM = 0.25


def clusters(stats: DataFrame, delta_spam: float = DELTA_SPAM, kind: str = "mean", min_size: int = 1, singleton: str = "spam") -> DataFrame:
    """Adds verdict: spam if tighter than ``delta_spam``. Clusters below ``min_size`` are regular; single pages get ``singleton`` (spam, the published rule; regular or unknown)."""
    tight = F.when((F.col(f"{kind}_dist") < delta_spam) & (F.col("size") >= min_size), "spam").otherwise("regular")
    return stats.withColumn("verdict", tight if singleton == "spam" else F.when(F.col("size") == 1, singleton).otherwise(tight))


def sites(members: DataFrame, verdicts: DataFrame) -> DataFrame:
    """(page_id, provider, predicted): a page inherits from its cluster."""
    return members.join(verdicts.select("provider", "cluster", F.col("verdict").alias("predicted")), ["provider", "cluster"]).select("page_id", "provider", "predicted")


def providers(site_verdicts: DataFrame, column: str = "predicted") -> DataFrame:
    """(provider, n, spam_share, verdict) by majority; an even split is regular."""
    out = site_verdicts.groupBy("provider").agg(F.count("*").alias("n"), F.avg(F.when(F.col(column) == "spam", 1.0).otherwise(0.0)).alias("spam_share"))
    return out.withColumn("verdict", F.when(F.col("spam_share") > 0.5, "spam").otherwise("regular"))


def verdicts(members: DataFrame, delta_spam: float = DELTA_SPAM, kind: str = "mean", **more) -> DataFrame:
    """Site verdicts straight from members."""
    return sites(members, clusters(per_cluster(members), delta_spam, kind, **more))


def blocklist(provider_verdicts: DataFrame, servers: DataFrame | None = None, as_of: Column | None = None) -> DataFrame:
    """(provider, ns, spam_share, mixed, as_of) of spam providers; ``servers``: (provider, ns). Mixed: not all of its pages are spam."""
    listed = provider_verdicts.where("verdict = 'spam'")
    if servers is None:
        listed = listed.withColumn("ns", F.array("provider"))
    else:
        listed = listed.join(servers.groupBy("provider").agg(F.array_sort(F.collect_set("ns")).alias("ns")), "provider", "left")
    return listed.select("provider", "ns", "spam_share", (F.col("spam_share") < 1).alias("mixed"), (as_of if as_of is not None else F.current_timestamp()).alias("as_of"))


def screen(domains: DataFrame, listed: DataFrame, key: str = "provider", keep: str = "clean") -> DataFrame:
    """Domains not on the list (``clean``) or on it (``listed``), before anything is fetched. The list may also be a static one.

    No broadcast is forced: Spark measures the list and shuffles when it is large.
    """
    return domains.join(listed.select(key).distinct(), key, "left_anti" if keep == "clean" else "left_semi")


#: The two kinds of redirect looked for.
META_REFRESH = r"""(?is)<meta[^>]*http-equiv=["']?refresh["']?[^>]*url=["']?https?://([^/"'>?#]+)"""
SCRIPT_JUMP = r"""(?is)location(?:\.href)?\s*=\s*["']https?://([^/"'?#]+)"""


def redirect_target(html: Column | str) -> Column:
    """Host that a page forwards to; null if it does not."""
    text = F.coalesce(F.col(html) if isinstance(html, str) else html, F.lit(""))
    found = F.coalesce(F.nullif(F.regexp_extract(text, META_REFRESH, 1), F.lit("")), F.nullif(F.regexp_extract(text, SCRIPT_JUMP, 1), F.lit("")))
    return F.lower(found)


def redirects(pages: DataFrame, html: str = "html") -> DataFrame:
    """(page_id, target_host) of pages that forward."""
    return pages.select("page_id", redirect_target(html).alias("target_host")).where("target_host is not null")


def redirect_verdicts(pages: DataFrame, parking_hosts: DataFrame) -> DataFrame:
    """(page_id, target_host, predicted): spam if the target is among ``parking_hosts`` (column host)."""
    hit = parking_hosts.select(F.lower("host").alias("target_host")).distinct().withColumn("predicted", F.lit("spam"))
    return redirects(pages).join(hit, "target_host", "left").select("page_id", "target_host", F.coalesce("predicted", F.lit("regular")).alias("predicted"))
