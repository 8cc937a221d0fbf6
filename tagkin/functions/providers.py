"""Who serves a page: provider keys from urls or from DNS answers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def host(url: Column | str) -> Column:
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:]*)", 1))


def provider_key(url: Column | str, level: str = "host") -> Column:
    """``host``; ``suffix``: its last two labels; ``brand``: the third label from the right; ``lang``: the first path segment."""
    if level == "host":
        return host(url)
    if level == "lang":
        return F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*/([^/?#]*)", 1)
    labels = F.split(host(url), r"\.")
    if level == "suffix":
        return F.array_join(F.slice(labels, F.greatest(F.size(labels) - 1, F.lit(1)), F.lit(2)), ".")
    if level == "brand":
        return F.coalesce(F.get(labels, F.size(labels) - 3), F.lit(""))
    raise ValueError(level)


def from_dns(answers: DataFrame, domain: str = "domain", records: str = "answers") -> DataFrame:
    """(domain, provider) from answers array<struct<ns, ttl>>: the last two labels of the smallest name server."""
    ns = F.array_min(F.transform(records, lambda x: F.lower(x["ns"])))
    labels = F.split(ns, r"\.")
    return answers.select(domain, F.array_join(F.slice(labels, F.greatest(F.size(labels) - 1, F.lit(1)), F.lit(2)), ".").alias("provider"))
