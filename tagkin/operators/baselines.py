"""What the structural method is held against.

The LSH clustering is a reconstruction from the few public facts (a tag
fingerprint, clustered by locality-sensitive hashing); its results are ours.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagkin.plans.state import Written


def signature(tokens: Column | str, shingle: int = 4, hashes: int = 64) -> Column:
    """Minimum of each of ``hashes`` seeded hashes over the shingles of consecutive tags; short pages are one shingle."""
    tokens = F.col(tokens) if isinstance(tokens, str) else tokens
    last = F.greatest(F.size(tokens) - shingle + 1, F.lit(1))
    parts = F.transform(F.sequence(F.lit(1), last), lambda i: F.xxhash64(F.array_join(F.slice(tokens, i, shingle), " ")))
    # Bound to a name, as an expression inside a lambda is worked out anew for every seed.
    least = lambda known: F.transform(F.sequence(F.lit(1), F.lit(hashes)), lambda s: F.array_min(F.transform(known, lambda p: F.xxhash64(p, s))))
    return F.element_at(F.transform(F.array(parts), least), 1)


def lsh_clusters(store: DataFrame, shingle: int = 4, hashes: int = 64, bands: int = 16, scope: str = "provider") -> DataFrame:
    """(provider, cluster, center_id, page_id, dist): connected components of pages that share a band bucket.

    Equal pages of a provider have one signature and go through as their
    lowest page. A bucket is linked by a star to its lowest page, so its size does not
    square. Edges are contracted until none is left, which takes about the
    logarithm of the longest chain; dist is the share of the signature that differs from the representative.
    """
    kept = Written(store.sparkSession, "lsh")
    rows = hashes // bands
    own = F.col("provider") if scope == "provider" else F.lit("")
    known = kept.keep(store.select("provider", "page_id", "tok").withColumn("route", F.xxhash64("provider", "tok")))
    # The hash spreads the rows, equality of the tags decides.
    heads = kept.keep(known.groupBy("provider", "route", "tok").agg(F.min("page_id").alias("page_id")))
    h = heads.select(F.col("provider").alias("_p"), F.col("route").alias("_r"), F.col("tok").alias("_t"), F.col("page_id").alias("head"))
    members = known.join(h, (F.col("route") == F.col("_r")) & F.col("provider").eqNullSafe(F.col("_p")) & (F.col("tok") == F.col("_t"))).select("page_id", "head")
    sig = kept.keep(heads.select("provider", "page_id", own.alias("area"), signature("tok", shingle, hashes).alias("sig")))
    keys = F.transform(F.sequence(F.lit(0), F.lit(bands - 1)), lambda b: F.struct(b.alias("band"), F.xxhash64(F.slice("sig", b * rows + 1, rows)).alias("key")))
    buckets = sig.select("area", "page_id", F.explode(keys).alias("k")).select("area", "page_id", "k.band", "k.key")
    stars = buckets.groupBy("area", "band", "key").agg(F.min("page_id").alias("hub"), F.count("*").alias("c")).where("c > 1")
    edges = kept.keep(buckets.join(stars, ["area", "band", "key"]).where("page_id <> hub").select(F.col("page_id").alias("x"), F.col("hub").alias("y")).distinct())
    labels = _components(sig.select("page_id"), edges, kept)
    center = sig.select(F.col("page_id").alias("label"), F.col("sig").alias("csig"))
    differ = F.aggregate(F.zip_with("sig", "csig", lambda a, b: F.when(a == b, 0).otherwise(1)), F.lit(0), lambda s, v: s + v) / F.lit(float(hashes))
    out = sig.join(labels, "page_id").join(center, "label")
    out = out.select("provider", F.dense_rank().over(_by_provider()).cast("int").alias("cluster"), F.col("label").alias("center_id"), F.col("page_id").alias("head"), differ.alias("dist"))
    return out.join(members, "head").select("provider", "cluster", "center_id", "page_id", "dist")


def _components(pages: DataFrame, edges: DataFrame, kept: Written) -> DataFrame:
    """(page_id, label): the smallest page that each is connected to by edges (x, y)."""
    labels = pages.select("page_id", F.col("page_id").alias("label"))
    while not edges.isEmpty():
        step = kept.keep(edges.union(edges.select("y", "x")).groupBy("x").agg(F.min("y").alias("y")).select("x", F.least("x", "y").alias("to")))
        labels = kept.keep(labels.join(step, labels["label"] == step["x"], "left").select("page_id", F.coalesce("to", "label").alias("label")))
        left, right = step.select("x", F.col("to").alias("p")), step.select(F.col("x").alias("y"), F.col("to").alias("q"))
        edges = kept.keep(edges.join(left, "x").join(right, "y").where("p <> q").select(F.least("p", "q").alias("x"), F.greatest("p", "q").alias("y")).distinct())
    return labels


def _by_provider():
    from pyspark.sql import Window

    return Window.partitionBy("provider").orderBy("label")


def size_verdicts(members: DataFrame, least: int = 5) -> DataFrame:
    """(page_id, provider, predicted): spam where at least ``least`` near-copies stand together."""
    size = members.groupBy("provider", "cluster").agg(F.when(F.count("*") >= least, "spam").otherwise("regular").alias("predicted"))
    return members.join(size, ["provider", "cluster"]).select("page_id", "provider", "predicted")


def nearest_by_force(store: DataFrame, centers: DataFrame) -> DataFrame:
    """All pages against all centres, without any bound."""
    from tagkin.plans.cascade import nearest_center

    return nearest_center(store, centers)


def content_rules(pages: DataFrame, html: str = "html", most_links: float = 0.5, more: list[str] | None = None) -> DataFrame:
    """(page_id, links, words, ratio, predicted): the contrasted family, judging a page by its links per word; columns ``more`` of the pages are kept."""
    text = F.trim(F.regexp_replace(F.regexp_replace(F.coalesce(F.col(html), F.lit("")), r"(?is)<(?:script|style)\b[^>]*>.*?</(?:script|style)\s*>", " "), r"(?s)<[^>]*>", " "))
    words = F.when(text == "", 0).otherwise(F.size(F.split(text, r"\s+")))
    links = F.regexp_count(F.coalesce(F.col(html), F.lit("")), F.lit(r"(?i)<a[\s>]"))
    return pages.select("page_id", *(more or []), links.cast("long").alias("links"), words.cast("long").alias("words")).withColumn("ratio", F.col("links") / F.greatest("words", F.lit(1))).withColumn("predicted", F.when(F.col("ratio") > most_links, "spam").otherwise("regular"))
