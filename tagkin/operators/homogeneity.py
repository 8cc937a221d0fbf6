"""How tight clusters are."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def per_cluster(members: DataFrame) -> DataFrame:
    """(provider, cluster, center_id, size, mean_dist, max_dist)."""
    return members.groupBy("provider", "cluster").agg(F.min("center_id").alias("center_id"), F.count("*").alias("size"), F.avg("dist").alias("mean_dist"), F.max("dist").alias("max_dist"))


def weighted_radius(members: DataFrame, kind: str = "mean", normalize: bool = True) -> DataFrame:
    """(provider, clusters, pages, radius): cluster radii weighted by size, over the number of pages unless ``normalize`` is off."""
    stats = per_cluster(members)
    total = F.sum(F.col("size") * F.col(f"{kind}_dist"))
    return stats.groupBy("provider").agg(F.count("*").alias("clusters"), F.sum("size").alias("pages"), (total / F.sum("size") if normalize else total).alias("radius"))


def exact_tail(members: DataFrame, store: DataFrame, delta: float) -> DataFrame:
    """Members of a capped clustering with the structural distance in place of bounds beyond ``delta``."""
    from tagkin.functions import distance as D

    side = lambda i, x: store.select(F.col("page_id").alias(i), F.col("n").alias(f"n{x}"), F.col("tok").alias(f"t{x}"))
    far = members.where((F.col("dist") > delta) | (F.col("tier") != "D")).join(side("page_id", "b"), "page_id").join(side("center_id", "a"), "center_id")
    fixed = far.withColumn("dist", D.d_struct(D.align_score("ta", "tb"), F.col("na"), F.col("nb"))).withColumn("tier", F.lit("D")).select(*members.columns)
    return members.where((F.col("dist") <= delta) & (F.col("tier") == "D")).unionByName(fixed)
