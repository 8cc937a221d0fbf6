"""Inequalities that have to hold, as counts that have to be zero."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def bounds_hold(pairs: DataFrame) -> DataFrame:
    """One row: pairs, viol_rf, viol_fd of r <= f <= d, from r, f, d and the number of page pairs (weight) of every row."""
    count = lambda c: F.coalesce(F.sum(F.when(c, F.col("weight")).otherwise(0)), F.lit(0)).cast("long")
    bad = lambda x, y: count(F.col(x) > F.col(y) + 1e-12)
    return pairs.agg(count(F.lit(True)).alias("pairs"), bad("r", "f").alias("viol_rf"), bad("f", "d").alias("viol_fd"))


def metric_axioms(dist: DataFrame) -> DataFrame:
    """From (i, j, dist) in both directions, with i = j: violations of identity, symmetry and the triangle. Cubic; for small sets."""
    ij = dist.select("i", "j", F.col("dist").alias("x"))
    back = dist.select(F.col("i").alias("j"), F.col("j").alias("i"), F.col("dist").alias("y"))
    jk = dist.select(F.col("i").alias("j"), F.col("j").alias("k"), F.col("dist").alias("y"))
    ik = dist.select("i", F.col("j").alias("k"), F.col("dist").alias("z"))
    identity = ij.where("i = j and x <> 0").agg(F.count("*").alias("identity"))
    symmetry = ij.join(back, ["i", "j"]).where("abs(x - y) > 1e-12").agg(F.count("*").alias("symmetry"))
    triangle = ij.join(jk, "j").join(ik, ["i", "k"]).where("z > x + y + 1e-12").agg(F.count("*").alias("triangle"))
    return identity.crossJoin(symmetry).crossJoin(triangle)


def metric_axioms_within(dist: DataFrame, names: list[str], key: str = "provider") -> DataFrame:
    """(distance, identity, symmetry, triangle) as in ``metric_axioms``, within each group, from (key, i, j and one column per distance) in both directions.

    A group's matrix lies in one task; its cubic part is one matrix operation per page.
    """

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        ids, at = np.unique(frame["i"].to_numpy(), return_inverse=True)
        to, rows = np.searchsorted(ids, frame["j"].to_numpy()), []
        for name in names:
            x = np.zeros((len(ids), len(ids)))
            x[at, to] = frame[name].to_numpy()
            triangle = sum(int((x > x[:, j, None] + x[None, j, :] + 1e-12).sum()) for j in range(len(ids)))
            rows.append((name, int((np.diagonal(x) != 0).sum()), int((abs(x - x.T) > 1e-12).sum()), triangle))
        return pd.DataFrame(rows, columns=["distance", "identity", "symmetry", "triangle"])

    by_group = dist.select(key, "i", "j", *names).groupBy(key).applyInPandas(run, "distance string, identity long, symmetry long, triangle long")
    return by_group.groupBy("distance").agg(*(F.sum(c).alias(c) for c in ("identity", "symmetry", "triangle")))
