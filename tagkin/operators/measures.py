"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def confusion(scored: DataFrame, truth: str = "truth", predicted: str = "predicted") -> DataFrame:
    """(truth, predicted, n, pct) with all four cells, labelled."""
    grid = scored.sparkSession.createDataFrame([(t, p) for t in ("regular", "spam") for p in ("regular", "spam")], "truth string, predicted string")
    n = scored.groupBy(F.col(truth).alias("truth"), F.col(predicted).alias("predicted")).agg(F.count("*").alias("n"))
    full = F.broadcast(grid).join(n, ["truth", "predicted"], "left").withColumn("n", F.coalesce("n", F.lit(0)).cast("long"))
    total = full.agg(F.sum("n").alias("total"))
    return full.crossJoin(F.broadcast(total)).select("truth", "predicted", "n", (100 * F.col("n") / F.col("total")).alias("pct"))


def scores(cells: DataFrame, weight: str = "n", by: list[str] | None = None) -> DataFrame:
    """accuracy, f_spam, f_isp, f_weighted (by true share), f_macro from labelled cells, per group of ``by``."""
    by = by or []
    cell = lambda t, p: F.sum(F.when((F.col("truth") == t) & (F.col("predicted") == p), F.col(weight)).otherwise(0)).cast("double")
    c = cells.groupBy(*by).agg(cell("spam", "spam").alias("tp"), cell("regular", "spam").alias("fp"), cell("spam", "regular").alias("fn"), cell("regular", "regular").alias("tn"))
    f = lambda a, b, d: F.when(2 * F.col(a) + F.col(b) + F.col(d) > 0, 2 * F.col(a) / (2 * F.col(a) + F.col(b) + F.col(d))).otherwise(0.0)
    n = F.col("tp") + F.col("fp") + F.col("fn") + F.col("tn")
    c = c.withColumns({"f_spam": f("tp", "fp", "fn"), "f_isp": f("tn", "fn", "fp")})
    spam, isp = F.col("tp") + F.col("fn"), F.col("tn") + F.col("fp")
    return c.select(*by, ((F.col("tp") + F.col("tn")) / n).alias("accuracy"), "f_spam", "f_isp", ((spam * F.col("f_spam") + isp * F.col("f_isp")) / n).alias("f_weighted"), ((F.col("f_spam") + F.col("f_isp")) / 2).alias("f_macro"))


def tier_shares(calls: DataFrame, by: list[str], count: str = "logical_calls") -> DataFrame:
    """Per group: share of calls that ended at each tier, in percent, and their number."""
    share = lambda t: (100 * F.sum(F.when(F.col("tier") == t, F.col(count)).otherwise(0)) / F.sum(count)).alias(f"pct_{t.lower()}")
    return calls.groupBy(*by).agg(share("R"), share("F"), share("D"), F.sum(count).cast("long").alias("calls"))


def pruning_gain(plain: DataFrame, pruned: DataFrame) -> DataFrame:
    """(provider, plain_calls, pruned_calls, skipped, ratio) from two counter tables."""
    a = plain.groupBy("provider").agg(F.sum("executed_calls").alias("plain_calls"))
    b = pruned.groupBy("provider").agg(F.sum("executed_calls").alias("pruned_calls"), F.sum("skipped").alias("skipped"))
    return a.join(b, "provider").withColumn("ratio", F.col("pruned_calls") / F.col("plain_calls"))


def separation_gap(curve: DataFrame, spam: str = "parking") -> DataFrame:
    """(k, spam_max, other_min, gap) from (provider, kind, k, radius)."""
    return curve.groupBy("k").agg(F.max(F.when(F.col("kind") == spam, F.col("radius"))).alias("spam_max"), F.min(F.when(F.col("kind") != spam, F.col("radius"))).alias("other_min")).withColumn("gap", F.col("other_min") - F.col("spam_max"))


def bound_tightness(pairs: DataFrame, delta: float) -> DataFrame:
    """From r, f, d and the number of page pairs (weight) of every row: mean slack of both bounds, and the share of pairs each settles."""
    mean = lambda x: F.sum(x * F.col("weight")) / F.sum("weight")
    pct = lambda c: 100 * mean(F.when(c, 1.0).otherwise(0.0))
    r, f = F.col("r") > delta, F.col("f") > delta
    return pairs.agg(mean(F.col("d") - F.col("r")).alias("slack_r"), mean(F.col("d") - F.col("f")).alias("slack_f"), pct(r).alias("by_r"), pct(~r & f).alias("by_f"), pct(~r & ~f).alias("by_d"))


def error_anatomy(scored: DataFrame) -> DataFrame:
    """(near_empty, truth, n) of wrongly predicted pages."""
    return scored.where("truth <> predicted").groupBy("near_empty", "truth").agg(F.count("*").alias("n"))


def changed(a: DataFrame, b: DataFrame, key: str = "page_id", column: str = "predicted") -> DataFrame:
    """One row: how many keys have another verdict in b."""
    other = b.select(key, F.col(column).alias("_o"))
    return a.join(other, key, "full").agg(F.coalesce(F.sum(F.when(F.col(column).eqNullSafe(F.col("_o")), 0).otherwise(1)), F.lit(0)).cast("long").alias("changed"))
