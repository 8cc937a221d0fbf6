"""Keeping the blocklist current: arriving pages against frozen centres."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagkin.functions import distance as D
from tagkin.functions.tokens import tag_sequence


def arriving(spark: SparkSession, folder: str, schema: str, per_trigger: int = 100) -> DataFrame:
    """Parquet files as they come into a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def site_verdicts(pages: DataFrame, centers: DataFrame, provider: str = "provider", delta: float = 0.25) -> DataFrame:
    """Pages (page_id, provider, html, ts) with the verdict of the nearest frozen centre of their provider.

    ``centers``: provider, tok, n, bins, verdict; static, at most k a provider. Pages of providers without centres are regular.
    """
    frozen = centers.groupBy("provider").agg(F.array_sort(F.collect_list(F.struct("verdict", "tok", "n"))).alias("cs"))
    work = pages.withColumn("tok", tag_sequence("html")).withColumn("n", F.size("tok")).join(frozen, provider, "left")

    @F.pandas_udf("string")
    def nearest(tok, cs):  # noqa: ANN001
        out = []
        for t, options in zip(tok, cs):
            best = (2.0, "regular")
            for o in [] if options is None else options:
                n = max(len(t), o["n"])
                low = 1 - min(len(t), o["n"]) / n if n else 0.0
                if low < best[0]:
                    d = 1 - D.score_with(D.masks(o["tok"]), o["n"], t) / n if n else 0.0
                    best = min(best, (d, o["verdict"]))
            out.append(best[1] if best[0] <= delta else "regular")
        return pd.Series(out)

    return work.withColumn("predicted", nearest("tok", "cs")).drop("tok", "n", "cs")


class Online:
    """At most k centres of pages that come one by one, after the doubling rule: pages within ``reach`` of a centre join the nearest, others become
    centres; beyond k of them reach doubles and centres within it merge. Every page stays within twice the reach of a centre left."""

    def __init__(self, k: int, reach: float = 0.0, n: int = 0, tok: list | None = None, weight: list | None = None):
        self.k, self.reach, self.n = k, reach, n
        self.tok, self.weight = [tuple(t) for t in tok or []], [int(w) for w in ([] if weight is None else weight)]
        self.masks = [D.masks(t) for t in self.tok]

    def distance(self, i: int, tok: tuple) -> float:
        most = max(len(tok), len(self.tok[i]))
        return 1 - D.score_with(self.masks[i], len(self.tok[i]), tok) / most if most else 0.0

    def _place(self, tok: tuple, weight: int) -> None:
        near = min(((self.distance(i, tok), i) for i in range(len(self.tok))), default=None)
        if near is not None and near[0] <= self.reach:
            self.weight[near[1]] += weight
        else:
            self.tok.append(tok)
            self.masks.append(D.masks(tok))
            self.weight.append(weight)

    def add(self, tok: tuple) -> None:
        self.n += 1
        self._place(tok, 1)
        while len(self.tok) > self.k:
            if self.reach == 0:
                self.reach = min(self.distance(i, self.tok[j]) for j in range(len(self.tok)) for i in range(j))
            else:
                self.reach *= 2
            old, weights = self.tok, self.weight
            self.tok, self.masks, self.weight = [], [], []
            for t, w in zip(old, weights):
                self._place(t, w)


def online_centers(pages: DataFrame, k: int = 16) -> DataFrame:
    """(provider, n, reach, tok, weight): each provider's centres as its pages (page_id, provider, html) arrive, one row of every provider with new pages a trigger.

    The state of a provider is its k tag sequences at most, whatever number of
    pages went by. Within a trigger pages are taken by page_id as the batches
    bring them; a null provider is one provider, a null page has no tags.
    """
    state_fields = "reach double, n long, tok array<array<string>>, weight array<long>"

    def run(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:  # noqa: ANN001
        reach, n, tok, weight = state.get if state.exists else (0.0, 0, [], [])
        at = Online(k, reach, n, tok, weight)
        for frame in frames:
            for t in frame.sort_values("page_id", kind="stable")["tok"]:
                at.add(tuple(t))
        state.update((float(at.reach), int(at.n), [list(t) for t in at.tok], list(at.weight)))
        yield pd.DataFrame({"provider": [key[0]], "n": [at.n], "reach": [at.reach], "tok": [[list(t) for t in at.tok]], "weight": [at.weight]})

    work = pages.select("page_id", "provider", tag_sequence("html").alias("tok"))
    return work.groupBy("provider").applyInPandasWithState(run, "provider string, n long, reach double, tok array<array<string>>, weight array<long>", state_fields, "update", "NoTimeout")


def provider_shares(verdicts: DataFrame, late: str = "1 day", every: str = "1 day") -> DataFrame:
    """(window, provider, n, spam) over event time; pages later than ``late`` are left to the next batch run."""
    return verdicts.withWatermark("ts", late).groupBy(F.window("ts", every), "provider").agg(F.count("*").alias("n"), F.sum(F.when(F.col("predicted") == "spam", 1).otherwise(0)).alias("spam"))


def first_seen(pages: DataFrame, late: str = "1 day") -> DataFrame:
    """Each page once within the watermark."""
    return pages.withWatermark("ts", late).dropDuplicatesWithinWatermark(["page_id"])


def upsert(path: str) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: keeps each provider's counts of all windows so far in one table per batch number."""

    def run(batch: DataFrame, number: int) -> None:
        batch.select("provider", F.col("window.start").alias("start"), "n", "spam").write.mode("overwrite").parquet(f"{path}/batch={number}")

    return run


def current_list(spark: SparkSession, path: str) -> DataFrame:
    """(provider, n, spam_share, verdict) from the latest counts of every window."""
    latest = spark.read.parquet(path).groupBy("provider", "start").agg(F.max_by(F.struct("n", "spam"), "batch").alias("x"))
    out = latest.groupBy("provider").agg(F.sum("x.n").alias("n"), (F.sum("x.spam") / F.sum("x.n")).alias("spam_share"))
    return out.withColumn("verdict", F.when(F.col("spam_share") > 0.5, "spam").otherwise("regular"))


def event_windows(events: DataFrame, size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(window_start, event_type, n); works on a table and on a stream alike."""
    return events.groupBy(F.window("ts", size, slide or size).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "event_type", "n")


