"""URL filters by a Bloom filter cascade: exact membership of rule keys without joins.

Every url gives a few keys: each suffix of its host (by labels) with the
beginning of its path in each length that rules have. The universe is all
distinct keys of the corpus. Level one of the cascade encodes the listed
keys; the universe's false positives are encoded by level two, listed keys
that level two catches by level three, and so on until a level has no false
positive left. Over this universe the first level that says no settles
membership exactly. Levels are built by distributed aggregation of bit
words; the first is dimensioned so that about as many false positives are
left as keys are listed, and later ones halve them, so the whole cascade
grows with the list and the logarithm of the universe only. Which keys of the
universe are listed is found once, while the levels are built; looking a url
up joins nothing.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tagkin.llm.shared import Scratch

#: The rules, as (verdict, host and path).
RULES = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]
#: Host labels that the default verdict blocks where no rule fits.
LABELS = ["spam-farm", "cheap-pills", "free-bets", "adult-x", "casino-win"]
#: Largest size of one level's bit array; lists that need more go through several cascades, key by key hash.
MOST_BITS = 1 << 26
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    """What stands after the first :// up to /, ?, # or the end, A-Z lowered; empty without ://."""
    rest = F.expr("substring({0}, locate('://', {0}) + 3)".format("_url"))
    return F.when(F.locate("://", url) > 0, F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), _UPPER, _LOWER)).otherwise("")


def path_of(url: Column) -> Column:
    """What follows the host up to ?, # or the end."""
    rest = F.expr("substring({0}, locate('://', {0}) + 3)".format("_url"))
    return F.when(F.locate("://", url) > 0, F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)).otherwise("")


def split_url(pages: DataFrame, url_col: str = "url") -> DataFrame:
    """Adds host and path, in place of columns of these names; all others stay whatever their name."""
    row = F.struct(*(F.col(f"`{c}`") for c in pages.columns if c.lower() not in ("host", "path"))).alias("_row")
    work = pages.select(row, F.coalesce(F.col(f"`{url_col}`"), F.lit("")).alias("_url"))
    return work.select("_row.*", host_of(F.col("_url")).alias("host"), path_of(F.col("_url")).alias("path"))


@dataclass
class Level:
    bits: int
    hashes: int
    words: np.ndarray

    def test(self, a: np.ndarray, b: np.ndarray, number: int) -> np.ndarray:
        out = np.ones(len(a), bool)
        for i in range(self.hashes):
            at = place(a, b, number, i, self.bits)
            out &= (self.words[at >> np.uint64(6)] >> (at & np.uint64(63))) & np.uint64(1) == 1
        return out


def place(a: np.ndarray, b: np.ndarray, number: int, i: int, bits: int) -> np.ndarray:
    """Bit i of a key at level ``number``, from its two hashes."""
    x = a + np.uint64(i * 2 + 1) * (b | np.uint64(1)) + np.uint64(number * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return (x ^ (x >> np.uint64(29))) % np.uint64(bits)


def _hashes(key: Column) -> tuple[Column, Column]:
    return F.xxhash64(key), F.xxhash64(key, F.lit(1))


def _level(keys: DataFrame, number: int, rate: float) -> Level | None:
    """A Bloom filter of the keys (columns a, b); only its bit words, MOST_BITS at most, come to the driver. None if there are no keys."""
    n = keys.count()
    if not n:
        return None
    bits = max(64, int(-n * math.log(rate) / math.log(2) ** 2) + 1)
    bits = -(-bits // 64) * 64
    hashes = max(1, round(bits / n * math.log(2)))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            a, b = f["a"].to_numpy().view(np.uint64), f["b"].to_numpy().view(np.uint64)
            at = np.concatenate([place(a, b, number, i, bits) for i in range(hashes)])
            word, inverse = np.unique(at >> np.uint64(6), return_inverse=True)
            value = np.zeros(len(word), np.uint64)
            np.bitwise_or.at(value, inverse, np.uint64(1) << (at & np.uint64(63)))
            yield pd.DataFrame({"word": word.astype(np.int64), "value": value.view(np.int64)})

    merged = keys.select("a", "b").mapInPandas(run, "word long, value long").groupBy("word").agg(F.bit_or("value").alias("value")).toPandas()
    words = np.zeros(bits // 64, np.uint64)
    words[merged["word"].to_numpy()] = merged["value"].to_numpy().view(np.uint64)
    return Level(bits, hashes, words)


def _passing(spark: SparkSession, levels: list[Level]):
    """How many leading levels say yes, as a function of a key's two hashes."""
    shipped = spark.sparkContext.broadcast(levels)

    @F.pandas_udf("int")
    def depth(a: pd.Series, b: pd.Series) -> pd.Series:
        x, y = a.to_numpy().view(np.uint64), b.to_numpy().view(np.uint64)
        out, alive = np.zeros(len(x), np.int32), np.ones(len(x), bool)
        for number, level in enumerate(shipped.value):
            alive = alive & level.test(x, y, number)
            out += alive
        return pd.Series(out)

    return depth


class Cascade:
    """``member`` is true exactly for the listed keys, for keys of the universe it was built over. One list of levels for each part of the keys, by their first hash."""

    def __init__(self, parts: list[list[Level]]):
        self.parts = parts

    def member(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """From the two hashes of each key. Odd depth: the last level to say yes encodes listed keys."""
        out, part = np.zeros(len(a), bool), a % np.uint64(len(self.parts))
        for p, levels in enumerate(self.parts):
            here = np.flatnonzero(part == p)
            x, y, depth, alive = a[here], b[here], np.zeros(len(here), np.int32), np.ones(len(here), bool)
            for number, level in enumerate(levels):
                alive = alive & level.test(x, y, number)
                depth += alive
            out[here] = depth % 2 == 1
        return out


def build(universe: DataFrame, listed: DataFrame) -> Cascade:
    """A cascade over ``universe`` for ``listed`` (one column ``key`` each; listed keys outside the universe do not matter).

    Null keys are ignored, repeated keys count once; nothing listed, or no
    universe, has no levels and no member. A list that needs more than
    MOST_BITS is split by key hash, each part with levels of its own.
    """
    spark = universe.sparkSession
    listed = listed.where("key is not null").distinct()
    both = universe.where("key is not null").distinct().join(listed.withColumn("listed", F.lit(True)), "key", "left")
    keys = Scratch(spark, "cascade").keep(both.select(*(h.alias(n) for n, h in zip("ab", _hashes(F.col("key")))), F.coalesce("listed", F.lit(False)).alias("listed")), "keys")
    sizes = {r["listed"]: r["n"] for r in keys.groupBy("listed").agg(F.count("*").alias("n")).collect()}
    yes, no = sizes.get(True, 0), sizes.get(False, 0)
    if not yes:
        return Cascade([[]])
    first = min(0.5, max(1e-6, yes / max(no, 1) / math.sqrt(2)))
    # An eighth more room, as hashes don't split evenly.
    parts = max(1, math.ceil(1.125 * -yes * math.log(first) / math.log(2) ** 2 / MOST_BITS))
    return Cascade([_levels(spark, keys if parts == 1 else keys.where(_part(F.col("a"), parts) == p), first) for p in range(parts)])


def _part(a: Column, parts: int) -> Column:
    """The hash as an unsigned number modulo ``parts``."""
    return F.pmod(F.pmod(a, F.lit(parts)) + F.when(a < 0, (1 << 64) % parts).otherwise(0), F.lit(parts))


def _levels(spark: SparkSession, keys: DataFrame, rate: float) -> list[Level]:
    levels: list[Level] = []
    left = keys.where("listed")
    while (level := _level(left, len(levels), rate)) is not None:
        levels.append(level)
        side = len(levels) % 2 == 0
        # The other side's keys that every level so far lets through go into the next level.
        left = keys.where(F.col("listed") == side).where(_passing(spark, levels)("a", "b") == len(levels))
        rate = 0.5
    return levels


def keys_of(host: Column, path: Column, lengths: list[int]) -> Column:
    """All host suffixes with all path beginnings of the given lengths, longest first (host, then path)."""
    labels = F.split(host, r"\.", -1)
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    begins = F.filter(F.array(*(F.when(F.char_length(path) >= n, F.substring(path, 1, n)) for n in sorted(set(lengths), reverse=True))), lambda x: x.isNotNull())
    return F.flatten(F.transform(suffixes, lambda s: F.transform(begins, lambda p: F.concat(s, p))))


def judge(pages: DataFrame, rules: list[tuple[str, str]] | None = None, labels: list[str] | None = None, url_col: str = "url") -> DataFrame:
    """All columns of ``pages``, host, path, rule and verdict.

    Rules go by their whole text; of those that fit, the longest wins (ties:
    the longer host). Without a rule, a url whose host has one of the listed
    labels is blocked, any other allowed. Null urls and urls without ://
    have an empty host and path, no rule, and are allowed; repeated rows stay,
    an empty table gives no rows; columns of the four result names are
    replaced, all others stay whatever their name. Which keys are listed is
    settled by the cascade; its answer is then only looked up among the
    rules, which are shipped once, whatever the corpus.
    """
    spark = pages.sparkSession
    rules = RULES if rules is None else rules
    labels = LABELS if labels is None else labels
    text = [(r.partition("/")[0].lower() + "/" + r.partition("/")[2]) for _, r in rules]
    lengths = [len(r) - r.index("/") for r in text] or [1]
    work = split_url(pages.drop("rule", "verdict"), url_col)
    hosts = work.select("host", F.substring("path", 1, max(lengths)).alias("path")).distinct()
    with_labels = lambda h: F.transform(F.split(h, r"\.", -1), lambda x: F.concat(F.lit("."), x))
    every = lambda host, path: F.concat(keys_of(host, path, lengths), with_labels(host))
    universe = hosts.select(F.explode(every(F.col("host"), F.col("path"))).alias("key"))
    listed = spark.createDataFrame([(x,) for x in [*text, *("." + x for x in labels)]], "key string")
    shipped = spark.sparkContext.broadcast((build(universe, listed), dict(zip(text, (v for v, _ in rules)))))

    @F.pandas_udf("rule string, verdict string")
    def judged(keys: pd.Series, a: pd.Series, b: pd.Series) -> pd.DataFrame:
        cascade, verdict_of = shipped.value
        owner = np.repeat(np.arange(len(keys)), keys.map(len).to_numpy(np.int64))
        flat = [k for ks in keys for k in ks]
        x, y = (np.concatenate([np.zeros(0, np.int64), *(np.asarray(v, np.int64) for v in s)]).view(np.uint64) for s in (a, b))
        rule, verdict = [None] * len(keys), ["allow"] * len(keys)
        best = [(-1, -1)] * len(keys)
        for i in np.flatnonzero(cascade.member(x, y)).tolist():
            row, key = owner[i], flat[i]
            if key.startswith("."):
                if rule[row] is None:
                    verdict[row] = "block"
            elif (rank := (len(key), key.index("/"))) > best[row]:
                best[row], rule[row], verdict[row] = rank, key, verdict_of[key]
        return pd.DataFrame({"rule": rule, "verdict": verdict}, dtype=object)

    work = work.select(F.struct(*(F.col(f"`{c}`") for c in work.columns)).alias("_row"), every(F.col("host"), F.col("path")).alias("_all"))
    found = judged("_all", F.transform("_all", lambda k: F.xxhash64(k)), F.transform("_all", lambda k: F.xxhash64(k, F.lit(1))))
    return work.select("_row", found.alias("_found")).select("_row.*", "_found.rule", "_found.verdict")
