"""Distances of tag sequences: size ratio, fingerprint, alignment.

Size ratio and fingerprint distance are plain expressions and bound the
structural distance from below. The structural one needs an alignment score;
with match 1 and nothing else this is the longest common subsequence, which
an Arrow batch function computes with whole rows of the matrix packed in one
integer. ``fold_score`` is the same in built-in expressions, for reference.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType


def d_size(na: Column, nb: Column) -> Column:
    """1 - smaller / larger; two empty pages are equal."""
    return F.when(F.greatest(na, nb) == 0, 0.0).otherwise(1 - F.least(na, nb) / F.greatest(na, nb))


def shared_bins(fa: Column, fb: Column) -> Column:
    return F.aggregate(F.zip_with(fa, fb, lambda x, y: F.least(x, y)), F.lit(0), lambda s, x: s + x)


def d_fingerprint(fa: Column, fb: Column, na: Column, nb: Column) -> Column:
    """1 - sum of binwise minima / larger size."""
    return F.when(F.greatest(na, nb) == 0, 0.0).otherwise(1 - shared_bins(fa, fb) / F.greatest(na, nb))


def d_struct(score: Column, na: Column, nb: Column) -> Column:
    """1 - alignment score / larger size."""
    return F.when(F.greatest(na, nb) == 0, 0.0).otherwise(1 - score / F.greatest(na, nb))


#: Tags between two looks at whether an alignment can still reach what is asked.
ABANDON = 32


def masks(tags: Sequence) -> dict:
    """For each tag: the places where it stands, as bits."""
    out: dict = {}
    for i, t in enumerate(tags):
        out[t] = out.get(t, 0) | 1 << i
    return out


def score_with(mask: dict, n: int, other: Sequence, least: int = 0) -> int:
    """Longest common subsequence of the sequence behind ``mask`` (of n tags) and another.

    ``least``: give up, with -1, once what is matched and all that is left to match stay below it; looked at every ABANDON tags.
    """
    full = (1 << n) - 1
    row = full
    for at, t in enumerate(other):
        if least and not at % ABANDON and n - row.bit_count() + len(other) - at < least:
            return -1
        hit = row & mask.get(t, 0)
        row = (row + hit | row - hit) & full
    return n - row.bit_count()


#: Bits of a matrix row that one unsigned number holds beside its carry.
WORD = 63
#: Pairs whose rows advance together, and table entries of places (63 tags by kind of tag and sequence) at most.
TOGETHER, PLACES = 1 << 13, 1 << 20


def scores_between(a: np.ndarray, na: np.ndarray, b: np.ndarray, nb: np.ndarray, kinds: int) -> np.ndarray:
    """``score_with`` of all sequences on the left with all on the right: a matrix.

    A side is its tags as numbers below ``kinds``, end to end, and the sizes
    of its sequences. Many pairs advance by a tag at a time, those of like
    sizes together.
    """
    out = np.zeros((len(na), len(nb)), np.int32)
    left, right = np.argsort(-na, kind="stable"), np.argsort(-nb, kind="stable")
    starts_a, starts_b = np.cumsum(na) - na, np.cumsum(nb) - nb
    full, shift = np.uint64((1 << WORD) - 1), np.uint64(WORD)
    at = 0
    while at < len(left):
        limbs = max(1, -(-int(na[left[at]]) // WORD))
        rows = left[at : at + max(1, min(64, PLACES // (limbs * kinds)))]
        at += len(rows)
        size = na[rows]
        place = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        tag = a[np.repeat(starts_a[rows], size) + place].astype(np.int64)
        places = np.zeros((limbs, kinds, len(rows)), np.uint64)
        cell = ((place // WORD) * kinds + tag) * len(rows) + np.repeat(np.arange(len(rows)), size)
        np.bitwise_or.at(places.reshape(-1), cell, np.uint64(1) << (place % WORD).astype(np.uint64))
        wide = max(1, TOGETHER // len(rows))
        for start in range(0, len(right), wide):
            cols = right[start : start + wide]
            n = nb[cols]
            most = int(n[0])
            spelt = np.zeros((most, len(cols)), np.int64)
            place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            spelt[place, np.repeat(np.arange(len(cols)), n)] = b[np.repeat(starts_b[cols], n) + place]
            row = np.full((limbs, len(cols), len(rows)), full)
            work = np.empty((3, len(cols), len(rows)), np.uint64)
            # Right sides fall in size: those with a tag at a place come first.
            open_ = np.searchsorted(-n, -np.arange(most), "left").tolist()
            k = -1
            for j in range(most):
                if open_[j] != k:
                    k = open_[j]
                    v, (hit, rest, carry) = [x[:k] for x in row], (x[:k] for x in work)
                tags = spelt[j, :k]
                for limb, x in enumerate(v):
                    np.take(places[limb], tags, axis=0, out=hit, mode="clip")
                    np.bitwise_and(x, hit, out=hit)
                    np.bitwise_xor(x, hit, out=rest)
                    np.add(x, hit, out=x)
                    if limb:
                        np.add(x, carry, out=x)
                    if limb < limbs - 1:
                        np.right_shift(x, shift, out=carry)
                        np.bitwise_or(x, rest, out=x)
                        np.bitwise_and(x, full, out=x)
                    else:
                        np.bitwise_or(x, rest, out=x)
            out[np.ix_(rows, cols)] = (WORD * limbs - np.bitwise_count(row & full).sum(axis=0, dtype=np.int32)).T
    return out


def rounded(score: np.ndarray, most: np.ndarray) -> np.ndarray:
    """``d_struct`` to six places, as SQL rounds it, from scores and larger sizes."""
    most = most.astype(np.int64)
    twice = (np.maximum(most, 1) - score - (most == 0)) * 2_000_000
    whole = (twice + np.maximum(most, 1)) // (2 * np.maximum(most, 1))
    out = whole / 1e6
    # In the middle of two values what counts is the number that 1 - score / size comes out as.
    for i in np.flatnonzero((twice + most == 2 * most * whole) & (most > 0)):
        out[i] = float(Decimal(repr(float(1 - int(score[i]) / int(most[i])))).quantize(Decimal("0.000001"), ROUND_HALF_UP))
    return out


def score_general(a: Sequence, b: Sequence, match: float = 1, mismatch: float = 0, gap: float = 0, cutoff: float | None = None) -> float:
    """Global alignment under any scores, one matrix row at a time.

    ``cutoff``: give up, with minus infinity, once no completion can reach it
    (counted with one match per tag left of the shorter rest).
    """
    row = np.arange(len(b) + 1) * float(gap)
    where: dict = {}
    for j, y in enumerate(b):
        where.setdefault(y, []).append(j)
    steps = np.arange(1, len(b) + 1) * float(gap)
    for i, x in enumerate(a):
        pair = row[:-1] + mismatch
        if x in where:
            at = where[x]
            pair[at] = row[:-1][at] + match
        best = np.maximum(pair, row[1:] + gap)
        start = row[0] + gap
        # The gap along the row: a running maximum once its slope is taken out.
        row = np.concatenate([[start], np.maximum(np.maximum.accumulate(best - steps), start) + steps])
        if cutoff is not None:
            rest = np.minimum(len(a) - i - 1, len(b) - np.arange(len(b) + 1))
            if (row + rest * match).max() < cutoff:
                return float("-inf")
    return float(row[-1])


@F.pandas_udf(IntegerType())
def align_score(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
    """Alignment score of two tag arrays; null where either is null. Masks are kept while the left side repeats."""
    for left, right in batches:
        out, last, mask = [], None, {}
        for a, b in zip(left, right):
            if a is None or b is None:
                out.append(None)
                continue
            key = tuple(a)
            if key != last:
                last, mask = key, masks(key)
            out.append(score_with(mask, len(key), b))
        yield pd.Series(out, dtype="Int32")


#: Matrix cells that a batch of general alignments holds at once.
CELLS = 1 << 18


def scores_general(left: Sequence, right: Sequence, match: float = 1, mismatch: float = 0, gap: float = 0) -> np.ndarray:
    """``score_general`` of many pairs: one matrix row of all of them at a time, pairs of like sizes together."""
    out = np.zeros(len(left))
    order = sorted(range(len(left)), key=lambda p: (-len(left[p]), -len(right[p])))
    code: dict = {}
    known: dict = {}

    def codes(x: Sequence) -> np.ndarray:
        key = tuple(x)
        if key not in known:
            known[key] = np.array([code.setdefault(t, len(code)) for t in key], np.int32)
        return known[key]

    at = 0
    while at < len(order):
        # As many pairs as fit with the longest right side among them.
        to, wide = at, 0
        while to < len(order) and (to == at or (to - at + 1) * (max(wide, len(right[order[to]])) + 1) <= CELLS):
            wide = max(wide, len(right[order[to]]))
            to += 1
        rows = order[at:to]
        na, nb = (np.array([len(side[p]) for p in rows]) for side in (left, right))
        a, b = np.full((len(rows), na.max()), -1, np.int32), np.full((len(rows), wide), -2, np.int32)
        for p, q in enumerate(rows):
            a[p, : na[p]], b[p, : nb[p]] = codes(left[q]), codes(right[q])
        row = np.tile(np.arange(wide + 1) * float(gap), (len(rows), 1))
        steps = np.arange(1, wide + 1) * float(gap)
        for i in range(int(na.max())):
            n = int(np.searchsorted(-na, -i, "left"))  # left sides fall in size: those with a tag at place i
            old = row[:n]
            pair = old[:, :-1] + np.where(b[:n] == a[:n, i, None], float(match), float(mismatch))
            best = np.maximum(pair, old[:, 1:] + gap)
            start = old[:, :1] + gap
            row[:n, 1:] = np.maximum(np.maximum.accumulate(best - steps, axis=1), start) + steps
            row[:n, :1] = start
        out[rows] = row[np.arange(len(rows)), nb]
        at = to
    return out


def align_score_general(a: Column, b: Column, match: float = 1, mismatch: float = 0, gap: float = 0, cutoff: float | None = None) -> Column:
    @F.pandas_udf("double")
    def run(left: pd.Series, right: pd.Series) -> pd.Series:
        if cutoff is None:
            return pd.Series(scores_general(list(left), list(right), match, mismatch, gap))
        return pd.Series([score_general(list(x), list(y), match, mismatch, gap, cutoff) for x, y in zip(left, right)])

    return run(a, b)


#: Bits of a matrix row that one number holds, so that a sum with its carry stays below 2 to the 63.
LIMB = 62


def fold_masks(a: Column) -> Column:
    """For each tag of a page: the places where it stands, as bits, LIMB to a number; by built-in expressions."""
    limbs = F.when(F.size(a) == 0, F.array().cast("array<int>")).otherwise(F.sequence(F.lit(0), F.floor((F.size(a) - 1) / LIMB).cast("int")))

    def places(t: Column, part: Column) -> Column:
        start = F.struct(F.lit(1).cast("long").alias("bit"), F.lit(0).cast("long").alias("m"))
        step = lambda s, x: F.struct((s["bit"] * 2).alias("bit"), (s["m"] + F.when(x == t, s["bit"]).otherwise(F.lit(0).cast("long"))).alias("m"))
        return F.aggregate(part, start, step, lambda s: s["m"])

    parts = F.transform(limbs, lambda k: F.slice(a, k * LIMB + 1, F.lit(LIMB)))
    tags = F.array_distinct(a)
    known = lambda cut: F.transform(tags, lambda t: F.transform(cut, lambda part: places(t, part)))
    return F.map_from_arrays(tags, F.element_at(F.transform(F.array(parts), known), 1))


def fold_score(a: Column, b: Column, places: Column | None = None) -> Column:
    """The alignment score in built-in expressions: a fold over one page, inside it a sum with carry over the packed matrix row of the other.

    ``places``: ``fold_masks`` of a, where they are at hand.
    """
    full = F.lit((1 << LIMB) - 1)
    limbs = F.when(F.size(a) == 0, F.array().cast("array<int>")).otherwise(F.sequence(F.lit(0), F.floor((F.size(a) - 1) / LIMB).cast("int")))
    zero = F.transform(limbs, lambda _: full)
    start = F.struct(F.array().cast("array<bigint>").alias("out"), F.lit(0).cast("long").alias("carry"))

    def row(old: Column, hits: Column) -> Column:
        def limb(s: Column, x: Column) -> Column:
            total = x["v"] + x["v"].bitwiseAND(x["m"]) + s["carry"]
            return F.struct(F.concat(s["out"], F.array(total.bitwiseAND(full).bitwiseOR(x["v"].bitwiseAND(F.bitwise_not(x["m"]))))).alias("out"), F.shiftright(total, LIMB).alias("carry"))

        return F.aggregate(F.zip_with(old, hits, lambda v, m: F.struct(v.alias("v"), m.alias("m"))), start, limb, lambda s: s["out"])

    def score(known: Column) -> Column:
        last = F.aggregate(b, zero, lambda old, y: F.when(F.map_contains_key(known, y), row(old, F.element_at(known, y))).otherwise(old))
        return F.aggregate(last, F.lit(0), lambda s, v: s + LIMB - F.bit_count(v))

    return F.element_at(F.transform(F.array(fold_masks(a) if places is None else places), score), 1)


def common_start(a: Column, b: Column) -> Column:
    """Entries that two arrays begin with alike, by built-in expressions: halving steps, each of which compares what the ones before have not."""
    most = F.least(F.size(a), F.size(b))
    steps = F.transform(F.sequence(F.length(F.bin(most)) - 1, F.lit(0)), lambda k: F.pow(F.lit(2), k).cast("int"))
    return F.aggregate(steps, F.lit(0), lambda s, x: F.when((s + x <= most) & (F.slice(a, s + 1, x) == F.slice(b, s + 1, x)), s + x).otherwise(s))


def register(spark: SparkSession) -> None:
    """SQL name struct_distance(a, b) over tag arrays."""

    @F.pandas_udf("double")
    def struct_distance(left: pd.Series, right: pd.Series) -> pd.Series:
        out = []
        for a, b in zip(left, right):
            n = max(len(a), len(b))
            out.append(1 - score_with(masks(a), len(a), b) / n if n else 0.0)
        return pd.Series(out)

    spark.udf.register("struct_distance", struct_distance)


def euclidean(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y).cast("double") * (x - y)), F.lit(0.0), lambda s, x: s + x))


def angular(a: Column, b: Column) -> Column:
    """Angle of two vectors over pi."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, v: s + v)
    cosine = dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
    return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), cosine))) / F.lit(np.pi)
