"""Furthest-first k-center, plain and pruned, inside a group or in distributed rounds.

``furthest_first_local`` works on one provider's pages in memory. Each
cluster is a list sorted by distance, so its head is its radius; the pruned
form scans from the far end and stops at the first member within half the
gap between old and new centre. On
capped distances that rule is not safe; ``prune="sound"`` also asks that the
member's distance is at most delta, where it is exact and the gap a lower
bound, so that the result equals the plain form. Ties: lowest id becomes
centre, a page moves only for a strictly smaller distance.

Providers beyond ``max_group_rows`` go through ``rounds``: each round is one
map over the state, with the same bound as a predicate in place of a scan,
and one partial aggregation for the farthest page of every provider.
"""

from __future__ import annotations

import itertools
import time
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagkin.functions.distance import masks, score_with
from tagkin.functions.tokens import dedupe
from tagkin.plans.cascade import DELTA

MAX_GROUP_ROWS = 50_000
TIERS = "RFD"
MEMBERS = "provider string, cluster int, center_id long, page_id long, dist double, tier string"
COUNTERS = "provider string, tier string, logical_calls long, executed_calls long, cells long, skipped long, elapsed_ms long"


class Pages:
    """Distances between pages of one group, with counts of the calls by last tier."""

    def __init__(self, tok: list, n: np.ndarray, bins: list, kind: str = "D", delta: float = DELTA, weight: np.ndarray | None = None):
        self.tok, self.n, self.kind, self.delta = tok, np.asarray(n), kind, delta
        self.bins = np.stack([np.asarray(b) for b in bins]) if len(bins) else np.zeros((0, 11), int)
        self.weight = np.ones(len(tok), np.int64) if weight is None else weight
        self._masks: dict[int, dict] = {}
        self.calls = {t: [0, 0, 0] for t in TIERS}

    def __call__(self, i: int, center: int) -> tuple[float, str]:
        """Distance of page i to a centre, and the tier that gave it."""
        v, t = self.many(np.array([i]), center)
        return float(v[0]), TIERS[t[0]]

    def many(self, ids: np.ndarray, center: int, now: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Distances of pages to a centre and their tiers (numbers in TIERS): size ratios and fingerprints of all at once, alignments one by one.

        ``now``: distances that only smaller ones would replace. Pages whose
        bounds, or whose alignment half-way, rule that out get infinity.
        """
        a, b = self.n[ids].astype(np.int64), int(self.n[center])
        most = np.maximum(a, b)
        some = np.maximum(most, 1)
        value, tier = np.full(len(ids), np.inf), np.full(len(ids), 2)
        open_ = np.ones(len(ids), bool)

        def settle(bound: np.ndarray, number: int, letter: str) -> None:
            here = open_ & ((most == 0) | (self.kind == letter) | ((self.kind == "capped") & (bound > self.delta)))
            value[here], tier[here] = bound[here], number
            open_[here] = False
            if now is not None:
                open_[bound >= now] = False

        r = np.where(most > 0, 1 - np.minimum(a, b) / some, 0.0)
        if self.kind in ("R", "capped") or now is not None or not most.all():
            settle(r, 0, "R")
        if self.kind in ("F", "capped") or now is not None:
            at = np.flatnonzero(open_)
            f = np.zeros(len(ids))
            f[at] = 1 - np.minimum(self.bins[ids[at]], self.bins[center]).sum(1) / some[at]
            settle(f, 1, "F")
        at = np.flatnonzero(open_)
        if len(at):
            if center not in self._masks:
                self._masks[center] = masks(self.tok[center])
            mask = self._masks[center]
            for j in at.tolist():
                # A distance below ``now`` needs more matches than (1 - now) times the larger size.
                least = 0 if now is None or not np.isfinite(now[j]) else int(np.floor((1 - now[j]) * most[j] - 1e-9))
                score = score_with(mask, b, self.tok[ids[j]], least)
                value[j] = 1 - score / most[j] if score >= 0 else np.inf
        if now is None:
            for number, letter in enumerate(TIERS):
                here = tier == number
                c, done = self.calls[letter], int(here.sum())
                c[0] += int(self.weight[ids[here]].sum())
                c[1] += done
                c[2] += int((a[here] * b).sum()) if letter == "D" else 0
        return value, tier


class Vectors:
    """Euclidean or angular distances, to run the clustering in another metric space."""

    def __init__(self, x: np.ndarray, metric: str = "euclidean"):
        self.x, self.metric = x, metric
        self.length = np.sqrt((x * x).sum(1))

    def many(self, ids: np.ndarray, center: int, now: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        if self.metric == "euclidean":
            return np.sqrt(((self.x[ids] - self.x[center]) ** 2).sum(1)), np.full(len(ids), 2)
        cosine = self.x[ids] @ self.x[center] / (self.length[ids] * self.length[center])
        return np.arccos(np.clip(cosine, -1, 1)) / np.pi, np.full(len(ids), 2)


class Clusters:
    def __init__(self, owner: np.ndarray, dist: np.ndarray, tier: list[str], centers: list[int], radii: list[float], skipped: int, nested: list[tuple[np.ndarray, np.ndarray]]):
        self.owner, self.dist, self.tier, self.centers, self.radii, self.skipped, self.nested = owner, dist, tier, centers, radii, skipped, nested
        self.weight: np.ndarray | None = None  # pages that an item stands for


def furthest_first_local(n: int, k: int, dist, prune: str | None = None, delta: float = float("inf"), closer: bool = False, nested: tuple[int, ...] = ()) -> Clusters:
    """Clusters of items 0..n-1 (in id order). ``radii``: largest distance after each centre. Ends early at radius 0.

    Every cluster is a list of its members by falling distance, lowest id
    first among equals: its head is its radius, and a scan for a new centre
    runs from the head to the first member that the bound excludes. ``dist``:
    an object with ``many`` or a function of two items. ``closer``: distances
    that cannot replace the present one need not be worked out. ``nested``:
    numbers of centres after which (owner, dist) is noted; with fewer centres
    the last state counts.
    """
    if not n or k < 1:
        return Clusters(np.zeros(0, int), np.zeros(0), [], [], [], 0, [])
    many = getattr(dist, "many", None) or _one_by_one(dist)
    owner, centers, skipped, notes = np.zeros(n, int), [0], 0, {}
    d, tier = np.zeros(n), np.full(n, 2)
    d[1:], tier[1:] = many(np.arange(1, n), 0)
    falling = lambda ids: ids[np.lexsort((ids, -d[ids]))]
    lists = [falling(np.arange(n))]
    radii = [float(d[lists[0][0]])]
    while True:
        if len(centers) in nested:
            notes[len(centers)] = (owner.copy(), d.copy())
        if len(centers) >= min(k, n) or radii[-1] <= 0:
            break
        new = min((int(x[0]) for x in lists), key=lambda i: (-d[i], i))
        number, joined = len(centers), [np.array([new])]
        gaps = [float(many(np.array([c]), new)[0][0]) for c in centers] if prune else []
        for c, center in enumerate(centers):
            rows = lists[c]
            if prune:
                stop = gaps[c] / 2 if prune == "paper" else min(gaps[c] / 2, delta)
                to = int(np.searchsorted(-d[rows], -stop, "left"))
            else:
                to = len(rows)
            far = rows[:to]
            skipped += len(rows) - to - int((rows[to:] == center).any()) - int((rows[to:] == new).any())
            keep = (far == new) | (far == center)
            scan = far[~keep]
            v, t = many(scan, new, d[scan]) if closer else many(scan, new)
            moved = v < d[scan]
            if moved.any() or (far == new).any():
                stay = (keep & (far != new)) | np.isin(far, scan[~moved])
                lists[c] = np.concatenate([far[stay], rows[to:]])
            moves = scan[moved]
            d[moves], tier[moves], owner[moves] = v[moved], t[moved], number
            joined.append(moves)
        for c in range(len(centers)):
            if (at := np.flatnonzero(lists[c] == new)).size:
                lists[c] = np.delete(lists[c], at)
        d[new], tier[new], owner[new] = 0.0, 2, number
        lists.append(falling(np.concatenate(joined)))
        centers.append(new)
        radii.append(max(float(d[x[0]]) for x in lists))
    last = (owner, d)
    return Clusters(owner, d, [TIERS[t] for t in tier], centers, radii, skipped, [notes.get(x, last) for x in nested])


def _one_by_one(dist: Callable[[int, int], tuple[float, str]]):
    def many(ids: np.ndarray, center: int, now: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        got = [dist(i, center) for i in ids.tolist()]
        return np.array([x[0] for x in got], float), np.array([TIERS.index(x[1]) for x in got], int)

    return many


def _local(frame: pd.DataFrame, k: int, kind: str, prune: str | None, delta: float, collapse: bool, closer: bool = False, nested: tuple[int, ...] = ()) -> tuple[pd.DataFrame, pd.DataFrame, Clusters]:
    """Members and counters of one provider; equal skeletons are clustered once, with their multiplicity."""
    frame = frame.sort_values("page_id", kind="stable").reset_index(drop=True)
    tok = [tuple(t) for t in frame["tok"]]
    slot: dict = {}
    back = np.array([slot.setdefault(t if collapse else i, len(slot)) for i, t in enumerate(tok)])
    first = np.full(len(slot), -1)
    first[back[::-1]] = np.arange(len(tok))[::-1]
    pages = Pages([tok[i] for i in first], frame["n"].to_numpy()[first], [np.asarray(frame["bins"].iloc[i]) for i in first], kind, delta, np.bincount(back, minlength=len(slot)))
    began = time.perf_counter()
    got = furthest_first_local(len(first), k, pages, prune, delta if kind == "capped" else float("inf"), closer, nested)
    took = round(1000 * (time.perf_counter() - began))
    ids = frame["page_id"].to_numpy()
    provider = frame["provider"].iloc[0]
    members = pd.DataFrame({"provider": provider, "cluster": got.owner[back], "center_id": ids[first][np.array(got.centers)][got.owner[back]], "page_id": ids, "dist": got.dist[back], "tier": [got.tier[b] for b in back]})
    counters = pd.DataFrame([(provider, t, *c, *((got.skipped, took) if t == "D" else (0, 0))) for t, c in pages.calls.items()], columns=[x.split()[0] for x in COUNTERS.split(", ")])
    got.weight = np.bincount(back, minlength=len(first))
    return members, counters, got


def furthest_first(store: DataFrame, k: int, dist: str = "D", prune: str | None = None, delta: float = DELTA, collapse: bool = True, max_group_rows: int = MAX_GROUP_ROWS, counters: bool = False) -> DataFrame:
    """Members of every provider's clusters, or with ``counters`` the calls by tier (pages skipped and time taken stand with D).

    ``dist``: D, F, R or capped; ``prune``: None, "paper" or "sound". Providers
    beyond ``max_group_rows`` are clustered in distributed rounds, which count
    the same calls; their time is that of all tasks added up.
    """
    sizes = store.groupBy("provider").agg(F.count("*").alias("c")).where(F.col("c") > max_group_rows).select("provider")
    giants = not sizes.isEmpty()
    small = store.join(sizes, "provider", "left_anti") if giants else store
    small = small.select("provider", "page_id", "tok", "n", "bins")
    large = store.join(sizes, "provider", "left_semi") if giants else None
    if counters:
        out = small.groupBy("provider").applyInPandas(lambda f: _local(f, k, dist, prune, delta, collapse)[1], COUNTERS)
        return out.unionByName(rounds(dedupe(large) if collapse else large, k, dist, prune, delta, counters=True)) if giants else out
    out = small.groupBy("provider").applyInPandas(lambda f: _local(f, k, dist, prune, delta, collapse, closer=True)[0], MEMBERS)
    return out.unionByName(rounds(large, k, dist, prune, delta)) if giants else out


def furthest_first_pruned(store: DataFrame, k: int, dist: str = "D", prune: str = "paper", delta: float = DELTA, **more) -> DataFrame:
    return furthest_first(store, k, dist, prune, delta, **more)


def centers(store: DataFrame, k: int, dist: str = "D", prune: str | None = None, delta: float = DELTA) -> DataFrame:
    """(provider, rank, center_id, radius): each centre and the radius of the clustering that ends with it."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        got = _local(frame, k, dist, prune, delta, True, closer=True)
        ids = got[0].sort_values("page_id")
        by = ids.drop_duplicates("cluster").set_index("cluster")["center_id"]
        return pd.DataFrame({"provider": frame["provider"].iloc[0], "rank": range(len(got[2].centers)), "center_id": [by[c] for c in range(len(got[2].centers))], "radius": got[2].radii})

    return store.select("provider", "page_id", "tok", "n", "bins").groupBy("provider").applyInPandas(run, "provider string, rank int, center_id long, radius double")


def rounds(store: DataFrame, k: int, dist: str = "D", prune: str | None = None, delta: float = DELTA, counters: bool = False) -> DataFrame:
    """The same clustering for providers of any size: one pass over the state and one argmax per centre, all providers at once.

    The state is written between rounds, so that lost executors cost one
    round at most; the driver sees one row per provider and round, and
    broadcasts those. Every page carries its own calls so far, so that tasks
    run twice count once; ``counters`` sums them. A column ``weight`` of
    ``store`` says how many pages a row stands for.
    """
    from tagkin.plans.state import Written

    spark = store.sparkSession
    kept = Written(spark, "rounds")
    counted = ["called_r", "called_f", "called_d", "cells", "skipped"]
    fields = "provider string, page_id long, tok array<string>, n int, bins array<int>, weight long, cluster int, center_id long, dist double, tier string, " + ", ".join(f"{c} long" for c in counted) + ", spent_ms double"
    weight = F.col("weight") if "weight" in store.columns else F.lit(1)
    state = store.select("provider", "page_id", "tok", "n", "bins", weight.cast("long").alias("weight")).withColumns({"cluster": F.lit(-1), "center_id": F.lit(-1).cast("long"), "dist": F.lit(float("inf")), "tier": F.lit("D"), **{c: F.lit(0).cast("long") for c in counted}, "spent_ms": F.lit(0.0)})
    chosen: dict[str, list] = {}
    between: dict[str, dict] = {}  # calls from one centre to another, by provider and tier
    for r in range(k):
        if r == 0:
            heads = state.groupBy("provider").agg(F.min_by(F.struct("page_id", "tok", "n", "bins", "weight"), "page_id").alias("h"))
        else:
            heads = state.groupBy("provider").agg(F.max_by(F.struct("page_id", "tok", "n", "bins", "weight"), F.struct("dist", -F.col("page_id"))).alias("h"), F.max("dist").alias("most")).where("most > 0")
        new = {row["provider"]: row["h"] for row in heads.collect()}
        if not new:
            break
        gaps: dict[str, list[float]] = {}
        for p, h in new.items():
            old = chosen.setdefault(p, [])
            pages = Pages([tuple(x["tok"]) for x in [*old, h]], np.array([x["n"] for x in [*old, h]]), [np.asarray(x["bins"]) for x in [*old, h]], dist, delta, np.array([x["weight"] for x in [*old, h]]))
            began = time.perf_counter()
            gaps[p] = [pages(i, len(old))[0] for i in range(len(old))] if prune else []
            total = between.setdefault(p, {"ms": 0.0, **{t: [0, 0, 0] for t in "RFD"}})
            total["ms"] += 1000 * (time.perf_counter() - began)
            for t, c in pages.calls.items():
                total[t] = [x + y for x, y in zip(total[t], c)]
            old.append(h)
        shipped = spark.sparkContext.broadcast({p: (len(chosen[p]) - 1, h["page_id"], tuple(h["tok"]), h["n"], np.asarray(h["bins"]), gaps[p]) for p, h in new.items()})

        def move(frames: Iterator[pd.DataFrame], shipped=shipped) -> Iterator[pd.DataFrame]:
            for f in frames:
                cluster, center, far, tier = f["cluster"].to_numpy().copy(), f["center_id"].to_numpy().copy(), f["dist"].to_numpy().copy(), f["tier"].to_numpy().copy()
                count, spent, ids = {c: f[c].to_numpy().copy() for c in counted}, f["spent_ms"].to_numpy().copy(), f["page_id"].to_numpy()
                for p, at in f.groupby("provider").indices.items():
                    if p not in shipped.value:
                        continue
                    number, page, tok, n, bins, gap = shipped.value[p]
                    began, spot = time.perf_counter(), at[0]
                    own = at[ids[at] == page]
                    # Centres are neither called nor skipped.
                    at = at[(ids[at] != page) & (ids[at] != center[at])]
                    if prune and number:
                        half = np.array(gap)[cluster[at]] / 2
                        reached = far[at] > (half if prune == "paper" or dist != "capped" else np.minimum(half, delta))
                        count["skipped"][at[~reached]] += 1
                        at = at[reached]
                    cluster[own], center[own], far[own], tier[own] = number, page, 0.0, "D"
                    if not counters:
                        at = at[far[at] > 0]
                    if len(at):
                        pages = Pages([tok, *(tuple(f["tok"].iloc[i]) for i in at)], np.array([n, *f["n"].to_numpy()[at]]), [bins, *(np.asarray(f["bins"].iloc[i]) for i in at)], dist, delta)
                        v, t = pages.many(np.arange(1, len(at) + 1), 0, None if counters else far[at])
                        for x, letter in enumerate(TIERS):
                            count[f"called_{letter.lower()}"][at[t == x]] += 1
                        count["cells"][at] += np.where(t == 2, pages.n[1:].astype(np.int64) * int(n), 0)
                        moved = at[v < far[at]]
                        nearer = v < far[at]
                        cluster[moved], center[moved], far[moved], tier[moved] = number, page, v[nearer], np.array(list(TIERS), object)[t[nearer]]
                    spent[spot] += 1000 * (time.perf_counter() - began)
                yield f.assign(cluster=cluster, center_id=center, dist=far, tier=tier, **count, spent_ms=spent)

        state = kept.keep(state.mapInPandas(move, fields))
    if not counters:
        return state.select("provider", "cluster", "center_id", "page_id", "dist", "tier")
    calls = state.groupBy("provider").agg(*(F.sum(c).alias(c) for c in counted), *(F.sum(F.col(f"called_{t}") * F.col("weight")).alias(f"weighted_{t}") for t in "rfd"), F.sum("spent_ms").alias("spent_ms"))
    by_tier = F.explode(F.array(*(F.struct(F.lit(t).alias("tier"), F.col(f"weighted_{t.lower()}").alias("logical_calls"), F.col(f"called_{t.lower()}").alias("executed_calls"), *((F.col(c) if t == "D" else F.lit(0).cast(kind)).alias(c) for c, kind in (("cells", "long"), ("skipped", "long"), ("spent_ms", "double")))) for t in "RFD")))
    gap = spark.createDataFrame([(p, t, *x[t], 0, x["ms"] if t == "D" else 0.0) for p, x in between.items() for t in "RFD"], "provider string, tier string, logical_calls long, executed_calls long, cells long, skipped long, spent_ms double")
    total = calls.select("provider", by_tier.alias("x")).select("provider", "x.*").unionByName(gap).groupBy("provider", "tier")
    return total.agg(*(F.sum(c).alias(c) for c in ("logical_calls", "executed_calls", "cells", "skipped")), F.round(F.sum("spent_ms")).cast("long").alias("elapsed_ms"))


def coreset(store: DataFrame, k: int, dist: str = "D", delta: float = DELTA, parts: int | None = None) -> DataFrame:
    """Members by composed k-center: centres of each slice of a provider, then centres of those, then nearest centre. 4-approximate."""
    spark = store.sparkSession
    n = parts or max(2, int(spark.conf.get("spark.sql.shuffle.partitions")) // 2)
    base = store.select("provider", "page_id", "tok", "n", "bins").withColumn("slice", F.pmod(F.xxhash64("page_id"), F.lit(n)))

    def pick(frame: pd.DataFrame) -> pd.DataFrame:
        got = _local(frame, k, dist, None, delta, True, closer=True)[0]
        return frame[frame["page_id"].isin(set(got["center_id"]))][["provider", "page_id", "tok", "n", "bins"]]

    fields = "provider string, page_id long, tok array<string>, n int, bins array<int>"
    first = base.groupBy("provider", "slice").applyInPandas(pick, fields)
    second = first.groupBy("provider").applyInPandas(pick, fields)

    def nearest(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        columns = [x.split()[0] for x in MEMBERS.split(", ")]
        if left.empty or right.empty:
            return pd.DataFrame(columns=columns)
        right = right.sort_values("page_id")
        tok = [tuple(t) for t in right["tok"]] + [tuple(t) for t in left["tok"]]
        pages = Pages(tok, np.concatenate([right["n"], left["n"]]), [np.asarray(b) for b in [*right["bins"], *left["bins"]]], dist, delta)
        m = len(right)
        rows = []
        for i, page in enumerate(left["page_id"]):
            (v, t), c = min(((pages(m + i, c), c) for c in range(m)), key=lambda x: (x[0][0], x[1]))
            rows.append((left["provider"].iloc[0], c, right["page_id"].iloc[c], page, v, t))
        return pd.DataFrame(rows, columns=columns)

    return base.groupBy("provider", "slice").cogroup(second.crossJoin(spark.range(n).select(F.col("id").alias("slice"))).groupBy("provider", "slice")).applyInPandas(nearest, MEMBERS)


def vectors(table: DataFrame, k: int, id_col: str = "vec_id", vector: str = "embedding", label: str = "label", metric: str = "euclidean", prune: bool = False) -> DataFrame:
    """(id, cluster, center_id, dist, label, calls) of vectors under the Euclidean or angular distance, by distributed rounds in built-in expressions.

    A round is one map and one partial aggregation for the farthest vector,
    the only row that the driver sees; the state (id, cluster, dist) is
    written every few rounds, the vectors stay where they are. ``prune``:
    vectors within half the gap between their centre and the new one are not
    measured. ``calls``: distances measured for the vector.
    """
    from tagkin.functions import distance as D
    from tagkin.plans.state import Written

    kept = Written(table.sparkSession, "vectors")
    measure = {"euclidean": D.euclidean, "angular": D.angular}[metric]
    state = table.select(F.col(id_col).alias("id"), F.col(vector).alias("x"), F.col(label).alias("label")).withColumns({"cluster": F.lit(-1), "center_id": F.lit(None).cast("long"), "dist": F.lit(float("inf")), "calls": F.lit(0)})
    heads: list[np.ndarray] = []
    for number in range(k):
        order = F.struct(F.col("dist"), -F.col("id"))
        head = state.agg(F.max_by(F.struct("id", "x"), order).alias("h"), F.max("dist").alias("most")).first()
        if head["h"] is None or head["most"] <= 0:
            break
        at = np.array(head["h"]["x"], float)
        center = F.array(*(F.lit(float(v)) for v in at))
        asked = F.lit(True)
        if prune and heads:
            # A hair below half the gap, so that rounding never rules a vector out.
            gaps = Vectors(np.stack([*heads, at]), metric).many(np.arange(number), number)[0]
            asked = F.col("dist") > F.element_at(F.array(*(F.lit(float(g) / 2 - 1e-9) for g in gaps)), F.col("cluster") + 1)
        heads.append(at)
        state = state.withColumn("new", F.when(F.col("id") == head["h"]["id"], 0.0).when(asked, measure(F.col("x"), center)))
        nearer = F.coalesce(F.col("new") < F.col("dist"), F.lit(False))
        state = state.withColumns({"cluster": F.when(nearer, number).otherwise(F.col("cluster")), "center_id": F.when(nearer, F.lit(head["h"]["id"])).otherwise(F.col("center_id")), "dist": F.when(nearer, F.col("new")).otherwise(F.col("dist")), "calls": F.col("calls") + F.col("new").isNotNull().cast("int")}).drop("new")
        if number % 4 == 3:
            state = kept.keep(state)
    return state.select(F.col("id").alias(id_col), "cluster", "center_id", "dist", "label", "calls")


def curve(store: DataFrame, grid: list[int], dist: str = "D", prune: str | None = "paper", delta: float = DELTA, max_group_rows: int = MAX_GROUP_ROWS) -> DataFrame:
    """(provider, k, radius, radius_max) for every k of the grid: mean and largest distances, weighted by cluster size, from one clustering.

    Centres are nested, so the clustering with the most centres passes
    through all others. Larger providers take one run of rounds for each k.
    """
    grid = sorted(grid)
    fields = "provider string, k int, radius double, radius_max double"

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        got = _local(frame, grid[-1], dist, prune, delta, True, True, tuple(grid))[2]
        w, rows = got.weight, []
        for k, (owner, d) in zip(grid, got.nested):
            most = np.zeros(owner.max() + 1)
            np.maximum.at(most, owner, d)
            rows.append((frame["provider"].iloc[0], k, float((d * w).sum() / w.sum()), float((most[owner] * w).sum() / w.sum())))
        return pd.DataFrame(rows, columns=["provider", "k", "radius", "radius_max"])

    sizes = store.groupBy("provider").agg(F.count("*").alias("c")).where(F.col("c") > max_group_rows).select("provider")
    giants = not sizes.isEmpty()
    small = store.join(sizes, "provider", "left_anti") if giants else store
    out = small.select("provider", "page_id", "tok", "n", "bins").groupBy("provider").applyInPandas(run, fields)
    for k in grid if giants else []:
        from tagkin.operators.homogeneity import weighted_radius

        m = rounds(store.join(sizes, "provider", "left_semi"), k, dist, prune, delta)
        one = weighted_radius(m).select("provider", F.lit(k).alias("k"), "radius").join(weighted_radius(m, "max").select("provider", F.col("radius").alias("radius_max")), "provider")
        out = out.unionByName(one)
    return out


def exact_small(n: int, k: int, dist: Callable[[int, int], float]) -> float:
    """The smallest radius of any k centres, by trying them all. For a dozen items."""
    table = np.array([[dist(i, j) for j in range(n)] for i in range(n)])
    return min(float(table[:, list(c)].min(1).max()) for c in itertools.combinations(range(n), min(k, n)))


def approximation(store: DataFrame, k: int, dist: str = "D", most: int = 12) -> DataFrame:
    """(provider, items, radius, best, ratio) of the providers with up to ``most`` different skeletons: furthest-first against the optimum. ratio is null where best is 0."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        columns = ["provider", "items", "radius", "best", "ratio"]
        frame = frame.sort_values("page_id", kind="stable")
        frame = frame[~frame["tok"].map(tuple).duplicated()]
        if len(frame) > most:
            return pd.DataFrame(columns=columns)
        pages = Pages([tuple(t) for t in frame["tok"]], frame["n"].to_numpy(), [np.asarray(b) for b in frame["bins"]], dist)
        radius = furthest_first_local(len(frame), k, pages).radii[-1]
        best = exact_small(len(frame), k, lambda i, j: pages(i, j)[0])
        return pd.DataFrame([(frame["provider"].iloc[0], len(frame), radius, best, radius / best if best else None)], columns=columns)

    return store.select("provider", "page_id", "tok", "n", "bins").groupBy("provider").applyInPandas(run, "provider string, items long, radius double, best double, ratio double")
