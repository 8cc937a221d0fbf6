"""All driver queries of the structural clustering engine, with their SQL oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tagkin import oracles as O
from tagkin import streaming
from tagkin.functions import distance as D
from tagkin.functions import tokens as T
from tagkin.functions.fingerprint import length_bins
from tagkin.functions.providers import from_dns, provider_key
from tagkin.operators import baselines, classify, homogeneity, kcenter, labeling, measures
from tagkin.plans import cascade, checks
from tagkin.plans.state import Written
from tagkin.sources import planted
from tagkin.sources.tables import table

Query = Callable[[SparkSession, str], DataFrame]
K, DELTA = 16, 0.25
GRID = [1, 2, 4, 8, 16, 32, 64]
_QUERIES: dict[str, Query] = {}
_ORACLES: dict[str, str] = {}


def query(oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        _QUERIES[f.__name__] = f
        if oracle:
            _ORACLES[f.__name__] = oracle
        return f

    return add


def _r(column: str, alias: str | None = None):
    return F.round(column, 6).alias(alias or column)


def _store(spark: SparkSession, d: str, level: str = "host", **more) -> DataFrame:
    return T.skeletons(table(spark, d, "pages"), provider_key("url", level), **more)


_WRITTEN: dict[tuple[str, str], DataFrame] = {}


def _planted(spark: SparkSession, d: str) -> DataFrame:
    """The planted skeleton store with kind, truth and near_empty. Written once in an application, so that pages are not built and tokenised again by every read."""
    key = (spark.sparkContext.applicationId, d)
    if key not in _WRITTEN:
        pages = planted.pages(spark, d).withColumn("tok", T.tag_sequence("html")).drop("html")
        _WRITTEN[key] = Written(spark, "planted").keep(pages.withColumn("n", F.size("tok")).withColumn("bins", length_bins("tok")))
    return _WRITTEN[key]


def _weak(spark: SparkSession, d: str) -> DataFrame:
    """`pages` by suffix with the brands' weak truth: all of one template, so the control in which the method must not separate."""
    brand = provider_key("url", "brand")
    truth = table(spark, d, "pages").select("page_id", F.when(brand.isin(*O.WEAK_SPAM), "spam").otherwise("regular").alias("truth"))
    return _store(spark, d, "suffix").join(truth, "page_id").withColumns({"kind": F.lit("pages"), "near_empty": F.lit(False)})


def _one_center(store: DataFrame) -> DataFrame:
    """Members of the single cluster around each provider's lowest page, by fingerprint distance; no Python."""
    c = store.groupBy("provider").agg(F.min_by(F.struct("page_id", "n", "bins"), "page_id").alias("c"))
    dist = D.d_fingerprint(F.col("bins"), F.col("c.bins"), F.col("n"), F.col("c.n"))
    return store.join(c, "provider").select("provider", F.lit(0).alias("cluster"), F.col("c.page_id").alias("center_id"), "page_id", dist.alias("dist"), F.lit("F").alias("tier"))


# Page representation ------------------------------------------------------------------------------------------


@query(O.TAG_HISTOGRAM)
def tag_histogram(spark, d):
    return T.tag_stream(table(spark, d, "pages")).groupBy("tag").agg(F.count_distinct("page_id").alias("n_pages"), F.count("*").alias("n_total"))


@query(O.FINGERPRINTS)
def fingerprints(spark, d):
    s = _store(spark, d)
    return s.select("page_id", F.col("n").alias("n_tags"), *(F.col("bins")[b].alias(f"b{b + 1}") for b in range(11)))


@query(O.FULL_TOKENS)
def full_tokens(spark, d):
    """Attribute-bearing tags, and keywords without closing tags."""
    p = table(spark, d, "pages")
    return p.select("page_id", F.size(T.tag_sequence("html", "full")).alias("n_full"), F.size(T.tag_sequence("html", closing=False)).alias("n_open"), F.md5(F.array_join(T.tag_sequence("html", "full"), "|").cast("binary")).alias("digest"))


@query(O.SKELETON_COUNTS)
def skeleton_counts(spark, d):
    return T.dedupe(_store(spark, d)).groupBy("provider").agg(F.sum("weight").cast("long").alias("pages"), F.count("*").alias("distinct_skeletons"), F.max("weight").alias("max_copies"))


@query(O.SCAN_FILTER)
def scan_filter(spark, d):
    """Filters on id and url reach the scan; html is read for what they leave only."""
    return _store(spark, d).where("page_id < 100 and n >= 50").select("page_id", "provider", F.col("n").alias("n_tags"))


# Distances ----------------------------------------------------------------------------------------------------


def _pairs(spark, d, level="host"):
    return cascade.pairs_within(_store(spark, d, level))


@query(O.PAIR_R)
def pair_r(spark, d):
    return cascade.with_bounds(_pairs(spark, d)).select("i", "j", _r("r"))


@query(O.PAIR_F)
def pair_f(spark, d):
    return cascade.with_bounds(_pairs(spark, d)).select("i", "j", _r("f"))


@query(O.PAIR_D)
def pair_d(spark, d):
    return cascade.with_struct(_pairs(spark, d)).select("i", "j", "lcs", _r("d"))


@query(O.PAIR_CAPPED)
def pair_capped(spark, d):
    return cascade.d_capped(_pairs(spark, d), DELTA).select("i", "j", _r("capped"), "tier")


@query(O.PAIR_D)
def pair_d_fold(spark, d):
    """The same scores by built-in expressions only, once for every two different rests of sequences without equal ends."""
    heads, members = cascade.classes(_store(spark, d))
    scored = cascade.fold_scores(heads)
    distance = F.round(D.d_struct(F.col("lcs"), F.col("na"), F.col("nb")), 6).alias("d")
    return cascade.expand(Written(spark, "scored").keep(scored.select("u", "v", "lcs", distance)), members)


def _by_class(heads: DataFrame, members: DataFrame, score) -> DataFrame:
    """Scores of all page pairs within each host from those of its pairs of classes; ``score`` over ta and tb."""
    side = lambda c, x: heads.select("provider", F.col("cls").alias(c), F.col("tok").alias(f"t{x}"))
    # Two classes are aligned in one order only; dealt out by both, as a host with many classes would else be one task.
    met = side("u", "a").join(side("v", "b"), "provider").where("u < v").repartition("u", "v")
    scored = met.select("u", "v", score.cast("int").alias("lcs"), F.size("ta").alias("na"), F.size("tb").alias("nb"))
    own = heads.select(F.col("cls").alias("u"), F.col("cls").alias("v"), *(F.size("tok").alias(x) for x in ("lcs", "na", "nb")))
    scored = Written(heads.sparkSession, "scored").keep(scored.unionByName(own).select("u", "v", "lcs", F.round(D.d_struct(F.col("lcs"), F.col("na"), F.col("nb")), 6).alias("d")))
    return cascade.expand(scored, members)


@query(O.PAIR_D)
def pair_d_general(spark, d):
    """The same scores by the general recurrence with match 1, mismatch 0, gap 0, once for every two classes of equal skeletons."""
    return _by_class(*cascade.classes(_store(spark, d)), D.align_score_general("ta", "tb"))


@query(O.PAIR_CLOSER)
def pair_closer(spark, d):
    """Distances below a current one of 0.2; bounds drop the rest before any alignment."""
    return cascade.d_if_closer(_pairs(spark, d).withColumn("now", F.lit(0.2)), "now").select("i", "j", _r("closer"))


@query(O.BOUND_CHECK)
def bound_check(spark, d):
    return checks.bounds_hold(cascade.weighted_pairs(_store(spark, d)))


@query()
def metric_axiom_check(spark, d):
    """Identity, symmetry and triangle of R, F, D and the capped value over all distinct skeletons of each host, where the clustering measures; the capped one breaks the triangle."""
    s = T.dedupe(_store(spark, d))
    bins = lambda i, x: s.select(F.col("page_id").alias(i), F.col("bins").alias(f"f{x}"))
    scored = cascade.scores_of_all(s, "page_id", key="provider", both=True).withColumnsRenamed({"u": "i", "v": "j"})
    every = cascade.with_bounds(scored.join(bins("i", "a"), "i").join(bins("j", "b"), "j")).withColumn("d", D.d_struct(F.col("lcs"), F.col("na"), F.col("nb")))
    every = every.withColumn("capped", F.when(F.col("r") > DELTA, F.col("r")).when(F.col("f") > DELTA, F.col("f")).otherwise(F.col("d")))
    return checks.metric_axioms_within(every, ["r", "f", "d", "capped"]).select("identity", "symmetry", "triangle", "distance")


@query(O.TIER_SHARES)
def tier_shares(spark, d):
    calls = cascade.d_capped(_pairs(spark, d), DELTA).groupBy("provider", "tier").agg(F.count("*").alias("logical_calls"))
    return measures.tier_shares(calls, ["provider"]).select("provider", _r("pct_r"), _r("pct_f"), _r("pct_d"), "calls")


@query(O.TIER_ROLLUP)
def tier_rollup(spark, d):
    s = _store(spark, d)
    brand = F.coalesce(F.get(F.split("provider", r"\."), F.size(F.split("provider", r"\.")) - 3), F.lit(""))
    calls = cascade.d_capped(cascade.pairs_within(s), DELTA).select(brand.alias("brand"), F.col("provider").alias("host"), "tier")
    return calls.rollup("brand", "host", "tier").agg(F.count("*").alias("calls"), F.grouping_id().cast("long").alias("gid"))


@query(O.BOUND_TIGHTNESS)
def bound_tightness(spark, d):
    out = measures.bound_tightness(cascade.weighted_pairs(_store(spark, d)), DELTA)
    return out.select(*(_r(c) for c in out.columns))


@query(O.SIZE_BAND_PAIRS)
def size_band_pairs(spark, d):
    return cascade.size_band_pairs(_store(spark, d), DELTA).select("i", "j", _r("r"))


@query(O.NEAREST_CENTER)
def nearest_center(spark, d):
    s = _store(spark, d)
    return cascade.nearest_center(s, s.where("page_id < 8")).select("page_id", "center_id", _r("d"))


@query(O.FARTHEST_PAGES)
def farthest_pages(spark, d):
    """The three pages of each suffix farthest (by fingerprint) from its first page; a limit that is the feature."""
    m = _one_center(_store(spark, d, "suffix")).withColumn("dist", _r("dist"))
    rank = F.row_number().over(Window.partitionBy("provider").orderBy(F.col("dist").desc(), "page_id"))
    return m.withColumn("rank", rank).where("rank <= 3").select("provider", "rank", "page_id", "dist")


@query(O.MEMBER_RANK)
def member_rank(spark, d):
    w = Window.partitionBy("provider").orderBy("dist", "page_id")
    m = _one_center(_store(spark, d, "suffix")).withColumn("dist", _r("dist"))
    return m.select("provider", "page_id", "dist", F.row_number().over(w).alias("rank"), F.round(F.percent_rank().over(w), 6).alias("percent_rank"))


@query()
def event_seq_distance(spark, d):
    """Alignment of all users' whole sequences of event types: tag-like sequences that are no pages.

    Users of equal sequences are a class that its lowest user stands for: one row for every two of those, and one row
    (lowest user, other user, length, 0) for every other member, from which each pair of users follows.
    """
    e = table(spark, d, "events").groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e"))
    e = e.select("user_id", F.transform("e", lambda x: x["event_type"]).alias("tok"), F.lit(0).alias("all"))
    heads, members = cascade.classes(e, "user_id", "all")
    lowest = members.groupBy("cls").agg(F.min("user_id").alias("user"))
    # Scored by lowest users, so that no pair is joined or rounded again.
    p = cascade.scores_of_all(heads.join(lowest, "cls").select("user", "tok"), "user", rounded=True)
    copies = members.join(lowest, "cls").where("user_id <> user").join(heads.select("cls", F.size("tok").alias("lcs")), "cls")
    return p.unionByName(copies.select(F.col("user").alias("u"), F.col("user_id").alias("v"), "lcs", F.lit(0.0).alias("d")))


@query(O.EVENT_SEQ)
def event_seq_distance_first30(spark, d):
    """The part of event_seq_distance that SQL can fold: alignment of the first 30 event types of users 1 to 25, pair by pair: tag-like sequences that are no pages."""
    first = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    e = table(spark, d, "events").select("user_id", "ts", "event_id", "event_type").where("user_id <= 25").withColumn("x", first).where("x <= 30")
    s = e.groupBy("user_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("x", "event_type"))), lambda v: v["event_type"]).alias("tok"))
    a, b = s.select(F.col("user_id").alias("u"), F.col("tok").alias("ta")), s.select(F.col("user_id").alias("v"), F.col("tok").alias("tb"))
    p = a.join(b, F.col("u") < F.col("v")).withColumn("lcs", D.align_score("ta", "tb"))
    return p.select("u", "v", "lcs", F.round(D.d_struct(F.col("lcs"), F.size("ta"), F.size("tb")), 6).alias("d"))


@query(O.ORDER_SEQ)
def order_seq_distance(spark, d):
    """Alignment of the order priorities, by date, of all customers of one nation and segment, pair by pair."""
    o = table(spark, d, "orders").groupBy("o_custkey").agg(F.array_sort(F.collect_list(F.struct("o_orderdate", "o_orderkey", F.substring("o_orderpriority", 1, 1).alias("p")))).alias("o"))
    s = table(spark, d, "customer").join(o, F.col("c_custkey") == F.col("o_custkey")).select("c_nationkey", "c_mktsegment", F.col("c_custkey").alias("c"), F.transform("o", lambda x: x["p"]).alias("tok"))
    # Customers of equal sequences in a group are aligned once, then written out as all their pairs.
    s = s.select(F.concat(F.col("c_nationkey").cast("string"), F.lit("|"), "c_mktsegment").alias("part"), "c", "tok")
    heads, members = cascade.classes(s, "c", "part")
    return cascade.pairs_by_lists(heads, members, "c", "part", "u", "v")


# Clustering ---------------------------------------------------------------------------------------------------


@query(O.FURTHEST_FIRST_K4)
def furthest_first_k4(spark, d):
    return kcenter.centers(_store(spark, d, "suffix"), 4, "F").select("provider", "rank", "center_id", _r("radius"))


@query(O.CLUSTER_MEMBERS)
def cluster_members(spark, d):
    return kcenter.furthest_first_pruned(_store(spark, d, "suffix"), K, "capped", "sound").select("provider", "cluster", "center_id", "page_id", _r("dist"), "tier")


@query(O.CLUSTER_ROUNDS)
def cluster_rounds(spark, d):
    """The distributed rounds on every provider."""
    return kcenter.rounds(_store(spark, d, "suffix"), 6, "capped", "sound").select("provider", "cluster", "center_id", "page_id", _r("dist"), "tier")


@query()
def cluster_coreset(spark, d):
    m = homogeneity.per_cluster(kcenter.coreset(_store(spark, d, "suffix"), 8))
    return m.groupBy("provider").agg(F.count("*").alias("clusters"), F.round(F.max("max_dist"), 6).alias("radius"))


@query()
def prune_equals_plain(spark, d):
    """Rows in which pruned and plain clustering differ (none), by distance and rule, and the calls of both."""
    tables = {"pages": _store(spark, d, "suffix"), "planted": _planted(spark, d)}
    forms = [("pages", "D", "paper"), ("pages", "F", "paper"), ("pages", "R", "paper"), ("pages", "capped", "sound"), ("pages", "capped", "paper"), ("planted", "D", "paper"), ("planted", "capped", "sound")]
    out = None
    for name, dist, rule in forms:
        s = tables[name]
        a, b = kcenter.furthest_first(s, K, dist), kcenter.furthest_first(s, K, dist, rule)
        differ = a.select("provider", "page_id", "center_id").exceptAll(b.select("provider", "page_id", "center_id")).agg(F.count("*").alias("differing"))
        gain = measures.pruning_gain(kcenter.furthest_first(s, K, dist, counters=True), kcenter.furthest_first(s, K, dist, rule, counters=True)).agg(F.sum("plain_calls").alias("plain_calls"), F.sum("pruned_calls").alias("pruned_calls"))
        one = differ.crossJoin(gain).select(F.lit(name).alias("corpus"), F.lit(dist).alias("dist"), F.lit(rule).alias("rule"), "differing", "plain_calls", "pruned_calls")
        out = one if out is None else out.unionByName(one)
    kept = Written(spark, "vectors_compared")
    for metric in ("euclidean", "angular"):
        a, b = (kept.keep(kcenter.vectors(table(spark, d, "embeddings"), K, metric=metric, prune=p)) for p in (False, True))
        both = a.select("vec_id", F.col("center_id").alias("x"), F.col("calls").alias("plain")).join(b.select("vec_id", F.col("center_id").alias("y"), F.col("calls").alias("pruned")), "vec_id")
        one = both.agg(F.sum(F.when(F.col("x").eqNullSafe(F.col("y")), 0).otherwise(1)).alias("differing"), F.sum("plain").alias("plain_calls"), F.sum("pruned").alias("pruned_calls"))
        out = out.unionByName(one.select(F.lit("embeddings").alias("corpus"), F.lit(metric).alias("dist"), F.lit("paper").alias("rule"), "differing", "plain_calls", "pruned_calls"))
    return out


def _calls_by_class(spark: SparkSession, d: str) -> DataFrame:
    """Counters of the pruned cascade clustering with the provider's class, each a second time under Total. Written: one clustering, however often read."""
    s = _planted(spark, d)
    kind = s.groupBy("provider").agg(F.max(F.when(F.col("kind") == "parking", "SPAM").otherwise("ISP")).alias("class"))
    calls = Written(spark, "calls").keep(kcenter.furthest_first_pruned(s, K, "capped", "sound", counters=True).join(kind, "provider"))
    return calls.withColumn("class", F.explode(F.array("class", F.lit("Total"))))


@query()
def tier_counts_by_class(spark, d):
    """Calls of the cascade inside the clustering, by class of provider and in all."""
    every = _calls_by_class(spark, d)
    out = measures.tier_shares(every, ["class"]).join(every.groupBy("class").agg(F.sum("cells").alias("cells"), F.sum("executed_calls").alias("executed"), F.sum("skipped").alias("skipped")), "class")
    return out.select("class", _r("pct_r"), _r("pct_f"), _r("pct_d"), "calls", "executed", "cells", "skipped")


@query()
def pruning_gain(spark, d):
    """Calls of plain and pruned clustering by provider, and the pages that the triangle bound skips."""
    s = _planted(spark, d)
    gain = measures.pruning_gain(kcenter.furthest_first(s, K, counters=True), kcenter.furthest_first_pruned(s, K, counters=True))
    return gain.select("provider", "plain_calls", "pruned_calls", "skipped", _r("ratio"))


@query()
def clustering_time(spark, d):
    """What the providers' clusterings were timed over, by class and in all. Milliseconds stand in elapsed_ms of the counters and differ from run to run, so bench.py reports them and this query does not."""
    every = _calls_by_class(spark, d)
    return every.groupBy("class").agg((F.sum("elapsed_ms") >= 0).alias("timed"), F.sum("logical_calls").alias("calls"), F.sum("executed_calls").alias("executed"), F.sum("cells").alias("cells"), F.countDistinct("provider").alias("providers"))


@query()
def approximation_ratio(spark, d):
    """Radius of furthest-first against the best possible one, for hosts with a dozen skeletons at most; 2 is the bound."""
    return kcenter.approximation(_store(spark, d), 3).select("provider", "items", _r("radius"), _r("best"), _r("ratio"))


def _purity(m: DataFrame) -> DataFrame:
    most = m.groupBy("cluster", "center_id", "label").agg(F.count("*").alias("c"), F.max("dist").alias("far"))
    return most.groupBy("cluster", "center_id").agg(F.sum("c").alias("size"), F.round(F.max("far"), 6).alias("radius"), F.round(F.max("c") / F.sum("c"), 6).alias("purity"))


@query(O.KCENTER_VECTORS)
def kcenter_vectors(spark, d):
    """Furthest-first in another metric space: clusters of unit vectors by Euclidean distance and their purity by label."""
    return _purity(kcenter.vectors(table(spark, d, "embeddings"), 10))


@query(O.KCENTER_VECTORS_ANGULAR)
def kcenter_vectors_angular(spark, d):
    """The same under the angle between vectors."""
    return _purity(kcenter.vectors(table(spark, d, "embeddings"), 10, metric="angular"))


@query(O.TIER_COUNTS_PAGES)
def tier_counts_pages(spark, d):
    """Calls of the cascade inside plain clustering with 16 centres, on `pages` by suffix: shares by tier, calls and executed ones (equal skeletons once)."""
    calls = kcenter.furthest_first(_store(spark, d, "suffix"), K, "capped", counters=True)
    out = measures.tier_shares(calls, ["provider"]).join(calls.groupBy("provider").agg(F.sum("executed_calls").alias("executed")), "provider")
    return out.select("provider", _r("pct_r"), _r("pct_f"), _r("pct_d"), "calls", "executed")


@query(O.RADIUS_CURVE_PAGES)
def radius_curve_pages(spark, d):
    """Average radius by k on `pages` by suffix, distances in cascade."""
    return kcenter.curve(_store(spark, d, "suffix"), [1, 2, 4, 8, 16], "capped", "sound").select("provider", "k", _r("radius"), _r("radius_max"))


def _curve(s: DataFrame, grid: list[int], dist: str = "D") -> DataFrame:
    """(provider, kind, k, mean radius, max radius) from one clustering."""
    kind = s.groupBy("provider").agg(F.max("kind").alias("kind"))
    return kcenter.curve(s, grid, dist).join(kind, "provider").select("provider", "kind", "k", _r("radius"), _r("radius_max"))


@query()
def radius_curve(spark, d):
    """Average radius by k for three parking providers, three hosts and the shared-frame one."""
    s = _planted(spark, d)
    sizes = s.groupBy("provider").agg(F.max("kind").alias("kind"), F.count("*").alias("n")).withColumn("truth", F.when(F.col("kind") == "parking", "spam").otherwise("regular")).where("kind <> 'mixed'")
    picked = labeling.pick_providers(sizes).select("provider")
    return _curve(s.join(F.broadcast(picked), "provider"), GRID)


@query()
def separation_gap(spark, d):
    out = measures.separation_gap(_curve(_planted(spark, d).where("kind <> 'mixed'"), [4, 16]))
    return out.select("k", _r("spam_max"), _r("other_min"), _r("gap"))


@query(O.RADIUS_DELTA)
def radius_delta(spark, d):
    """How much the fingerprint radius falls with each further centre."""
    c = kcenter.centers(_store(spark, d, "suffix"), 4, "F").withColumn("radius", _r("radius"))
    before = F.lag("radius").over(Window.partitionBy("provider").orderBy("rank"))
    return c.select("provider", (F.col("rank") + 1).cast("int").alias("k"), F.round(before - F.col("radius"), 6).alias("drop"))


@query(O.CLUSTERING_DIFF)
def clustering_diff(spark, d):
    """Pages whose one-centre verdict differs between two thresholds, by side."""
    m = _one_center(_store(spark, d, "suffix")).withColumn("dist", _r("dist"))
    a, b = m.where("dist < 0.1").select("page_id"), m.where("dist < 0.2").select("page_id")
    return a.exceptAll(b).withColumn("side", F.lit("tight")).unionByName(b.exceptAll(a).withColumn("side", F.lit("wide")))


# Verdicts and evaluation --------------------------------------------------------------------------------------


@query(O.CORPUS_PROFILE)
def corpus_profile(spark, d):
    return planted.pages(spark, d).groupBy("kind").agg(F.count_distinct("provider").alias("providers"), F.count("*").alias("pages"), F.sum(F.when(F.col("truth") == "spam", 1).otherwise(0)).alias("spam_pages"))


def _scored(s: DataFrame, members: DataFrame, **more) -> DataFrame:
    return classify.verdicts(members, **more).join(s.select("page_id", "kind", "truth", "near_empty"), "page_id")


def _rounded(df: DataFrame) -> DataFrame:
    return df.select(*(_r(c) if t == "double" else F.col(c) for c, t in df.dtypes))


def _provider_cells(s: DataFrame, sites: DataFrame) -> DataFrame:
    predicted = classify.providers(sites).select("provider", F.col("verdict").alias("predicted"))
    truth = classify.providers(s.select("provider", "truth"), "truth").select("provider", F.col("verdict").alias("truth"))
    return measures.confusion(predicted.join(truth, "provider"))


def _stats(s: DataFrame, m: DataFrame) -> DataFrame:
    return homogeneity.per_cluster(m).select("provider", "cluster", "size", _r("mean_dist"), _r("max_dist"))


def _cluster_verdicts(s: DataFrame, m: DataFrame) -> DataFrame:
    return classify.clusters(homogeneity.per_cluster(m)).select("provider", "cluster", "verdict")


def _confusion(s: DataFrame, m: DataFrame) -> DataFrame:
    return measures.confusion(_scored(s, m)).select("truth", "predicted", "n", _r("pct"))


def _site_scores(s: DataFrame, m: DataFrame) -> DataFrame:
    return _rounded(measures.scores(measures.confusion(_scored(s, m))))


def _provider_scores(s: DataFrame, m: DataFrame) -> DataFrame:
    return _rounded(measures.scores(_provider_cells(s, _scored(s, m))))


def _anatomy(s: DataFrame, m: DataFrame) -> DataFrame:
    return measures.error_anatomy(_scored(s, m))


def _blocklist(s: DataFrame, m: DataFrame) -> DataFrame:
    """Providers with mostly spam verdicts; mixed where some of their pages are not."""
    return classify.blocklist(classify.providers(classify.verdicts(m))).select("provider", _r("spam_share"), "mixed")


#: The verdict queries. Each stands in three forms, all with K centres and mean homogeneity: ``name`` by structural
#: distance on the planted corpus (tested by brute force, as SQL takes minutes), ``name_fingerprint`` by fingerprint
#: distance there, and ``name_pages`` by the cascade on `pages` by suffix, the negative control.
_VERDICTS = {"cluster_stats": _stats, "cluster_verdict": _cluster_verdicts, "site_confusion": _confusion, "site_eval": _site_scores, "provider_eval": _provider_scores, "error_anatomy": _anatomy, "blocklist": _blocklist}


def _verdict_queries() -> None:
    def add(name: str, store, cluster, oracle: str | None, what) -> None:
        def run(spark: SparkSession, d: str) -> DataFrame:
            s = store(spark, d)
            return what(s, Written(spark, "members").keep(cluster(s)))

        run.__name__ = name
        query(oracle)(run)

    for name, what in _VERDICTS.items():
        add(name, _planted, lambda s: kcenter.furthest_first_pruned(s, K), None, what)
        add(f"{name}_fingerprint", _planted, lambda s: kcenter.furthest_first_pruned(s, K, "F"), O.FINGERPRINT_FORMS[name], what)
        add(f"{name}_pages", _weak, lambda s: kcenter.furthest_first_pruned(s, K, "capped", "sound"), O.PAGES_FORMS[name], what)


_verdict_queries()


def _dns(store: DataFrame) -> DataFrame:
    """Planted answers of the name service: (page_id, domain, answers), two servers for each provider's domains."""
    server = lambda i: F.struct(F.concat(F.lit(f"ns{i}.park"), "provider", F.lit(".net")).alias("ns"), F.lit(3600).alias("ttl"))
    return store.select("page_id", F.concat(F.lit("site"), "page_id", F.lit(".example.org")).alias("domain"), F.array(server(2), server(1)).alias("answers"))


def _listed_servers(s: DataFrame, dist: str) -> tuple[DataFrame, DataFrame]:
    """The chain from pages to name servers: providers by DNS, clusters, verdicts, the list; and (domain, provider, ns) of every domain."""
    answers = _dns(s)
    known = answers.join(from_dns(answers), "domain").select("page_id", "domain", "provider", F.explode("answers.ns").alias("ns"))
    store = s.drop("provider").join(known.select("page_id", "provider").distinct(), "page_id")
    p = classify.providers(classify.verdicts(kcenter.furthest_first_pruned(store, K, dist)))
    listed = classify.blocklist(p, known.select("provider", "ns"))
    return Written(s.sparkSession, "listed").keep(listed), known


def _ns_list(dist: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        listed, _ = _listed_servers(_planted(spark, d), dist)
        return listed.select("provider", F.array_join("ns", ",").alias("ns"), _r("spam_share"), "mixed")

    return run


def _ns_screen(dist: str):
    """Domains and whether they would be fetched: those of a listed name server are dropped after one lookup."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        listed, known = _listed_servers(_planted(spark, d), dist)
        dropped = classify.screen(known, listed.select(F.explode("ns").alias("ns")), "ns", "listed").select("domain").distinct().withColumn("hit", F.lit(True))
        return known.select("domain", "provider").distinct().join(dropped, "domain", "left").select("domain", "provider", F.col("hit").isNull().alias("fetched"))

    return run


for _name, _make, _sql in (("ns_blocklist", _ns_list, O.NS_BLOCKLIST), ("ns_screen", _ns_screen, O.NS_SCREEN)):
    for _suffix, _dist, _oracle in (("", "D", None), ("_fingerprint", "F", _sql)):
        _run = _make(_dist)
        _run.__name__ = _name + _suffix
        query(_oracle)(_run)


@query()
def method_compare(spark, d):
    """Accuracy and F of the structural method and both LSH verdicts, for sites and providers, at k = 16."""
    s = _planted(spark, d)
    kept = Written(spark, "compare")
    ours = kept.keep(kcenter.furthest_first_pruned(s, K))
    lsh = kept.keep(baselines.lsh_clusters(s))
    info = s.select("page_id", "truth")
    methods = {"structural": classify.verdicts(ours), "structural_max": classify.verdicts(ours, kind="max"), "lsh": classify.verdicts(lsh), "lsh_size": baselines.size_verdicts(lsh)}
    out = None
    for name, sites in methods.items():
        scored = kept.keep(sites.join(info, "page_id"))
        for level, cells in (("site", measures.confusion(scored)), ("provider", _provider_cells(s, scored))):
            one = measures.scores(cells).withColumns({"method": F.lit(name), "level": F.lit(level)})
            out = one if out is None else out.unionByName(one)
    return _rounded(out)


@query(O.PUBLISHED)
def published_metrics_check(spark, d):
    """Accuracy and weighted F from confusion shares, as a test of the formulae: content rules with two cuts on `pages` against the brands' weak truth. The published shares stand in the tests."""
    spam = lambda c: F.when(c, "spam").otherwise("regular")
    p = table(spark, d, "pages").select("page_id", "html", spam(provider_key("url", "brand").isin(*O.WEAK_SPAM)).alias("truth"))
    judged = baselines.content_rules(p, more=["truth"]).select("truth", "ratio", F.explode(F.array(*(F.struct(F.lit(m).alias("method"), F.lit(c).alias("cut")) for m, c in O.CUTS))).alias("v"))
    counts = judged.groupBy("v.method", "truth", spam(F.col("ratio") > F.col("v.cut")).alias("predicted")).agg(F.count("*").alias("c"))
    cells = counts.withColumn("n", 100 * F.col("c") / F.sum("c").over(Window.partitionBy("method")))
    return _rounded(measures.scores(cells, by=["method"]).select("method", "accuracy", "f_weighted"))


@query()
def delta_sensitivity(spark, d):
    """Verdicts that change when the cascade stops at other distances, against the full distance."""
    s = _planted(spark, d)
    kept = Written(spark, "delta")
    base = kept.keep(classify.verdicts(kcenter.furthest_first_pruned(s, K)))
    out = None
    for delta in (0.1, 0.2, 0.25, 0.3, 1.0):
        sites = kept.keep(classify.verdicts(kcenter.furthest_first_pruned(s, K, "capped", "sound", delta)))
        one = measures.changed(base, sites).select(F.lit(delta).alias("delta"), F.col("changed").alias("changed_sites"))
        two = measures.changed(classify.providers(base), classify.providers(sites), "provider", "verdict").select(F.col("changed").alias("changed_providers"))
        one = one.crossJoin(two)
        out = one if out is None else out.unionByName(one)
    return out


@query()
def radius_choice(spark, d):
    """k and threshold as the tuning procedure picks them."""
    got = labeling.choose(_curve(_planted(spark, d).where("kind <> 'mixed'"), [2, 4, 8, 16, 32]))
    return spark.createDataFrame([(got["k"], round(got["delta"], 6))], "k int, delta double")


def _listed(spark, d):
    return classify.providers(planted.pages(spark, d).select("provider", "truth"), "truth").where("verdict = 'spam'").select("provider")


@query(O.SCREEN_SEMI)
def screen_semi(spark, d):
    return classify.screen(planted.pages(spark, d).select("page_id", "provider"), _listed(spark, d), keep="listed")


@query(O.SCREEN_ANTI)
def screen_anti(spark, d):
    return classify.screen(planted.pages(spark, d).select("page_id", "provider"), _listed(spark, d))


@query(O.STATIC_LIST)
def static_list(spark, d):
    """Scores of a hand-kept list that knows a few of the parking providers: what it names is spam, all else regular."""
    names = spark.createDataFrame([(p,) for p in O.KNOWN_PARKING], "provider string")
    p = planted.pages(spark, d).select("page_id", "provider", "truth")
    hit = classify.screen(p, names, keep="listed").select("page_id", F.lit("spam").alias("predicted"))
    sites = p.join(hit, "page_id", "left").withColumn("predicted", F.coalesce("predicted", F.lit("regular")))
    return measures.confusion(sites).select("truth", "predicted", "n", _r("pct"))


@query(O.REDIRECTS)
def redirects(spark, d):
    return classify.redirects(planted.pages(spark, d, refresh=True))


@query(O.REDIRECT_VERDICTS)
def redirect_verdicts(spark, d):
    p = planted.pages(spark, d, refresh=True)
    parking = p.where("kind = 'parking'").select(F.concat(F.lit("park"), "provider", F.lit(".example.net")).alias("host")).distinct()
    return classify.redirect_verdicts(p, parking).groupBy("predicted").agg(F.count("*").alias("n"))


@query(O.CONTENT_RULES)
def content_rules(spark, d):
    return baselines.content_rules(table(spark, d, "pages")).select("page_id", "links", "predicted")


@query()
def lsh_clusters(spark, d):
    m = baselines.lsh_clusters(_store(spark, d, "suffix"))
    return m.groupBy("provider", "cluster").agg(F.count("*").alias("size"), F.round(F.max("dist"), 6).alias("max_dist"))


@query()
def label_rounds(spark, d):
    """The log of the labelling rounds over the whole planted pool until no page is left, with the planted truth as voter and an eighth of the pool as seeds, 24 at least."""
    s = _planted(spark, d).drop("provider")
    return _log(spark, labeling.propagate(s, lambda p: F.col("truth"), seeds_per_round=24, max_rounds=None, seeds_share=0.125)[1])


def _log(spark: SparkSession, log: list[dict]) -> DataFrame:
    fields = "round int, votes int, labelled int, remaining int, pages_per_vote double"
    return spark.createDataFrame([tuple(r[f.split()[0]] for f in fields.split(", ")) for r in log], fields)


def _judged_documents(spark: SparkSession, d: str) -> DataFrame:
    """Every document with a quality label: words in place of tags, its source as provider, low quality as spam."""
    judged = table(spark, d, "labels").groupBy("doc_id").agg(F.min("quality").alias("quality")).where("quality is not null")
    words = F.split(F.lower(F.trim(F.regexp_replace(F.coalesce("text", F.lit("")), r"\s+", " "))), " ")
    docs = table(spark, d, "documents").select(F.col("doc_id").alias("page_id"), F.col("source").alias("provider"), F.filter(words, lambda w: w != "").alias("tok")).join(judged.withColumnRenamed("doc_id", "page_id"), "page_id")
    vote = F.when(F.col("quality") == 0, "spam").otherwise("regular").alias("truth")
    return docs.select("page_id", "provider", "tok", F.size("tok").alias("n"), length_bins("tok", whole=True).alias("bins"), vote)


def _documents_labelled(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, list[dict]]:
    s = Written(spark, "judged").keep(_judged_documents(spark, d))
    return s, *labeling.propagate(s.drop("provider"), lambda p: F.col("truth"), seeds_per_round=24, max_rounds=None, seeds_share=0.5, words=True)


@query()
def label_rounds_documents(spark, d):
    """The log with a second voter, the quality labels of `documents`, over their words: half of the pool as seeds, as prose has few near copies to take a vote over."""
    return _log(spark, _documents_labelled(spark, d)[2])


@query()
def document_providers(spark, d):
    """Sources of `documents` by majority of the labels that the rounds gave, and the share of labels that differ from the voter's own answer."""
    s, labels, _ = _documents_labelled(spark, d)
    got = s.join(labels.select("page_id", "label"), "page_id")
    wrong = got.groupBy("provider").agg(F.avg((F.col("label") != F.col("truth")).cast("double")).alias("differing"))
    # Sources may be null: joined as equal.
    truth = labeling.provider_truth(got).withColumnRenamed("provider", "p")
    return wrong.join(truth, F.col("provider").eqNullSafe(F.col("p"))).select("provider", "n", _r("spam_share"), "verdict", _r("differing"))


# Supporting operators -----------------------------------------------------------------------------------------


@query(O.JOIN_LABELS)
def join_labels(spark, d):
    docs = table(spark, d, "documents").select("doc_id", "source")
    return docs.join(table(spark, d, "labels"), "doc_id").groupBy("source", "quality", "toxic").agg(F.count("*").alias("n"))


@query(O.EVENT_WINDOWS)
def event_windows(spark, d):
    return streaming.event_windows(table(spark, d, "events"))


@query(O.EVENT_WINDOWS_SLIDING)
def event_windows_sliding(spark, d):
    return streaming.event_windows(table(spark, d, "events"), "2 hours", "1 hour")


@query(O.EVENT_PROPS)
def event_props(spark, d):
    return table(spark, d, "events").select(F.get_json_object("props", "$.k").alias("k")).groupBy("k").agg(F.count("*").alias("n"))


@query(O.LABEL_AS_OF)
def label_as_of(spark, d):
    """For every order the last event of the user of the same number at or before it: one pass over both, no range join."""
    e = table(spark, d, "events").select(F.col("user_id").alias("key"), "ts", F.col("event_id"), F.lit(0).alias("side"), F.lit(None).cast("long").alias("o"))
    o = table(spark, d, "orders").select(F.col("o_custkey").alias("key"), F.col("o_orderdate").cast("timestamp").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.lit(1).alias("side"), F.col("o_orderkey").alias("o"))
    e = e.withColumn("ts", F.col("ts").cast("timestamp"))
    w = Window.partitionBy("key").orderBy("ts", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    both = e.unionByName(o).withColumn("last", F.last("event_id", ignorenulls=True).over(w))
    return both.where("side = 1").select(F.col("o").alias("o_orderkey"), F.col("last").alias("event_id"))


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_ORACLES)
