import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tagkin import catalog
from tagkin.operators import classify, homogeneity, kcenter, labeling, measures
from tagkin.sources import planted
from tagkin.functions import tokens as T


def line(points):
    return lambda i, c: (float(abs(points[i] - points[c])), "D")


def test_worked_example():
    got = kcenter.furthest_first_local(4, 2, line([0, 1, 10, 11]))
    assert got.centers == [0, 3] and got.radii[-1] == 1 and got.owner.tolist() == [0, 0, 1, 1]


def test_equality_stops():
    calls = []
    points = [0, 5, 10]

    def dist(i, c):
        calls.append((i, c))
        return line(points)(i, c)

    kcenter.furthest_first_local(3, 2, dist, "paper")
    assert (1, 2) not in calls


def pages(r, n):
    tok = [tuple(r.choice("abcdef") for _ in range(r.randint(0, 12))) for _ in range(n)]
    bins = [np.bincount([0] * len(t), minlength=11) for t in tok]
    return tok, np.array([len(t) for t in tok]), bins


@pytest.mark.parametrize("kind,rule", [("D", "paper"), ("F", "paper"), ("R", "paper"), ("capped", "sound")])
def test_pruned_equals_plain(kind, rule):
    r = random.Random(7)
    for _ in range(60):
        tok, n, bins = pages(r, r.randint(1, 25))
        for delta in (0.05, 0.25, 0.5):
            a, b = (kcenter.Pages(tok, n, bins, kind, delta) for _ in range(2))
            k = r.randint(1, 8)
            x = kcenter.furthest_first_local(len(tok), k, a)
            y = kcenter.furthest_first_local(len(tok), k, b, rule, delta if kind == "capped" else float("inf"))
            assert x.centers == y.centers and x.dist.tolist() == y.dist.tolist() and x.owner.tolist() == y.owner.tolist()
            assert all(p >= q for p, q in zip(x.radii, x.radii[1:]))


def test_two_approximate():
    r = random.Random(8)
    for _ in range(30):
        tok, n, bins = pages(r, 9)
        p = kcenter.Pages(tok, n, bins)
        for k in (1, 2, 3):
            best = kcenter.exact_small(9, k, lambda i, j: p(i, j)[0])
            assert kcenter.furthest_first_local(9, k, p).radii[-1] <= 2 * best + 1e-9


def test_rounds_equal_local(spark, sf):
    s = catalog._store(spark, sf, "suffix")
    key = ["provider", "page_id", "center_id"]
    for dist, rule in (("F", None), ("capped", "sound")):
        a = {tuple(r) for r in kcenter.furthest_first(s, 4, dist, rule).select(*key).collect()}
        b = {tuple(r) for r in kcenter.rounds(s, 4, dist, rule).select(*key).collect()}
        c = {tuple(r) for r in kcenter.furthest_first(s, 4, dist, rule, collapse=False).select(*key).collect()}
        assert a == b == c
    mixed = kcenter.furthest_first(s, 3, "F", max_group_rows=15)
    assert mixed.count() == s.count()


def test_rounds_count_like_local(spark, sf):
    """The size of a provider decides where it is clustered, not what is counted."""
    s = catalog._planted(spark, sf).select("provider", "page_id", "tok", "n", "bins")
    extra = s.where("provider in ('0', '2')").withColumn("page_id", F.col("page_id") + 1000)
    s = s.unionByName(extra)
    key = ["provider", "tier", "logical_calls", "executed_calls", "cells", "skipped"]
    for dist, rule, collapse in (("capped", "sound", True), ("F", None, False)):
        got = [{tuple(r) for r in kcenter.furthest_first(s, 4, dist, rule, collapse=collapse, max_group_rows=m, counters=True).select(*key).collect()} for m in (50_000, 8)]
        assert got[0] == got[1] and len(got[0]) == 3 * s.select("provider").distinct().count()
        assert sum(x[3] for x in got[0])


def test_coreset(spark, sf):
    s = catalog._store(spark, sf, "suffix")
    exact = {r["provider"]: r["radius"] for r in kcenter.centers(s, 4).where("rank = 3").collect()}
    got = homogeneity.per_cluster(kcenter.coreset(s, 4)).groupBy("provider").agg({"max_dist": "max"}).collect()
    assert all(r[1] <= 4 * exact[r[0]] + 1e-9 for r in got)


def test_majority_and_ties(spark):
    rows = [(p, i, "spam" if i < s else "regular") for p, s in (("a", 4), ("b", 5), ("c", 6), ("d", 10)) for i in range(10)]
    df = spark.createDataFrame(rows, "provider string, page_id long, predicted string")
    assert {r["provider"]: r["verdict"] for r in classify.providers(df).collect()} == {"a": "regular", "b": "regular", "c": "spam", "d": "spam"}


def test_singletons_and_radius(spark):
    m = spark.createDataFrame([("p", 0, 1, 1, 0.0), ("p", 1, 2, 2, 0.0), ("p", 1, 2, 3, 0.6)], "provider string, cluster int, center_id long, page_id long, dist double")
    st = homogeneity.per_cluster(m)
    v = lambda **k: {r["cluster"]: r["verdict"] for r in classify.clusters(st, **k).collect()}
    assert v() == {0: "spam", 1: "regular"} and v(singleton="unknown")[0] == "unknown" and v(min_size=2)[0] == "regular"
    assert abs(homogeneity.weighted_radius(m).first()["radius"] - 0.2) < 1e-12
    assert abs(homogeneity.weighted_radius(m, "max", normalize=False).first()["radius"] - 1.2) < 1e-12


def test_published_formulae(spark, sf):
    cells = [("ours", "regular", "regular", 82.21), ("ours", "regular", "spam", 3.06), ("ours", "spam", "regular", 0.65), ("ours", "spam", "spam", 14.08), ("lsh", "regular", "regular", 61.56), ("lsh", "regular", "spam", 3.35), ("lsh", "spam", "regular", 23.70), ("lsh", "spam", "spam", 11.39)]
    df = spark.createDataFrame(cells, "method string, truth string, predicted string, n double")
    got = {r["method"]: r for r in measures.scores(df, by=["method"]).collect()}
    assert abs(got["ours"]["f_weighted"] - 0.9640) < 1e-3 and abs(got["ours"]["accuracy"] - 0.9629) < 1e-3
    assert abs(got["lsh"]["f_weighted"] - 0.6926) < 1e-3 and abs(got["lsh"]["accuracy"] - 0.7295) < 1e-3


def test_labelling(spark, sf):
    p = planted.pages(spark, sf).where("provider in ('0', '3')")
    s = T.skeletons(p, p["provider"]).join(p.select("page_id", "truth"), "page_id").drop("provider")
    labels, log = labeling.propagate(s, lambda x: x["truth"], tau=0.05, seeds_per_round=12)
    assert log[-1]["remaining"] == 0
    assert labels.count() == s.count() == labels.select("page_id").distinct().count()
    assert sum(r["votes"] for r in log) <= 3 * s.count()


def test_label_rounds_empty_the_pool(spark, sf):
    log = sorted(catalog.queries()["label_rounds"](spark, sf).collect())
    assert log[0]["labelled"] + log[0]["remaining"] == sum(r["labelled"] for r in log) == planted.pages(spark, sf).count()
    assert log[-1]["remaining"] == 0 and [r["round"] for r in log] == list(range(1, len(log) + 1))


def test_separation_at_scale(spark):
    s = catalog._planted(spark, "/root/testdata/sf0.1").where("provider in ('0', '5', '2', '4', '1')")
    r = {x["provider"]: x["radius"] for x in homogeneity.weighted_radius(kcenter.furthest_first_pruned(s, 16)).collect()}
    assert max(r["0"], r["5"]) < 0.2 and min(r["2"], r["4"]) > 0.3 and 0.2 < r["1"] < min(r["2"], r["4"])
    scored = classify.verdicts(kcenter.furthest_first_pruned(s, 16)).join(s.select("page_id", "truth"), "page_id")
    assert measures.scores(measures.confusion(scored)).first()["accuracy"] > 0.9


def test_redirects(spark):
    df = spark.createDataFrame([(1, '<meta http-equiv="refresh" content="0; url=http://Park.example/x">'), (2, "<script>window.location.href = 'https://b.example/'</script>"), (3, "<p>"), (4, None)], "page_id long, html string")
    assert {r["page_id"]: r["target_host"] for r in classify.redirects(df).collect()} == {1: "park.example", 2: "b.example"}


def test_measures_of_the_clustering(spark, sf):
    from tagkin import catalog

    q = catalog.queries()
    ratio = q["approximation_ratio"](spark, sf).toPandas()
    assert len(ratio) and (ratio["radius"] <= 2 * ratio["best"] + 1e-6).all() and (ratio["radius"] >= ratio["best"] - 1e-6).all()
    gain = q["pruning_gain"](spark, sf).toPandas()
    assert len(gain) == len(set(gain["provider"])) and (gain["skipped"] >= 0).all()
    spent = q["clustering_time"](spark, sf).toPandas().set_index("class")
    assert spent["timed"].all()
    assert spent.loc["Total", "calls"] == spent.drop("Total")["calls"].sum()


def test_verdicts_by_brute_force(spark):
    """Verdicts of plain furthest-first with 16 centres, recomputed page by page; a provider's pages need not share one."""
    sf = "/root/testdata/sf0.01"
    store = catalog._planted(spark, sf).toPandas().sort_values("page_id")
    scores: dict = {}

    def distance(a, b):
        if (a, b) not in scores:
            row, y = np.zeros(len(b) + 1, int), np.array(b)
            for x in a:
                row[1:] = np.maximum.accumulate(np.maximum(row[1:], row[:-1] + (y == x)))
            scores[a, b] = 1 - int(row[-1]) / max(len(a), len(b))
        return scores[a, b]

    listed, wrong, stats, cells, levels, curve = {}, {}, {}, {}, {}, {}
    for provider, frame in store.groupby("provider"):
        tok = [tuple(t) for t in frame["tok"]]
        near, owner = np.full(len(tok), np.inf), np.zeros(len(tok), int)
        new = 0
        for c in range(catalog.K):
            d = np.array([distance(t, tok[new]) for t in tok])
            owner[d < near], near = c, np.minimum(near, d)
            if c + 1 in (4, 16):
                curve[provider, c + 1] = round(near.mean(), 6)
            if not near.max():
                break
            new = int(near.argmax())
        curve.setdefault((provider, 16), round(near.mean(), 6))
        curve.setdefault((provider, 4), round(near.mean(), 6))
        for c in set(owner.tolist()):
            stats[provider, c] = (int((owner == c).sum()), round(near[owner == c].mean(), 6), round(near[owner == c].max(), 6))
        predicted = ["spam" if near[owner == c].mean() < 0.25 else "regular" for c in owner]
        share = predicted.count("spam") / len(predicted)
        if share > 0.5:
            listed[provider] = (round(share, 6), share < 1)
        level = ("spam" if (frame["truth"] == "spam").mean() > 0.5 else "regular", "spam" if share > 0.5 else "regular")
        levels[level] = levels.get(level, 0) + 1
        for p, t, empty in zip(predicted, frame["truth"], frame["near_empty"]):
            cells[t, p] = cells.get((t, p), 0) + 1
            if p != t:
                wrong[empty, t] = wrong.get((empty, t), 0) + 1
    q = catalog.queries()
    got = {r["provider"]: (r["spam_share"], r["mixed"]) for r in q["blocklist"](spark, sf).collect()}
    assert got == listed and any(m for _, m in got.values())
    assert {(r["near_empty"], r["truth"]): r["n"] for r in q["error_anatomy"](spark, sf).collect()} == wrong
    found = {(r["provider"], r["cluster"]): (r["size"], r["mean_dist"], r["max_dist"]) for r in q["cluster_stats"](spark, sf).collect()}
    assert found.keys() == stats.keys() and all(abs(x - y) < 2e-6 for k in stats for x, y in zip(found[k], stats[k]))
    assert {(r["provider"], r["cluster"]): r["verdict"] for r in q["cluster_verdict"](spark, sf).collect()} == {k: "spam" if v[1] < 0.25 else "regular" for k, v in stats.items()}
    assert {(r["truth"], r["predicted"]): r["n"] for r in q["site_confusion"](spark, sf).collect() if r["n"]} == cells
    for name, table in (("site_eval", cells), ("provider_eval", levels)):
        tp, fp, fn, tn = (table.get(k, 0) for k in (("spam", "spam"), ("regular", "spam"), ("spam", "regular"), ("regular", "regular")))
        f_spam, f_isp = 2 * tp / max(1, 2 * tp + fp + fn), 2 * tn / max(1, 2 * tn + fp + fn)
        got = q[name](spark, sf).first()
        want = {"accuracy": (tp + tn) / (tp + fp + fn + tn), "f_spam": f_spam, "f_isp": f_isp, "f_macro": (f_spam + f_isp) / 2, "f_weighted": ((tp + fn) * f_spam + (tn + fp) * f_isp) / (tp + fp + fn + tn)}
        assert all(abs(got[k] - v) < 2e-6 for k, v in want.items())
    assert {r["provider"]: r["ns"] for r in q["ns_blocklist"](spark, sf).collect()} == {f"park{p}.net": f"ns1.park{p}.net,ns2.park{p}.net" for p in listed}
    screened = q["ns_screen"](spark, sf).collect()
    assert len(screened) == len(store) and {r["provider"] for r in screened if not r["fetched"]} == {f"park{p}.net" for p in listed}
    points = {(r["provider"], r["k"]): r["radius"] for r in kcenter.curve(catalog._planted(spark, sf), [4, 16], max_group_rows=70).collect()}
    assert points.keys() == curve.keys() and all(abs(points[x] - curve[x]) < 2e-6 for x in curve)


def test_vectors_pruned_and_metrics():
    r = np.random.default_rng(1)
    x = r.normal(size=(200, 8))
    for metric in ("euclidean", "angular"):
        plain, pruned = (kcenter.furthest_first_local(200, 12, kcenter.Vectors(x, metric), rule) for rule in (None, "paper"))
        assert plain.centers == pruned.centers and (plain.owner == pruned.owner).all() and pruned.skipped > 0 == plain.skipped


def test_closer_changes_nothing():
    """Skipping what cannot be nearer, by bounds or half-way through an alignment, leaves every cluster as it is."""
    r = np.random.default_rng(2)
    tok = [tuple(r.choice(list("abcdefgh"), int(r.integers(0, 150))).tolist()) for _ in range(80)]
    n, bins = np.array([len(t) for t in tok]), [np.bincount([ord(c) - 97 for c in t], minlength=11) for t in tok]
    for kind in ("R", "F", "D", "capped"):
        got = [kcenter.furthest_first_local(80, 9, kcenter.Pages(tok, n, bins, kind), None, closer=c) for c in (False, True)]
        assert got[0].centers == got[1].centers and (got[0].owner == got[1].owner).all() and np.allclose(got[0].dist, got[1].dist)


def test_embeddings_pruned(spark, sf):
    got = {(r["corpus"], r["dist"], r["rule"]): r for r in catalog.queries()["prune_equals_plain"](spark, sf).collect()}
    for metric in ("euclidean", "angular"):
        r = got["embeddings", metric, "paper"]
        assert r["differing"] == 0 and 0 < r["pruned_calls"] <= r["plain_calls"]
    assert all(r["differing"] == 0 for key, r in got.items() if key[1:] != ("capped", "paper"))


def test_distributed_vectors_by_hand(spark):
    r = np.random.default_rng(5)
    x = np.concatenate([r.normal(c, 0.1, size=(30, 4)) for c in (0, 3, 6, 9)])
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    plain, pruned = ({a["vec_id"]: a for a in kcenter.vectors(df, 8, prune=p).collect()} for p in (False, True))
    assert all(plain[i]["center_id"] == pruned[i]["center_id"] and plain[i]["dist"] == pruned[i]["dist"] for i in plain)
    assert sum(a["calls"] for a in pruned.values()) < sum(a["calls"] for a in plain.values()) == 8 * 120
    local = kcenter.furthest_first_local(120, 8, kcenter.Vectors(x))
    assert [local.centers[o] for o in local.owner] == [plain[i]["center_id"] for i in range(120)]


def test_axioms_by_brute_force(spark, sf):
    """Counts of broken axioms over all distinct skeletons of each host, three pages at a time."""

    s = T.dedupe(catalog._store(spark, sf)).toPandas()
    want = dict.fromkeys("RFDC", 0)
    for _, frame in s.groupby("provider"):
        tok, n = [tuple(t) for t in frame["tok"]], frame["n"].to_numpy()
        for name in want:
            pages = kcenter.Pages(tok, n, list(frame["bins"]), "capped" if name == "C" else name)
            x = np.array([[pages(i, j)[0] for j in range(len(tok))] for i in range(len(tok))])
            want[name] += sum(int(x[i, k] > x[i, j] + x[j, k] + 1e-12) for i in range(len(tok)) for j in range(len(tok)) for k in range(len(tok)))
    got = {r["distance"]: r for r in catalog.queries()["metric_axiom_check"](spark, sf).collect()}
    assert {c: got[m]["triangle"] for c, m in zip("RFDC", ("r", "f", "d", "capped"))} == want
    assert all(r["identity"] == r["symmetry"] == 0 for r in got.values())


def test_second_voter(spark, sf):
    log = sorted(catalog.queries()["label_rounds_documents"](spark, sf).collect())
    judged = catalog._judged_documents(spark, sf).toPandas()
    assert sum(r["labelled"] for r in log) == len(judged) and log[-1]["remaining"] == 0
    assert all(abs(r["pages_per_vote"] - r["labelled"] / r["votes"]) < 1e-6 for r in log if r["votes"])
    got = {r["provider"]: r for r in catalog.queries()["document_providers"](spark, sf).collect()}
    assert {p: r["n"] for p, r in got.items()} == judged["provider"].value_counts(dropna=False).to_dict()
    assert all(0 <= r["differing"] <= 0.5 for r in got.values())


def test_nearest_center_within_providers(spark, sf):
    from tagkin.plans import cascade

    s = catalog._store(spark, sf, "suffix")
    heads = s.groupBy("provider").agg(F.min("page_id").alias("page_id"))
    got = cascade.nearest_center(s, s.join(heads, ["provider", "page_id"]), "provider").collect()
    assert {r["page_id"]: r["center_id"] for r in got} == {r["page_id"]: r["h"] for r in s.join(heads.withColumnRenamed("page_id", "h"), "provider").collect()}
