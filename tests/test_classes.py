"""Pairs by classes of equal sequences against the pairs themselves."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F
from test_distances import full_matrix

from tagkin.functions import distance as D
from tagkin.functions.fingerprint import length_bins
from tagkin.operators import measures
from tagkin.plans import cascade, checks


def odd_store(spark):
    """Many copies, ids that repeat with equal and with other tags, rows without id or provider, pages without tags."""
    r = random.Random(3)
    kinds = [[], ["p"], *([r.choice(["a", "/a", "p", "table", "blockquotes"]) for _ in range(r.randint(3, 90))] for _ in range(5))]
    rows = [(i, f"h{i % 2}", r.choice(kinds)) for i in range(60)]
    rows += [rows[4], rows[4], (4, "h0", kinds[3]), (7, "h1", kinds[6]), (None, "h0", kinds[3]), (70, None, kinds[3])]
    s = spark.createDataFrame(rows, "page_id long, provider string, tok array<string>")
    return s.withColumn("n", F.size("tok")).withColumn("bins", length_bins("tok"))


def test_f1_bounds_by_classes(spark):
    s = odd_store(spark)
    pairs = cascade.with_struct(cascade.with_bounds(cascade.pairs_within(s)))
    found = cascade.weighted_pairs(s)
    # At most one row for every two of the 7 sequences of each of two hosts: copies are not aligned again.
    assert found.count() <= 2 * 7 * 8 // 2 < pairs.count()
    assert checks.bounds_hold(found).first()["pairs"] == pairs.count()
    key = lambda df, n: sorted((round(x["r"], 9), round(x["f"], 9), round(x["d"], 9), x["n"]) for x in df.groupBy("r", "f", "d").agg(n.alias("n")).collect())
    assert key(found, F.sum("weight")) == key(pairs, F.count("*"))


def test_f9_tightness_by_weight(spark):
    s = odd_store(spark)
    want = measures.bound_tightness(cascade.with_struct(cascade.with_bounds(cascade.pairs_within(s))).withColumn("weight", F.lit(1)), 0.25).first()
    got = measures.bound_tightness(cascade.weighted_pairs(s), 0.25).first()
    assert all(abs(a - b) < 1e-9 for a, b in zip(got, want))
    assert list(measures.bound_tightness(cascade.weighted_pairs(s.limit(0)), 0.25).first()) == [None] * 5


def by_pairs(s):
    return sorted(tuple(r) for r in cascade.with_struct(cascade.pairs_within(s)).select("i", "j", "lcs", F.round("d", 6)).collect())


def test_f7_fold_by_classes(spark, monkeypatch):
    from tagkin import catalog

    s = odd_store(spark)
    monkeypatch.setattr(catalog, "_store", lambda *_, **__: s)
    got = catalog.queries()["pair_d_fold"](spark, "")
    assert sorted(map(tuple, got.collect())) == by_pairs(s)
    assert "Python" not in got._jdf.queryExecution().executedPlan().toString()


def test_f7_fold_carries_between_numbers(spark):
    r = random.Random(4)
    rows = [([r.choice("abc") for _ in range(n)], [r.choice("abcd") for _ in range(m)]) for n, m in [(61, 70), (62, 62), (63, 40), (124, 130), (125, 200), (186, 90), (0, 3), (3, 0), (1, 1)]]
    rows.append((["a"] * 124, ["a"] * 124))
    got = spark.createDataFrame(rows, "a array<string>, b array<string>").select("a", "b", D.fold_score(F.col("a"), F.col("b")).alias("s")).collect()
    assert [x["s"] for x in got] == [full_matrix(x["a"], x["b"]) for x in got]


def test_f7_equal_ends_are_not_aligned(spark):
    """Hosts with the same pages align them once, and pages that differ in one place only there."""
    r = random.Random(8)
    head, foot = [[r.choice("abcd") for _ in range(150)] for _ in range(2)]
    kinds = [[], head, foot, head + foot, *(head + [r.choice("abcde") for _ in range(n)] + foot for n in (1, 2, 5, 5, 70)), ["x"] + head, ["y"] + head, ["x"] + foot, ["y"] + foot]
    rows = [(100 * h + i, f"h{h}", t) for h in range(3) for i, t in enumerate(kinds)]
    heads, _ = cascade.classes(spark.createDataFrame(rows, "page_id long, provider string, tok array<string>"))
    cut = cascade.middles(*cascade.shapes(heads)).collect()
    assert len(cut) == len(kinds) * (len(kinds) - 1) // 2
    for x in cut:
        assert len(x["short"]) <= len(x["long"])
        assert not x["short"] or (x["short"][0] != x["long"][0] and x["short"][-1] != x["long"][-1])
    # ["x"] against ["y"], before head as before foot.
    assert sum(len(x["short"]) == len(x["long"]) == 1 for x in cut) >= 2
    tok = {x["cls"]: x["tok"] for x in heads.collect()}
    got = cascade.fold_scores(heads).collect()
    assert len(got) == 3 * len(kinds) * (len(kinds) + 1) // 2
    for x in got:
        a, b = tok[x["u"]], tok[x["v"]]
        assert (x["na"], x["nb"], x["lcs"]) == (len(a), len(b), D.score_with(D.masks(a), len(a), b))


def test_f8_general_by_classes(spark, monkeypatch):
    from tagkin import catalog

    s = odd_store(spark)
    monkeypatch.setattr(catalog, "_store", lambda *_, **__: s)
    assert sorted(map(tuple, catalog.queries()["pair_d_general"](spark, "").collect())) == by_pairs(s)


@pytest.mark.parametrize("scores", [(1, 0, 0), (1, -1, -1), (2, -0.5, -0.25)])
def test_f8_general_in_batches(scores, monkeypatch):
    monkeypatch.setattr(D, "CELLS", 200)
    r = random.Random(6)
    a, b = ([[r.choice("abc") for _ in range(r.randint(0, 25))] for _ in range(80)] for _ in range(2))
    assert list(D.scores_general(a, b, *scores)) == [D.score_general(x, y, *scores) for x, y in zip(a, b)]


def test_f3_users_of_equal_sequences(spark, tmp_path):
    """One row for two different sequences, one for each copy; users without id are left out."""
    from datetime import datetime

    from tagkin import catalog

    seq = {1: "abc", 2: "acb", 3: "abc", 5: "abc", 8: "acb", 9: "c", None: "ab"}
    rows = [(100 * (u or 0) + k, datetime(2020, 1, 1 + k), u, t) for u, x in seq.items() for k, t in enumerate(x)]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string").write.parquet(str(tmp_path / "events.parquet"))
    got = sorted(map(tuple, catalog.queries()["event_seq_distance"](spark, str(tmp_path)).collect()))
    assert got == [(1, 2, 2, 0.333333), (1, 3, 3, 0.0), (1, 5, 3, 0.0), (1, 9, 1, 0.666667), (2, 8, 3, 0.0), (2, 9, 1, 0.666667)]


def test_f10_pairs_are_written_from_classes(spark, monkeypatch):
    """Lists of any length give every pair of members once, and only classes are aligned."""
    s = odd_store(spark)
    for most in (1, 3, 256):
        monkeypatch.setattr(cascade, "PER_CHUNK", most)
        heads, members = cascade.classes(s)
        scored = cascade.class_scores(heads).select("u", "v", "lcs", F.round(D.d_struct(F.col("lcs"), F.col("na"), F.col("nb")), 6).alias("d"))
        assert scored.count() <= 2 * 7 * 8 // 2
        assert sorted(map(tuple, cascade.expand(scored, members).collect())) == by_pairs(s)


def test_f6_equal_pages_have_one_signature(spark, monkeypatch):
    from tagkin.operators import baselines

    s, seen, signature = odd_store(spark).dropDuplicates(["page_id"]), [], baselines.signature

    def counted(*a):
        seen.append(a)
        return signature(*a)

    monkeypatch.setattr(baselines, "signature", counted)
    got = {r["page_id"]: r for r in baselines.lsh_clusters(s.where("page_id is not null")).collect()}
    rows = {r["page_id"]: (r["provider"], tuple(r["tok"])) for r in s.where("page_id is not null").collect()}
    assert set(got) == set(rows) and len(seen) == 1
    lowest = {}
    for i, x in rows.items():
        lowest[x] = min(i, lowest.get(x, i))
    assert all(got[i]["center_id"] == got[lowest[x]]["center_id"] and got[i]["dist"] == got[lowest[x]]["dist"] for i, x in rows.items())


def test_f11_metrics_read_pages(spark, sf):
    from tagkin import catalog

    got = catalog.queries()["published_metrics_check"](spark, sf)
    assert any("pages.parquet" in f for f in got.inputFiles())
    assert {r["method"] for r in got.collect()} == {"half", "tenth"}


def test_r3_f1_alignments_in_batches(spark, monkeypatch):
    """Matrix rows of any number of words, tags that only one side has, empty sides; pairs leave scored and rounded."""
    r = random.Random(9)
    left, right = ([[r.randrange(k) for _ in range(n)] for n in sizes] for k, sizes in ((4, (0, 1, 62, 63, 64, 126, 127, 200, 5)), (5, (0, 0, 1, 63, 130, 7, 189))))
    flat = lambda x: (np.array([t for s in x for t in s], np.int64), np.array([len(s) for s in x]))
    for together, places in ((3, 1), (1 << 13, 1 << 20)):
        monkeypatch.setattr(D, "TOGETHER", together)
        monkeypatch.setattr(D, "PLACES", places)
        assert D.scores_between(*flat(left), *flat(right), 5).tolist() == [[full_matrix(x, y) for y in right] for x in left]
    sizes = [(s, n) for n in (1, 3, 7, 64, 128, 640, 896) for s in range(n + 1)]
    want = [x[0] for x in spark.createDataFrame(sizes, "s int, n int").select(F.round(D.d_struct(F.col("s"), F.col("n"), F.col("n")), 6)).collect()]
    assert D.rounded(*map(np.array, zip(*sizes))).tolist() == want and D.rounded(np.zeros(1, int), np.zeros(1, int)).tolist() == [0.0]
    seq = {i: [r.choice(["a", "b", None, "dd"]) for _ in range(r.randint(0, 70))] for i in range(-3, 12)}
    store = spark.createDataFrame([*seq.items(), (None, ["a"])], "id int, tok array<string>")
    monkeypatch.setattr(cascade, "AT_ONCE", 5)
    for size in (1, 2, 4, 128):  # with small ones, some blocks have no rows
        got = cascade.scores_of_all(store, "id", size, rounded=True).collect()
        assert {(x["u"], x["v"]): x["lcs"] for x in got} == {(u, v): full_matrix(seq[u], seq[v]) for u in seq for v in seq if u < v} and len(got) == 15 * 14 // 2
        assert all(x["d"] == round(1 - x["lcs"] / max(1, len(seq[x["u"]]), len(seq[x["v"]])), 6) for x in got if seq[x["u"]] or seq[x["v"]])


def test_r3_f3_pairs_leave_in_lists(spark, monkeypatch):
    """Blocks and lists of any length give every pair of members once, ids that repeat among them; nothing else is written on the way."""
    s = odd_store(spark)
    heads, members = cascade.classes(s)
    monkeypatch.setattr(cascade.Written, "keep", None)
    for most, at_once, size in ((1, 3, 2), (3, 1 << 18, 1), (256, 1 << 18, 32)):
        monkeypatch.setattr(cascade, "PER_CHUNK", most)
        monkeypatch.setattr(cascade, "AT_ONCE", at_once)
        assert sorted(map(tuple, cascade.pairs_by_lists(heads, members, per_block=size).collect())) == by_pairs(s)


def test_r3_f2_copies_travel_without_their_tags(spark, monkeypatch):
    """Only one row of each sequence is written with its tags; sequences that are one text when joined stay apart."""
    from tagkin.operators import labeling

    written, keep = [], cascade.Written.keep

    def noted(self, df):
        out = keep(self, df)
        written.append((out.columns, out.count()))
        return out

    monkeypatch.setattr(cascade.Written, "keep", noted)
    kinds = [["ab", "c"], ["a", "bc"], ["1", "a", "2"], ["1a2"], []]
    s = spark.createDataFrame([(i, kinds[i % 5], "spam" if i % 5 else "regular") for i in range(60)], "page_id long, tok array<string>, truth string")
    s = s.withColumn("n", F.size("tok")).withColumn("bins", length_bins("tok", whole=True))
    labels, log = labeling.propagate(s, lambda p: F.col("truth"), seeds_per_round=60)
    assert all(rows <= 5 for columns, rows in written if "tok" in columns) and log[0]["votes"] == 60 == labels.count()
    assert sum(r["label"] == "regular" for r in labels.collect()) == 12
    same = spark.createDataFrame([(k,) for k in [*kinds, [None], [""], ["-"]]], "tok array<string>").select(labeling.digest("tok").alias("d"))
    assert same.distinct().count() == 8
