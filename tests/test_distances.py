import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tagkin import catalog
from tagkin.functions import distance as D
from tagkin.functions import tokens as T
from tagkin.functions.fingerprint import length_bins
from tagkin.functions.providers import from_dns, provider_key
from tagkin.plans import cascade


def full_matrix(a, b):
    s = np.zeros((len(a) + 1, len(b) + 1), int)
    for i, x in enumerate(a, 1):
        for j, y in enumerate(b, 1):
            s[i, j] = s[i - 1, j - 1] + 1 if x == y else max(s[i - 1, j], s[i, j - 1], s[i - 1, j - 1])
    return int(s[-1, -1])


def test_worked_example():
    assert D.score_with(D.masks("abcbdab"), 7, "bdcaba") == 4
    assert D.score_general("abcbdab", "bdcaba") == 4


def test_forms_agree():
    r = random.Random(5)
    for _ in range(300):
        a, b = ([r.choice("abcde") for _ in range(r.randint(0, 30))] for _ in range(2))
        want = full_matrix(a, b)
        assert D.score_with(D.masks(a), len(a), b) == want == D.score_general(a, b)
        assert 0 <= want <= min(len(a), len(b))
        assert D.score_general(a, b, cutoff=want + 1) == float("-inf") or want == D.score_general(a, b, cutoff=want + 1)
        assert D.score_general(a, b, cutoff=want) == want


def test_general_scores():
    # Needleman-Wunsch with match 1, mismatch -1, gap -1.
    def slow(a, b):
        s = np.zeros((len(a) + 1, len(b) + 1))
        s[0], s[:, 0] = -np.arange(len(b) + 1), -np.arange(len(a) + 1)
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                s[i, j] = max(s[i - 1, j - 1] + (1 if a[i - 1] == b[j - 1] else -1), s[i - 1, j] - 1, s[i, j - 1] - 1)
        return s[-1, -1]

    r = random.Random(6)
    for _ in range(100):
        a, b = ([r.choice("abc") for _ in range(r.randint(0, 12))] for _ in range(2))
        assert D.score_general(a, b, 1, -1, -1) == slow(a, b)


PAGES = [
    ("<HTML><Body><!-- <p> --><script>'<p></p>'</script><br/><IMG src='x'></Body>", ["html", "body", "script", "/script", "br", "img", "/body"]),
    ("", []),
    (None, []),
    ("text < 3 and <p", []),
    ("<p class=a>x<p>", ["p", "p"]),
    ("<style>p{}<b></style><blockquote>", ["style", "/style", "blockquote"]),
]


def test_tokens(spark):
    df = spark.createDataFrame([(i, h) for i, (h, _) in enumerate(PAGES)], "page_id long, html string")
    got = {r["page_id"]: r["t"] for r in df.select("page_id", T.tag_sequence("html").alias("t")).collect()}
    assert [got[i] for i in range(len(PAGES))] == [t for _, t in PAGES]
    full = df.where("page_id = 4").select(T.tag_sequence("html", "full").alias("t")).first()["t"]
    assert full == ["p class=a", "p"]
    assert df.where("page_id = 0").select(T.tag_sequence("html", closing=False).alias("t")).first()["t"] == ["html", "body", "script", "br", "img"]


def test_bins(spark):
    df = spark.createDataFrame([(["p", "/p", "a" * 10, "b" * 11, "c" * 15],)], "t array<string>")
    bins = df.select(length_bins("t").alias("b")).first()["b"]
    assert bins[0] == 2 and bins[9] == 1 and bins[10] == 2 and sum(bins) == 5


def test_providers(spark):
    df = spark.createDataFrame([("https://www.a.example.org/en/1?x",), ("nothing",), (None,)], "url string")
    got = [tuple(r) for r in df.select(*(provider_key(F.col("url"), x).alias(x) for x in ("host", "suffix", "brand", "lang"))).collect()]
    assert got[0] == ("www.a.example.org", "example.org", "a", "en")
    dns = spark.createDataFrame([("x.com", [("ns2.park.net", 1), ("ns1.park.net", 1)])], "domain string, answers array<struct<ns:string,ttl:int>>")
    assert from_dns(dns).first()["provider"] == "park.net"


def store(spark, tags):
    df = spark.createDataFrame([(i, "p", t) for i, t in enumerate(tags)], "page_id long, provider string, tok array<string>")
    return df.withColumn("n", F.size("tok")).withColumn("bins", length_bins("tok"))


def test_edges_and_strictness(spark):
    s = store(spark, [[], [], ["a"] * 3, ["a"] * 4, ["b"] * 4])
    got = {(r["i"], r["j"]): r for r in cascade.d_capped(cascade.with_struct(cascade.pairs_within(s)), 0.25).collect()}
    assert got[0, 1]["d"] == 0 and got[0, 2]["d"] == 1 and got[0, 2]["tier"] == "R"
    assert got[2, 3]["r"] == 0.25 and got[2, 3]["tier"] == "D"
    assert got[3, 4]["f"] == 0 and got[3, 4]["d"] == 1
    assert {(r["i"], r["j"]) for r in cascade.size_band_pairs(s, 0.25).collect()} == {(0, 1), (2, 3), (2, 4), (3, 4)}


@pytest.mark.parametrize("delta", [0.05, 0.25, 0.5])
def test_capped_keeps_the_cut(spark, sf, delta):
    from tagkin.catalog import _store

    p = cascade.d_capped(cascade.with_struct(cascade.pairs_within(_store(spark, sf, "suffix"))), delta)
    assert p.where(f"(capped <= {delta}) <> (d <= {delta})").count() == 0
    assert cascade.where_near(p, delta).count() + cascade.where_far(p, delta).count() == p.count()


def test_fold_and_sql(spark):
    D.register(spark)
    df = spark.createDataFrame([(list("abcbdab"), list("bdcaba")), ([], list("ab"))], "a array<string>, b array<string>")
    assert [r[0] for r in df.select(D.fold_score(F.col("a"), F.col("b"))).collect()] == [4, 0]
    assert round(df.selectExpr("struct_distance(a, b) x").first()["x"], 6) == round(1 - 4 / 7, 6)


def test_plan_has_no_python_for_bounds(spark, sf):
    from tagkin.catalog import queries

    plan = queries()["pair_f"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan


def test_event_sequences_are_whole(spark, sf):
    """All users, all of their events, in blocks of any size."""
    events = spark.read.parquet(f"{sf}/events.parquet").toPandas().sort_values(["ts", "event_id"])
    seq = events.groupby("user_id")["event_type"].agg(list).to_dict()

    want = {(u, v): full_matrix(seq[u], seq[v]) for u in seq for v in seq if u < v}
    got = catalog.queries()["event_seq_distance"](spark, sf).collect()
    assert len(got) == len(want) and {(r["u"], r["v"]): r["lcs"] for r in got} == want
    assert all(abs(r["d"] - (1 - r["lcs"] / max(len(seq[r["u"]]), len(seq[r["v"]])))) < 1e-6 for r in got)
    store = spark.createDataFrame([(u, t) for u, t in seq.items()], "user_id long, tok array<string>")
    assert {(r["u"], r["v"]): r["lcs"] for r in cascade.scores_of_all(store, "user_id", 4).collect()} == want


def test_axioms_are_checked_for_every_page(spark, tmp_path):
    """Pages of any id, each skeleton once, host by host."""
    tags = lambda *t: "".join(f"<{x}>" for x in t)
    html = {"a": tags(*"abcdefgh"), "b": tags(*"abcdefg"), "c": tags(*"abcdef"), "d": tags(*"abcde"), "e": tags(*"hgfedcba"), "g": tags(*"aaaabbbb")}
    rows = [(1000 + 10 * h + i, f"http://h{h}.example/{i}", t) for h in range(2) for i, t in enumerate([*html.values(), html["a"]])]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    seq = {k: v.strip("<>").split("><") for k, v in html.items()}
    want = {}
    for kind in ("r", "f", "d", "capped"):

        def dist(p, q, kind=kind):
            a, b = seq[p], seq[q]
            most = max(len(a), len(b))
            r, f, d = 1 - min(len(a), len(b)) / most, 1 - min(len(a), len(b)) / most, 1 - full_matrix(a, b) / most  # one-letter tags fill one bin
            return {"r": r, "f": f, "d": d, "capped": r if r > catalog.DELTA else f if f > catalog.DELTA else d}[kind]

        want[kind] = 2 * sum(dist(p, q) > dist(p, o) + dist(o, q) + 1e-12 for p in seq for o in seq for q in seq)
    got = {r["distance"]: r for r in catalog.queries()["metric_axiom_check"](spark, str(tmp_path)).collect()}
    assert {k: r["triangle"] for k, r in got.items()} == want and want["capped"] > 0 == want["d"]
    assert all(r["identity"] == r["symmetry"] == 0 for r in got.values())
