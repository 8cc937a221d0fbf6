import corpus_pipeline as p
from pyspark.sql import functions as F

from tagkin.llm import decontaminate, neardup


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names, n = docs.columns, [docs.count()]
    for i, (name, stage) in enumerate(p.STAGES[:-1]):
        new = stage(spark, docs, sf)
        assert new.columns == names
        new.write.parquet(str(tmp_path / str(i)))
        new = spark.read.parquet(str(tmp_path / str(i)))
        n.append(new.count())
        if name == "near_duplicates":
            found = neardup.find(docs)
            want = {r["component_id"] for r in found.collect()}
            assert {r["doc_id"] for r in new.collect()} == want
        if name == "decontamination":
            bad = decontaminate.digest(decontaminate.find(docs, spark.read.parquet(f"{sf}/benchmark.parquet"))).where("contaminated")
            assert {r["doc_id"] for r in docs.select("doc_id").collect()} - {r["doc_id"] for r in new.collect()} == {r["doc_id"] for r in bad.collect()}
        if name == "line_dedup":
            assert new.where(F.char_length("text") != F.col("n_chars")).count() == docs.where(F.char_length("text") != F.col("n_chars")).count()
        docs = new
    assert n[0] >= n[1] == n[2] > n[3] >= n[4]
    assert p.STAGES[-1][1](spark, docs, sf).count() == n[4]


#: Columns that clash with what the operators add or use inside.
ODD = "doc_id long, text string, lang string, source string, n_chars long, Score string, hits int, items int, n_words int, removed string, n_lines string, text_key int, gone_id int, _k int, _gid int"


def test_stages_on_odd_rows(spark, sf):
    words = lambda x, n: " ".join(f"{x}{i}" for i in range(n))
    near = words("d", 40) + " tail"
    bench = spark.read.parquet(f"{sf}/benchmark.parquet").where("length(text) > 100").first()["text"]
    m = 10_000_000
    texts = [
        (m + 1, words("a", 30), "en"), (m + 5, words("a", 30), "en"), (m + 5, words("b", 30), "en"), (None, words("a", 30), "en"), (None, words("a", 30), "de"),
        (m + 10, words("l", 60), "en"), (m + 11, words("l", 60), "en"), (m + 12, "own line\n" + words("l", 60), "en"),
        (m + 20, "", "en"), (m + 20, None, "de"), (m + 21, " \n ", "en"), (None, None, None),
        (m + 30, words("c", 30), "en"), (m + 30, words("c", 30), "en"), (m + 30, words("c", 30), "de"),
        (m + 40, words("d", 40), "en"), (m + 40, near, "en"), (m + 41, near, "en"),
        (m + 50, bench, "en"), (m + 60, "x", "en"), (m + 61, words("long", 30_000), "en"),
    ]
    data = [(i, t, lang, "s", None if t is None else len(t), "own", 1, 2, 3, "r", "n", 4, 5, 6, 7) for i, t, lang in texts]
    docs = spark.createDataFrame(data, ODD)
    got = {name: stage(spark, docs, sf) for name, stage in p.STAGES[:-1]}
    empty = spark.createDataFrame([], ODD)
    for name, df in got.items():
        assert df.dtypes == docs.dtypes, name
        assert dict(p.STAGES)[name](spark, empty, sf).count() == 0, name
    key = lambda r: repr(tuple(r))
    kept = lambda name: sorted(map(key, got[name].collect()))
    assert kept("toxicity") == sorted(map(key, data))

    def deduped(r):
        return (r[0], "own line", *r[2:4], 8, *r[5:]) if r[0] == m + 12 else (r[0], "", *r[2:4], 0, *r[5:]) if r[0] == m + 11 else r

    assert kept("line_dedup") == sorted(key(deduped(r)) for r in data)
    hashes = {r["text"]: r["h"] for r in docs.select("text", F.xxhash64("text").alias("h")).collect()}
    smaller = min((words("d", 40), near), key=lambda t: hashes[t])
    gone = [r for r in data if (r[0] == m + 5 and r[1] == words("a", 30)) or r[0] in (m + 11, m + 12, m + 41) or (r[0] == m + 40 and r[1] != smaller)]
    want = [r for r in data if r not in gone and r[0] != m + 30] + [next(r for r in data if r[0] == m + 30 and r[2] == "de")]
    assert kept("near_duplicates") == sorted(map(key, want))
    assert kept("decontamination") == sorted(key(r) for r in data if r[1] != bench)
    last = p.STAGES[-1][1](spark, docs, sf).collect()
    assert sorted(repr(r["doc_id"]) for r in last) == sorted(repr(r[0]) for r in data)
    assert all(r["n_tokens"] == 0 for r in last if r["doc_id"] == m + 20)
