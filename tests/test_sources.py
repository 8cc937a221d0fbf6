from pyspark.sql import functions as F

from tagkin import catalog
from tagkin.functions import surface
from tagkin.operators import baselines
from tagkin.sources import files


def test_store_round_trip(spark, sf, tmp_path):
    s = catalog._store(spark, sf)
    files.write_store(s, str(tmp_path / "s"), 4)
    assert files.read_store(spark, str(tmp_path / "s"), buckets=4).count() == s.count()
    some = [r["provider"] for r in s.select("provider").distinct().limit(2).collect()]
    one = files.read_store(spark, str(tmp_path / "s"), some, 4)
    assert one.count() == s.where(F.col("provider").isin(some)).count()
    assert "PartitionFilters: [isnotnull(bucket" in one._jdf.queryExecution().toString() or "bucket#" in one._jdf.queryExecution().toString()


def test_readers(spark, tmp_path):
    (tmp_path / "a.html").write_text("<p>é</p>")
    assert files.html_folder(spark, str(tmp_path)).first()["html"] == "<p>é</p>"
    record = "WARC/1.0\r\nWARC-Type: {}\r\nWARC-Target-URI: http://x.org/{}\r\n\r\nHTTP/1.1 200 OK\r\nA: b\r\n\r\n<p>{}</p>\r\n\r\n"
    (tmp_path / "w.warc").write_bytes((record.format("request", 1, 1) + record.format("response", 2, 2)).encode())
    got = files.archive(spark, str(tmp_path / "w.warc")).collect()
    assert len(got) == 1 and got[0]["url"] == "http://x.org/2" and "<p>2</p>" in got[0]["html"]
    (tmp_path / "l.csv").write_text("page_id,label,source\n1,spam,x\n")
    assert files.labels(spark, str(tmp_path / "l.csv")).first()["label"] == "spam"
    (tmp_path / "ns.txt").write_text("NS1.x.com # one\n\n# none\n")
    assert [r["provider"] for r in files.name_servers(spark, str(tmp_path / "ns.txt")).collect()] == ["ns1.x.com"]


def test_sql_surface(spark):
    surface.register(spark)
    got = [tuple(r) for r in spark.sql("select position, tag from tag_stream('<a title=\"1 > 0\">x</a><br/>')").collect()]
    assert got == [(0, "a"), (1, "/a"), (2, "br")]


def test_lsh_finds_copies(spark):
    rows = [(i, "p", ["a", "b", "c", "d", "e", "f"] * 3) for i in range(5)] + [(9, "p", ["x", "y", "z"] * 4)]
    s = spark.createDataFrame(rows, "page_id long, provider string, tok array<string>")
    got = {r["page_id"]: (r["center_id"], r["dist"]) for r in baselines.lsh_clusters(s).collect()}
    assert all(got[i] == (0, 0.0) for i in range(5)) and got[9] == (9, 0.0)
    assert baselines.size_verdicts(baselines.lsh_clusters(s), 5).where("predicted = 'spam'").count() == 5
