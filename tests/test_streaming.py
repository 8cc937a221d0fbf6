import datetime

import numpy as np
from pyspark.sql import functions as F

from tagkin import streaming
from tagkin.functions import tokens as T
from tagkin.sources import planted


def test_stream_equals_batch(spark, sf, tmp_path):
    p = planted.pages(spark, sf).select("page_id", "provider", "html").withColumn("ts", F.expr("timestamp'2024-01-01' + make_interval(0,0,0,0,cast(page_id % 20 as int))"))
    p.repartition(4).write.parquet(str(tmp_path / "in"))
    centers = T.skeletons(p.where("page_id < 40"), F.col("provider")).withColumn("verdict", F.when(F.col("provider") == "0", "spam").otherwise("regular")).select("provider", "tok", "n", "bins", "verdict")
    batch = streaming.site_verdicts(p, centers).groupBy("provider").agg(F.count("*").alias("n"), F.sum(F.when(F.col("predicted") == "spam", 1).otherwise(0)).alias("spam"))
    want = {r["provider"]: (r["n"], r["spam"] / r["n"]) for r in batch.collect()}
    stream = streaming.arriving(spark, str(tmp_path / "in"), "page_id long, provider string, html string, ts timestamp", 1)
    q = streaming.provider_shares(streaming.site_verdicts(stream, centers), late="60 days").writeStream.outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).foreachBatch(streaming.upsert(str(tmp_path / "out"))).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {r["provider"]: (r["n"], r["spam_share"]) for r in streaming.current_list(spark, str(tmp_path / "out")).collect()}
    assert got == want


def test_late_and_repeated(spark, tmp_path):
    at = lambda h: datetime.datetime(2024, 1, 1) + datetime.timedelta(hours=h)
    schema = "page_id long, provider string, predicted string, ts timestamp"
    for i, rows in enumerate([[(1, "a", "spam", at(0)), (1, "a", "spam", at(1))], [(2, "a", "spam", at(200))], [(3, "a", "spam", at(2))], [(4, "a", "spam", at(400))]]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        once = streaming.first_seen(spark.readStream.schema(schema).parquet(str(tmp_path / "in")))
        days = once.groupBy(F.window("ts", "1 day"), "provider").count().select(F.col("window.start").alias("start"), "count")
        days.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination(120)
    n = {r["start"].day: r["count"] for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert n[1] == 1


def test_online_centers(spark, sf, tmp_path):
    """A provider's centres across triggers: never more than k, every page counted and within twice the reach of one of them."""
    p = planted.pages(spark, sf).select("page_id", "provider", "html")
    p.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = streaming.arriving(spark, str(tmp_path / "in"), "page_id long, provider string, html string", 1)
    seen = []
    q = streaming.online_centers(stream, 4).writeStream.outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).foreachBatch(lambda batch, number: seen.append(batch.collect())).trigger(availableNow=True).start()
    q.awaitTermination(240)
    assert len(seen) >= 3
    last = {r["provider"]: r for rows in seen for r in rows}
    pages = p.select("provider", T.tag_sequence("html").alias("tok")).toPandas()
    assert set(last) == set(pages["provider"])
    for provider, frame in pages.groupby("provider"):
        r = last[provider]
        assert r["n"] == len(frame) == sum(r["weight"]) and len(r["tok"]) <= 4
        held = streaming.Online(4, tok=r["tok"], weight=r["weight"])
        far = max(min(held.distance(i, tuple(t)) for i in range(len(held.tok))) for t in frame["tok"])
        assert far <= 2 * r["reach"] + 1e-9


def test_online_rule():
    r = np.random.default_rng(3)
    kinds = [tuple(r.choice(list("abcdef"), 40).tolist()) for _ in range(3)]
    at = streaming.Online(3)
    for i in range(60):
        at.add(kinds[i % 3])
    assert at.reach == 0 and sorted(at.weight) == [20, 20, 20] and set(at.tok) == set(kinds)
    at.add(())
    assert len(at.tok) <= 3 and sum(at.weight) == 61 and at.reach > 0
