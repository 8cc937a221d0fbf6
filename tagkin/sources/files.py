"""Readers and writers around the skeleton store, all with explicit schemas."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LABELS = "page_id long, label string, source string"
STORE = "page_id long, provider string, tok array<string>, n int, bins array<int>"


def html_folder(spark: SparkSession, path: str, pattern: str = "*.html") -> DataFrame:
    """(page_id, url, html): one page a file, found at any depth; the url is the path below the folder."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", pattern).option("recursiveFileLookup", "true").load(path)
    return files.select(F.xxhash64("path").alias("page_id"), F.col("path").alias("url"), F.decode("content", "UTF-8").alias("html"))


def archive(spark: SparkSession, path: str) -> DataFrame:
    """(page_id, url, html) of response records in WARC text, split at the record marks, so that a file is read in many tasks."""
    records = spark.read.option("lineSep", "WARC/1.0\r\n").text(path).where(F.col("value").contains("WARC-Type: response"))
    url = F.regexp_extract("value", r"(?m)^WARC-Target-URI:\s*<?([^\s>]+)", 1)
    body = F.element_at(F.split("value", "\r\n\r\n", 3), -1)
    return records.select(F.xxhash64(url).alias("page_id"), url.alias("url"), body.alias("html"))


def labels(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    reader = spark.read.schema(LABELS)
    return reader.option("header", "true").csv(path) if kind == "csv" else reader.json(path)


def name_servers(spark: SparkSession, path: str) -> DataFrame:
    """(provider): one name server or provider a line; blank lines and those after # don't count."""
    return spark.read.text(path).select(F.lower(F.trim(F.regexp_replace("value", "#.*", ""))).alias("provider")).where("provider <> ''").distinct()


def bucket(provider: Column | str, buckets: int) -> Column:
    """Providers are many and uneven, so the layout is by hash bucket and not one folder each."""
    return F.pmod(F.xxhash64(provider), F.lit(buckets)).cast("int")


def write_store(store: DataFrame, path: str, buckets: int = 64) -> None:
    """The skeleton store in hash buckets; ``read_store`` of some providers reads their buckets only. Large providers spread over files."""
    store.withColumn("bucket", bucket("provider", buckets)).repartition("bucket", F.pmod(F.xxhash64("page_id"), F.lit(8))).write.partitionBy("bucket").parquet(path)


def read_store(spark: SparkSession, path: str, providers: list[str] | None = None, buckets: int = 64) -> DataFrame:
    store = spark.read.schema(STORE + ", bucket int").parquet(path)
    if providers is not None:
        wanted = spark.range(1).select(F.explode(F.array(*map(F.lit, providers))).alias("p")).select(bucket("p", buckets).alias("b")).distinct().collect()
        store = store.where(F.col("bucket").isin([r["b"] for r in wanted]) & F.col("provider").isin(providers))
    return store.drop("bucket")


def save_bucketed(df: DataFrame, name: str, key: str = "provider", buckets: int = 64) -> None:
    """A table bucketed by its join key, so that joins on it need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)
