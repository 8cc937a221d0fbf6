"""The queries of the training-data operators and their SQL oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagkin.llm.shared import table


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import toxicity

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.train(docs, table(spark, sf_dir, "labels").where(~toxicity.held_out()))
    found = toxicity.score(docs, model)
    return found.select("doc_id", toxicity.held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("offending").cast("long").alias("n_offending"))


def op2_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import secrets

    return secrets.digest(secrets.scan(table(spark, sf_dir, "documents").select("doc_id", "text")))


def op3_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import neardup

    return neardup.find(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import linededup

    return linededup.digest(linededup.dedup(table(spark, sf_dir, "documents").select("doc_id", "text")))


def op5_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import licenses

    found = licenses.scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base_labels", ",").alias("base_labels"), F.array_join("labels", ",").alias("labels"), "score")


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import pii

    return pii.digest(pii.scan(table(spark, sf_dir, "documents").select("doc_id", "text")))


def op7_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import urlfilter

    return urlfilter.judge(table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict")


def op8_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin._tokenizer_assets import path

    from tagkin.llm import bpe

    return bpe.encode_decode(table(spark, sf_dir, "documents"), path("byte_bpe_50k.json"))


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import decontaminate

    return decontaminate.digest(decontaminate.find(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark")))


def op10_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagkin.llm import media

    found = media.fingerprint(table(spark, sf_dir, "documents"))
    digest = F.sha2(F.concat_ws(";", F.concat_ws(",", F.transform("fp_time", lambda x: x.cast("string"))), F.concat_ws(",", F.transform("fp_code", lambda x: x.cast("string")))), 256)
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", digest.alias("feature"), "n_peaks", F.size("fp_code").cast("long").alias("n_pairs"), "fp_time", "fp_code")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_toxicity, op2_secrets, op3_neardup, op4_lines, op5_licenses, op6_pii, op7_urls, op8_bpe, op9_decontaminate, op10_media)}


def oracle_sql() -> dict[str, str]:
    from tagkin.llm import oracles

    return {"op4_lines": oracles.OP4, "op7_urls": oracles.OP7, "op9_decontaminate": oracles.OP9}
