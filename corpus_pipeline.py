"""From raw documents to token ids: five stages, each on everything its predecessor kept."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagkin.llm import bpe, decontaminate, linededup, neardup, toxicity
from tagkin.llm.shared import Scratch, table, unused

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def _judged(docs: DataFrame, added: tuple[str, ...], judge: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """``judge`` on all columns of ``docs``, whatever their names: those called like what it adds are put aside and come back."""
    aside = {c: unused(docs, f"{c}_own") for c in docs.columns if c.lower() in added}
    out = judge(docs.withColumnsRenamed(aside)).drop(*added)
    return out.withColumnsRenamed({v: k for k, v in aside.items()}).select(*docs.columns)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored 0.5 or more go; the model is fitted to the labelled rows among those that came in, without the held-out ones.

    Null and empty texts score 0 and stay, as do all rows where no label of
    either class is left to learn from; a row without id is scored like any
    other; repeated rows stand or fall together.
    """
    model = toxicity.train(docs, table(spark, sf_dir, "labels").where(~toxicity.held_out()))
    return _judged(docs, ("score", "offending"), lambda d: toxicity.score(d, model).where("score < 0.5"))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later repeated runs of lines go from the texts; n_chars, where there is one, follows. Every row stays.

    Null and empty texts stay as they are; a text that is a later run as a
    whole becomes empty; rows that repeat id and text keep the same lines.
    """

    def judge(d: DataFrame) -> DataFrame:
        out = linededup.dedup(d)
        return out.withColumn("n_chars", F.when(F.size("removed") > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars"))) if "n_chars" in d.columns else out

    return _judged(docs, ("n_lines", "removed"), judge)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component the document with the smallest id stays. Rows are told apart by id and text.

    Rows without words (null, empty, blank texts) or without id stay, each of
    them. Where the smallest id stands on several rows of the component, the
    row with the smallest text hash stays and, of rows that repeat id and
    text, the smallest by all columns in order.
    """
    key = unused(docs, "text_key")
    found = Scratch(spark, "kept").keep(neardup.find(docs, text_key=key))
    out = docs.withColumn(key, F.xxhash64("text")).join(found.where("component_id <> doc_id").select("doc_id", key).distinct(), ["doc_id", key], "left_anti")
    first = found.where("n_shingles > 0 and component_id = doc_id")
    several = first.groupBy("doc_id").agg(F.count("*").alias("n"), F.min(key).alias("k")).where("n > 1").select("doc_id", F.col("k"))
    if several.isEmpty():
        return out.select(*docs.columns)
    rest = out.join(first.join(several, "doc_id", "left_semi").select("doc_id", key).distinct(), ["doc_id", key], "left_anti")
    one = out.join(several.select("doc_id", F.col("k").alias(key)), ["doc_id", key], "left_semi").groupBy("doc_id").agg(F.min(F.struct(*docs.columns)).alias("row")).select("row.*")
    return rest.select(*docs.columns).unionByName(one.select(*docs.columns))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents go whose words lie in benchmark windows by a twentieth or more.

    Rows without words stay, whatever their id; repeated rows stand or fall together.
    """
    hits = F.expr("aggregate(hits, 0L, (s, x) -> x - s)")
    bench = table(spark, sf_dir, "benchmark")
    return _judged(docs, ("hits", "items", "n_words"), lambda d: decontaminate.find(d, bench).where(~((hits > 0) & (20 * hits >= F.col("n_words")))))


def to_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Per row doc_id, token count and digests of ids and decoded text; null and empty texts have no tokens, a null id stays null, repeated rows repeat."""
    from tagkin._tokenizer_assets import path

    return bpe.encode_decode(docs, path("byte_bpe_50k.json"))


STAGES: list[tuple[str, Stage]] = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("bpe", to_tokens),
]

#: Training, components and merges are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; every stage's result is written and read again in between."""
    scratch = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
