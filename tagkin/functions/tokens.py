"""Pages to tag sequences, in built-in expressions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What is blanked before tags are cut out, and the tags themselves, in the common subset of the two regexp dialects used.
BLANKED = [r"(?s)<!--.*?-->", r"(?is)<script\b[^>]*>.*?</script\s*>", r"(?is)<style\b[^>]*>.*?</style\s*>"]
FILLED = ["", "<script></script>", "<style></style>"]
KEYWORD = r"<(/?[A-Za-z][A-Za-z0-9-]*)[^>]*>"
WHOLE = r"<(/?[A-Za-z][^>]*)>"


def tag_sequence(html: Column | str, token_mode: str = "keyword", closing: bool = True) -> Column:
    """Tags of a page in order, lower case, text dropped; null pages have no tags.

    ``keyword`` keeps the tag name (and the slash of closing tags), ``full``
    the attributes too. Comments and the bodies of script and style count for
    nothing. An attribute holding ``>`` ends its tag early.
    """
    text = F.coalesce(F.col(html) if isinstance(html, str) else html, F.lit(""))
    for pattern, by in zip(BLANKED, FILLED):
        text = F.regexp_replace(text, pattern, by)
    found = F.regexp_extract_all(text, F.lit(KEYWORD if token_mode == "keyword" else WHOLE), F.lit(1))
    tags = F.transform(found, lambda x: F.lower(x))
    return tags if closing else F.filter(tags, lambda x: ~x.startswith("/"))


def page_size(tokens: Column | str) -> Column:
    return F.size(tokens)


def tag_stream(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """(id, position, tag) of every tag."""
    return pages.select(id_col, F.posexplode(tag_sequence(html_col)).alias("position", "tag"))


def skeletons(pages: DataFrame, provider: Column, id_col: str = "page_id", html_col: str = "html", token_mode: str = "keyword", closing: bool = True) -> DataFrame:
    """The skeleton store: page_id, provider, tok, n, bins. The page itself is not needed any more."""
    from tagkin.functions.fingerprint import length_bins

    tok = pages.select(F.col(id_col).alias("page_id"), provider.alias("provider"), tag_sequence(html_col, token_mode, closing).alias("tok"))
    return tok.withColumn("n", page_size("tok")).withColumn("bins", length_bins("tok"))


def dedupe(store: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """One row per distinct skeleton and key: lowest id, its weight, and a route hash to shuffle by.

    The hash spreads the rows, equality of the tags themselves decides.
    """
    keys = ["provider"] if keys is None else keys
    work = store.withColumn("route", F.xxhash64("tok"))
    return work.groupBy(*keys, "route", "tok").agg(F.min("page_id").alias("page_id"), F.count("*").alias("weight"), F.first("n").alias("n"), F.first("bins").alias("bins"))
