"""The SQL surface: a distance function, a table function and a grouped clustering function."""

from __future__ import annotations

import html.parser
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from tagkin.functions import distance


class _Tags(html.parser.HTMLParser):
    def __init__(self) -> None:
        super().__init__()
        self.found: list[str] = []

    def handle_starttag(self, tag: str, attrs: list) -> None:
        self.found.append(tag)

    def handle_endtag(self, tag: str) -> None:
        self.found.append("/" + tag)

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        self.found.append(tag)


def register(spark: SparkSession) -> None:
    """SQL names: struct_distance(a, b) over tag arrays; tag_stream(html) as a table of (position, tag).

    The table function goes through a full parser, for pages whose attributes
    hold what the expressions of ``tokens`` take for the end of a tag.
    """
    distance.register(spark)

    @udtf(returnType="position int, tag string")
    class TagStream:
        def eval(self, html: str) -> Iterator[tuple[int, str]]:
            parser = _Tags()
            parser.feed(html or "")
            yield from enumerate(parser.found)

    spark.udtf.register("tag_stream", TagStream)


def cluster_provider(store: DataFrame, k: int = 16, **more) -> DataFrame:
    """Members of the pruned clustering of each provider's pages."""
    from tagkin.operators.kcenter import furthest_first_pruned

    return furthest_first_pruned(store, k, **more)
