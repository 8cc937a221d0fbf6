"""Places of regular-expression matches inside texts, in DataFrame expressions only.

Matches get a mark on both sides and the text is split at the marks, so the
pieces alternate between what lies outside and inside of matches. Offsets are
the lengths of what comes before, summed block by block, which keeps texts
with very many matches linear enough. Lengths count code points.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

_MARK, _STAND_IN = "\x01", "\x02"
_BLOCK = 64

#: What ``places`` returns.
SPAN = "array<struct<start:int,stop:int,value:string>>"


def pieces(text: Column, pattern: str, only_if: Column | None = None) -> Column:
    """The text cut at the ends of all leftmost, non-overlapping matches; odd entries (from 0) are the matches.

    ``only_if``: a cheaper test that every text with a match passes.
    The mark itself, should the text hold it, is replaced by another control
    character; patterns must not match either of the two.
    """
    clean = F.translate(text, _MARK, _STAND_IN)
    cut = F.split(F.regexp_replace(clean, F.lit(pattern), F.lit(f"{_MARK}$0{_MARK}")), _MARK, -1)
    return cut if only_if is None else F.when(only_if, cut).otherwise(F.array(text))


def places(column: str) -> Column:
    """Start, stop (exclusive) and value of each match, from a column made by ``pieces``."""
    two = 2 * _BLOCK
    return F.expr(f"""
        case when size({column}) < 3 then cast(array() as {SPAN}) else flatten(transform(
            transform(sequence(0, (size({column}) - 2) div {two}), b -> named_struct('b', b, 'at', char_length(array_join(slice({column}, 1, {two} * b), '')))),
            z -> transform(sequence(0, least({_BLOCK}, (size({column}) - 1 - {two} * z.b) div 2) - 1), i -> named_struct(
                'start', z.at + char_length(array_join(slice({column}, {two} * z.b + 1, 2 * i + 1), '')),
                'stop', z.at + char_length(array_join(slice({column}, {two} * z.b + 1, 2 * i + 2), '')),
                'value', {column}[{two} * z.b + 2 * i + 1])))) end
    """)


def of_kind(column: str, kind: str, keep: str = "true") -> Column:
    """Matches as (kind, start, stop), without those failing ``keep``, a SQL test on x.value."""
    return F.expr(f"transform(filter({column}, x -> {keep}), x -> named_struct('kind', '{kind}', 'start', x.start, 'stop', x.stop))")


def in_order(spans: Column, kinds: list[str]) -> Column:
    """Sorted by start, then by the kinds as listed."""
    order = F.array(*map(F.lit, kinds))
    keyed = F.transform(spans, lambda x: F.struct(x["start"].alias("start"), F.array_position(order, x["kind"]).alias("rank"), x["stop"].alias("stop"), x["kind"].alias("kind")))
    return F.transform(F.array_sort(keyed), lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["stop"].alias("stop")))


def joined(spans: Column | str) -> Column:
    """kind:start:stop, comma-joined."""
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["stop"].cast("string"))), ",")
