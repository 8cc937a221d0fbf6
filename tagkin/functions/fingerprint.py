"""The eleven counts of tag keywords by length."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BINS = 11


def length_bins(tokens: Column | str, bins: int = BINS, whole: bool = False) -> Column:
    """Entry b counts keywords of length b, the last one all that are longer. Slashes and attributes don't count.

    ``whole``: for sequences that are no tags, whole tokens count. Every token needs a length, else the fingerprint bounds no distance.
    """
    length = lambda t: F.length(t) if whole else F.length(F.regexp_extract(t, r"^/?([a-z0-9-]*)", 1))
    sizes = F.transform(tokens, lambda t: F.least(length(t), F.lit(bins)))
    # Bound to a name: an expression inside a lambda is worked out anew for every element, here once per bin.
    count = lambda known: F.transform(F.sequence(F.lit(1), F.lit(bins)), lambda b: F.size(F.filter(known, lambda s: s == b)))
    return F.element_at(F.transform(F.array(sizes), count), 1)
