"""Line dedup by winnowing: repeated runs of lines go wherever they come again.

Units are the lines that hold words. From each line on, the shortest stretch
of lines with at least ``least_words`` words is a window; so is the shortest
one that ends at each line.

1.  Select: of each window the line with the smallest hash, the first such
    line where several are equal. Windows that overlap mostly select the same
    line, so a text has one fingerprint for every few lines. Equal windows
    select equal lines: two texts with a run of that many words in common
    share a fingerprint inside it, whatever surrounds the run.
2.  Join: fingerprints that stand in one place only are done with. Texts
    without repeats end here.
3.  Extend: from a shared fingerprint both ways to the windows that selected
    it, forwards from their first lines and backwards from their last. Places
    match where the whole extension does, by its hash. A match is never taken
    pair by pair: the first place of an extension, by id, text and line,
    stays, so a line that half of all texts hold costs what its places cost.
4.  Delete: the lines of all later places. Windows that start and end at
    every line overlap, so what goes is exactly the lines inside a run of at
    least ``least_words`` words that stood before, however long the run is.

Everything is DataFrame expressions. Fingerprints are written once, so texts
are read once to find repeats; only hashes and line numbers are shuffled,
and texts move once, to meet their deletions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagkin.llm.shared import Scratch, unused

LEAST_WORDS = 50


def _window(lines: Column, i: Column, least: int, sign: int) -> Column:
    """The window from entry i (from 1) onwards or, with sign -1, backwards: (w, m, h, k), the smallest (hash, line) in it, the hash of all and their number."""
    part = F.slice(lines, i, F.lit(least)) if sign > 0 else F.reverse(F.slice(lines, F.greatest(i - (least - 1), F.lit(1)), F.least(i, F.lit(least))))
    none = F.struct(F.lit((1 << 63) - 1).alias("h"), F.lit((1 << 31) - 1).alias("p"))
    start = F.struct(F.lit(0).alias("w"), none.alias("m"), F.lit(sign).cast("long").alias("h"), F.lit(0).alias("k"))
    step = lambda s, x: F.when(s["w"] >= least, s).otherwise(
        F.struct((s["w"] + x["w"]).alias("w"), F.least(s["m"], F.struct(x["h"].alias("h"), x["p"].alias("p"))).alias("m"), F.xxhash64(s["h"], x["h"]).alias("h"), (s["k"] + 1).alias("k"))
    )
    return F.aggregate(part, start, step)


def _windows(least: int, sign: int) -> Column:
    """Of the lines in ``_l``, every window of one direction: (m, h, first, last). A line that is a window alone is one of the forward ones."""
    lines = F.col("_l")
    at = lambda i: F.get(lines, i - 1)

    def one(i: Column) -> Column:
        long = F.struct(at(i)["w"].alias("w"), F.struct(at(i)["h"].alias("h"), at(i)["p"].alias("p")).alias("m"), F.xxhash64(F.lit(0).cast("long"), at(i)["h"]).alias("h"), F.lit(1).alias("k"))
        short = F.lit(None) if sign < 0 else long
        return F.when(at(i)["w"] >= least, short).otherwise(_window(lines, i, least, sign))

    def ends(s: Column, back: Column) -> Column:
        i = back + 1
        a, b = (i, i + s["k"] - 1) if sign > 0 else (i - s["k"] + 1, i)
        return F.when(s["w"] >= least, F.struct(s["m"].alias("m"), s["h"].alias("h"), at(a)["p"].alias("first"), at(b)["p"].alias("last")))

    every = F.transform(F.transform(F.sequence(F.lit(1), F.size(lines)), one), ends)
    return F.when(F.size(lines) > 0, F.filter(every, lambda x: x.isNotNull()))


def _selected(windows: str, turns: str) -> Column:
    """One entry (m, at) for each line selected, with the windows that selected it. Selected lines only move on, so these adjoin."""
    w, t = F.col(windows), F.col(turns)
    return F.transform(t, lambda i, k: F.struct(F.get(w, i - 1)["m"].alias("m"), F.transform(F.slice(w, i, F.coalesce(F.get(t, k + 1), F.size(w) + 1) - i), lambda x: F.struct(x["h"].alias("h"), x["first"].alias("first"), x["last"].alias("last"))).alias("at")))


def fingerprints(docs: DataFrame, text: str, key: list[str], least: int = LEAST_WORDS) -> DataFrame:
    """key columns, fp (hash of a selected line), line (its number) and at, the windows (h, first, last) that selected it; a row for each direction."""
    words = lambda x: F.size(F.filter(F.split(x, " "), lambda y: y != ""))
    lines = F.transform(F.split(F.col(text), "\n", -1), lambda x, p: F.struct(p.alias("p"), words(x).alias("w"), F.xxhash64(x).alias("h")))
    work = docs.select(*key, F.filter(lines, lambda x: x["w"] > 0).alias("_l"))
    work = work.select(*key, _windows(least, 1).alias("_f"), _windows(least, -1).alias("_b"))

    def turns(w: str) -> Column:
        of = lambda i: F.get(F.col(w), i)["m"]["p"]
        return F.when(F.size(w) > 0, F.filter(F.sequence(F.lit(1), F.size(w)), lambda i: (i == 1) | (of(i - 1) != of(i - 2))))

    work = work.select(*key, "_f", "_b", turns("_f").alias("_ft"), turns("_b").alias("_bt"))
    none = F.lit(None).cast("array<struct<m:struct<h:bigint,p:int>,at:array<struct<h:bigint,first:int,last:int>>>>")
    both = F.array(F.coalesce(_selected("_f", "_ft"), none), F.coalesce(_selected("_b", "_bt"), none))
    work = work.select(*key, F.flatten(F.filter(both, lambda x: x.isNotNull())).alias("_s"))
    # An inner explode would have its filter on the array's size pushed down to the texts, where each entry would split them again.
    rows = work.select(*key, F.explode_outer("_s").alias("_s")).where("_s is not null")
    return rows.select(*key, F.col("_s.m.h").alias("fp"), F.col("_s.m.p").alias("line"), F.col("_s.at").alias("at"))


def repeats(docs: DataFrame, id_col: str, text_col: str, least: int, scratch: Scratch) -> DataFrame:
    """(_id, _k, removed): per text, by id and text hash, the numbers of the lines that stood before."""
    keyed = docs.select(F.col(id_col).alias("_id"), F.xxhash64(text_col).alias("_k"), F.col(text_col).alias("_t")).where(F.col("_t").isNotNull())
    places = scratch.keep(fingerprints(keyed, "_t", ["_id", "_k"], least), "fingerprints")
    spot = F.xxhash64("_id", "_k", "line")
    shared = places.groupBy("fp").agg(F.min(spot).alias("a"), F.max(spot).alias("z")).where("a <> z").select("fp")
    found = scratch.keep(places.join(shared, "fp").select("_id", "_k", F.explode("at").alias("w")).select("_id", "_k", "w.*"), "extended")
    place = F.struct("_id", "_k", "first")
    # Written, so that the join below has a plain shuffle on both sides and a frequent window can be split.
    firsts = scratch.keep(found.groupBy("h").agg(F.min(place).alias("_f"), F.max(place).alias("_z")).where("_f <> _z").select("h", "_f"), "firsts")
    later = found.join(firsts, "h").where(~place.eqNullSafe(F.col("_f")))
    return later.select("_id", "_k", F.explode(F.sequence("first", "last")).alias("p")).groupBy("_id", "_k").agg(F.array_sort(F.collect_set("p")).alias("removed"))


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_words: int = LEAST_WORDS) -> DataFrame:
    """All columns of ``docs`` with the text without its later repeated runs, ``n_lines`` and ``removed`` (line numbers from 0).

    Null texts stay null with no lines, empty texts are one empty line, an
    empty table gives no rows; runs below ``least_words`` stay, blank lines go
    only inside a deleted run. Order is by id (null first), then by text hash,
    then by line; rows that repeat whole, id and text alike, count as one and
    keep the same lines. A text may end up empty; its row stays. Columns of
    the two result names are replaced, all others stay whatever their name. A
    very long text costs in proportion to its lines and is held by one task.
    """
    docs = docs.drop("n_lines", "removed")
    gone = repeats(docs, id_col, text_col, least_words, Scratch(docs.sparkSession, "lines"))
    gid, gk = unused(docs, "gone_id"), unused(docs, "gone_key")
    gone = gone.withColumnsRenamed({"_id": gid, "_k": gk})
    out = docs.join(gone, F.col(id_col).eqNullSafe(F.col(gid)) & (F.xxhash64(text_col) == F.col(gk)), "left").drop(gid, gk)
    lines = F.split(F.col(text_col), "\n", -1)
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), "removed"), lambda i: lines[i])
    text = F.when(F.col("removed").isNull(), F.col(text_col)).otherwise(F.array_join(kept, "\n"))
    n = F.when(F.col(text_col).isNotNull(), F.size(lines)).otherwise(0).cast("long")
    return out.withColumns({"n_lines": n, text_col: text, "removed": F.coalesce("removed", F.array().cast("array<int>"))})


def digest(found: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return found.select(id_col, "n_lines", F.size("removed").cast("long").alias("n_removed"), F.array_join(F.transform("removed", lambda x: x.cast("string")), ",").alias("removed"), F.sha2(F.coalesce(F.col(text_col), F.lit("")), 256).alias("text_sha256"))
