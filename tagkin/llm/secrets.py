"""Secret scans: fixed formats, and a randomness test battery under length-aware false-discovery control.

Long tokens that mix letters and digits are candidates. Each is read in its
inferred encoding (hexadecimal, base32, alphanumeric, base64) and tested for
being random: chi-squared for an even use of the alphabet, a runs test on
the upper and lower half of the alphabet, and lag-one serial correlation.
The smallest of the three p-values, times three, is the token's p. Random
tokens spread evenly over p; tokens made of words crowd near 0, the more so
the longer they are. So each encoding and length band gets its own cut: from
the counts above one half follows how many random tokens there are, hence
how many of those above any cut are not, and the lowest cut is taken that
keeps those below the wanted share. Everything is DataFrame expressions; the
counts are one small table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagkin.llm import spans as S

KINDS = ["assign", "access", "hex", "random"]
#: The formats looked for.
ASSIGN = r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = "AKIA[A-Z0-9]+"
HEX = "[0-9a-f]+"
TOKEN = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}+={0,2}"
#: The encodings, tried in this order, as (name, pattern, alphabet).
ENCODINGS = [
    ("hex", "^(?:[0-9a-f]+|[0-9A-F]+)$", "0123456789abcdef"),
    ("base32", "^[A-Z2-7]+$", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("alnum", "^[A-Za-z0-9]+$", "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"),
    ("base64", "^.*$", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/-_"),
]
#: Shares of false discoveries allowed, and upper edges of the length bands.
FALSE_SHARE = 0.05
BANDS = (24, 32, 40, 48, 64, 96, 128, 256)
_STEPS = 50


def _encoding(value: Column) -> Column:
    out = F.lit(ENCODINGS[-1][0])
    for name, pattern, _ in reversed(ENCODINGS[:-1]):
        out = F.when(value.rlike(pattern), name).otherwise(out)
    return out


def upper_tail(z: Column) -> Column:
    """P(Z > z) of a standard normal, by the logistic fit 1.5976 z + 0.070566 z^3."""
    z = F.greatest(F.least(z, F.lit(9.0)), F.lit(-9.0))
    return 1 / (1 + F.exp(1.5976 * z + 0.070566 * z * z * z))


def _tests(column: str) -> Column:
    """p of the battery for an array of (start, stop, value); adds enc, band and p."""
    alphabet = "case x.enc " + " ".join(f"when '{n}' then '{a}'" for n, _, a in ENCODINGS) + " end"
    value = "case x.enc when 'hex' then lower(x.value) else rtrim('=', x.value) end"
    symbols = F.expr(f"transform({column}, x -> named_struct('start', x.start, 'stop', x.stop, 'enc', x.enc, 'a', char_length({alphabet}), 's', transform(split({value}, ''), c -> cast(instr({alphabet}, c) - 1 as double))))")
    return symbols


def battery(symbols: Column, size: Column) -> Column:
    """p that this sequence of symbols (doubles from 0) is random over an alphabet of ``size``."""
    n = F.size(symbols).cast("double")
    df = size - 1.0
    squares = F.aggregate(F.array_distinct(symbols), F.lit(0.0), lambda s, x: s + F.pow(F.size(F.filter(symbols, lambda y: y == x)).cast("double"), F.lit(2.0)))
    chi = F.greatest(squares * size / n - n, F.lit(0.0))
    z_chi = (F.pow(chi / df, F.lit(1 / 3)) - (1 - 2 / (9 * df))) / F.sqrt(2 / (9 * df))

    upper = F.aggregate(symbols, F.lit(0.0), lambda s, x: s + F.when(x >= size / 2, 1.0).otherwise(0.0))
    lower = n - upper
    pairs = F.zip_with(F.slice(symbols, 1, F.size(symbols) - 1), F.slice(symbols, 2, F.size(symbols)), lambda x, y: F.struct(x.alias("x"), y.alias("y")))
    pairs = F.filter(pairs, lambda q: q["y"].isNotNull() & q["x"].isNotNull())
    runs = 1 + F.aggregate(pairs, F.lit(0.0), lambda s, q: s + F.when((q["x"] >= size / 2) != (q["y"] >= size / 2), 1.0).otherwise(0.0))
    expected = 2 * upper * lower / n + 1
    spread = (expected - 1) * (expected - 2) / (n - 1)
    z_runs = F.when(spread > 0, (runs - expected) / F.sqrt(spread)).otherwise(9.0)

    mean = F.aggregate(symbols, F.lit(0.0), lambda s, x: s + x) / n
    total = F.aggregate(symbols, F.lit(0.0), lambda s, x: s + (x - mean) * (x - mean))
    lag = F.aggregate(pairs, F.lit(0.0), lambda s, q: s + (q["x"] - mean) * (q["y"] - mean))
    z_serial = F.when(total > 0, (lag / total + 1 / n) * F.sqrt(n)).otherwise(9.0)
    return F.least(F.lit(1.0), 3 * F.least(upper_tail(z_chi), 2 * upper_tail(F.abs(z_runs)), 2 * upper_tail(F.abs(z_serial))))


def _band(length: Column) -> Column:
    out = F.lit(len(BANDS))
    for i in reversed(range(len(BANDS))):
        out = F.when(length <= BANDS[i], i).otherwise(out)
    return out


def candidates(docs: DataFrame, text: str) -> DataFrame:
    """Adds ``random_``: (start, stop, enc, band, p) of every long token with letters and digits."""
    docs = docs.withColumn("_p", S.pieces(F.col(text), TOKEN, F.col(text).rlike("[0-9]")))
    docs = docs.withColumn("_v", S.places("_p")).drop("_p")
    docs = docs.withColumn("_v", F.transform(F.filter("_v", lambda x: x["value"].rlike("[0-9]") & x["value"].rlike("[A-Za-z]")), lambda x: F.struct(x["start"].alias("start"), x["stop"].alias("stop"), x["value"].alias("value"), _encoding(x["value"]).alias("enc"))))
    docs = docs.withColumn("_v", F.when(F.size("_v") > 0, _tests("_v")))
    return docs.withColumn("random_", F.transform("_v", lambda x: F.struct(x["start"].alias("start"), x["stop"].alias("stop"), x["enc"].alias("enc"), _band(x["stop"] - x["start"]).alias("band"), battery(x["s"], x["a"].cast("double")).alias("p")))).drop("_v")


def cuts(found: DataFrame, false_share: float = FALSE_SHARE) -> dict[tuple[str, int], float]:
    """The lowest cut on p of every encoding and length band that keeps the share of non-random tokens above it below ``false_share``.

    Where a band holds too few to tell, the cut of its encoding over all bands
    is used (band -1), then that over all encodings (""). At most encodings x bands x steps counts come to the driver.
    """
    counted = found.select(F.explode("random_").alias("r")).groupBy("r.enc", "r.band", F.least(F.floor(F.col("r.p") * _STEPS), F.lit(_STEPS - 1)).alias("step")).agg(F.count("*").alias("n")).collect()
    by: dict[tuple[str, int], list[int]] = {}
    for r in counted:
        for key in ((r["enc"], r["band"]), (r["enc"], -1), ("", -1)):
            by.setdefault(key, [0] * _STEPS)[r["step"]] += r["n"]
    out = {}
    for key, n in by.items():
        random = sum(n[_STEPS // 2 :]) * 2.0
        for step in range(1, _STEPS // 2 + 1):
            above = sum(n[step:])
            # One more for the chance that the last one counted is not random.
            if above and (above - random * (1 - step / _STEPS) + 1) / (above + 1) <= false_share:
                out[key] = step / _STEPS
                break
    return out


def scan(docs: DataFrame, text_col: str = "text", false_share: float = FALSE_SHARE) -> DataFrame:
    """All columns of ``docs``, ``base`` and ``spans``: arrays of (kind, start, stop), by start and kind.

    Null and empty texts have no spans, an empty table gives no rows; repeated
    rows give equal rows; columns of the two result names are replaced, all
    others stay whatever their name. Offsets count code points; a very long
    text is held by one task. Kinds:
    assign, access, hex (fixed formats), random (the battery; a token that
    overlaps a fixed format is left to that).
    """
    text = "_text"
    docs = docs.drop("base", "spans")
    work = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("_row"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias(text))
    cut = cuts(candidates(work.select(text), text), false_share)
    work = candidates(work, text)
    t = F.col(text)
    for name, pattern, test in (("assign", ASSIGN, t.rlike("[:=]")), ("access", ACCESS, t.contains("AKIA")), ("hex", "[0-9a-f]{24,}", t.rlike("[0-9a-f]{24}"))):
        work = work.withColumn("_p", S.pieces(t, pattern, test)).withColumn(f"_{name}", S.places("_p")).drop("_p")
    work = work.withColumn("_assign", F.filter("_assign", lambda x: F.char_length(F.regexp_extract(x["value"], ASSIGN, 2)) >= 6))
    work = work.withColumn("base", S.in_order(F.concat(S.of_kind("_assign", "assign"), S.of_kind("_access", "access", "char_length(x.value) >= 20"), S.of_kind("_hex", "hex")), KINDS))
    passing = F.lit(False)
    more = F.coalesce(F.col("random_"), F.array().cast("array<struct<start:int,stop:int,enc:string,band:int,p:double>>"))

    def random(x: Column) -> Column:
        test = passing
        for name, _, _ in ENCODINGS:
            for band in range(len(BANDS) + 1):
                least = cut.get((name, band), cut.get((name, -1), cut.get(("", -1))))
                if least is not None:
                    test = test | ((x["enc"] == name) & (x["band"] == band) & (x["p"] >= least))
        return test & ~F.exists("base", lambda b: (b["start"] < x["stop"]) & (b["stop"] > x["start"]))

    added = F.transform(F.filter(more, random), lambda x: F.struct(F.lit("random").alias("kind"), x["start"].alias("start"), x["stop"].alias("stop")))
    work = work.withColumn("spans", S.in_order(F.concat("base", added), KINDS))
    return work.select("_row.*", "base", "spans")


def digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    def count(kind: str) -> Column:
        return F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return found.select(id_col, count("assign"), count("access"), count("hex"), F.sha2(S.joined("base"), 256).alias("base_sha256"), S.joined("spans").alias("spans"))
