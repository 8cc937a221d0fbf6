"""Personal data: strict formats, and further candidates chosen by gradient-boosted trees.

Wide generators propose overlapping spans (obfuscated mail handles, groups of
digits, account codes). Each gets a few small features of its format and of
the words before it. Boosted trees tell personal ones from the rest. What
they learn from is independent of the strict formats: lines written from
fixed patterns, with personal data that no strict format matches and with
dates, order numbers, versions and the like that look alike. Half of those
lines fits the trees, the other half sets each generator's threshold at the
wanted precision; the fit needs only the counts of each feature combination.
Scoring the corpus is a sum of CASE expressions in one pass over the texts.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tagkin.llm import spans as S
from tagkin.llm.shared import unused

BASE = ["email", "ip", "card", "phone"]
ADDED = ["handle", "account", "number"]
KINDS = BASE + ADDED
_PART = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])"
#: The formats looked for. Possessive where nothing could be given back, so that long runs need no stack.
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"
CARD = r"[0-9](?:[\x20-]?+[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
IP_PARTS = rf"^{_PART}(?:\.{_PART}){{3}}$"
#: The generators of further candidates.
GENERATORS = {
    "handle": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{2,64}+\x20?[(\[]at[)\]]\x20?[A-Za-z0-9.-]{2,255}",
    "account": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}(?![A-Za-z0-9])",
    "number": r"(?<![0-9])[(]?[0-9][0-9().\x20/-]{6,40}[0-9](?![0-9])",
}
#: Words before a candidate, by what they announce.
CONTEXT = [r"(?i)\b(?:phone|tel|call|mobil|fax)", r"(?i)\b(?:card|visa|credit|pay)", r"(?i)\b(?:mail|contact|write)", r"(?i)\b(?:ssn|social|passport|iban|account|id)\b"]
FEATURES = ["gen", "digits", "seps", "signs", "plus", "words", "joined"]
ROUNDS, RATE, PRECISION, LEAST = 40, 0.3, 0.95, 20
#: Lines written for training, in equal parts from all patterns.
LINES = 3600
#: Fixed values: (line, is the value in braces personal). 9 stands for a digit, A for a capital, w for a word.
PATTERNS = [
    ("please call {999 9999999} today", True), ("phone: {(999) 999-9999} after six", True), ("my tel {9999/999999}", True), ("mobile {0999 999 9999} is best", True), ("fax {99-9999-9999}", True),
    ("you can call me on {999-999-9999}", True), ("ssn {999-99-9999}", True), ("social security number {999-99-9999} on file", True), ("passport {999999999} was issued", True), ("patient id {999 999 9999}", True),
    ("write to {w.w (at) w.com} soon", True), ("mail {w [at] w.org} now", True), ("contact {w(at)w.net}", True), ("reach me, {w9 (at) w.w.edu} works", True),
    ("iban {AA99999999999999999999}", True), ("pay to account {AA99AAAA99999999999999}", True), ("my account is {AA9999999999999999}", True),
    ("order {99999999} was shipped", False), ("invoice {999999-9999} is open", False), ("version {9.9.99 9} of the tool", False), ("in the years {1999 2999} and on", False), ("total {999.99 999.99} in sum", False),
    ("isbn {999-9-99999-999-9}", False), ("part {AA99AAAAAA999999} in stock", False), ("build {AA99AAAAAAAAAAAA} failed", False), ("scored {(99) 999/999} points", False), ("they met {w (at) w street}", False),
    ("dated {9999/99/99 99.99}", False), ("on {99-99-9999} we met", False), ("a ratio of {99.9999 / 99.9999}", False), ("some {999999999999} rows were read", False), ("pages {999-999 999}", False), ("see chapter {9.9.9.9 99}", False),
    ("he stood {w (at) the.door}", False), ("sensor {99999999} reads less", False), ("lot {99-9999-99} was sold", False),
]


def _strict(work: DataFrame, text: str) -> DataFrame:
    """Adds ``base``."""
    t = F.col(text)
    digit = t.rlike("[0-9]")
    for name, pattern, test in (("email", EMAIL, t.contains("@")), ("ip", IP, digit), ("card", CARD, digit), ("phone", PHONE, t.rlike(r"\+[0-9]"))):
        work = work.withColumn("_p", S.pieces(t, pattern, test)).withColumn(f"_{name}", S.places("_p")).drop("_p")
    digits = "translate(x.value, ' -', '')"
    luhn = f"aggregate(transform(sequence(1, char_length({digits})), i -> (cast(substring({digits}, -i, 1) as int) * (2 - i % 2)) div 10 + (cast(substring({digits}, -i, 1) as int) * (2 - i % 2)) % 10), 0L, (s, d) -> s + d) % 10 = 0"
    card = f"case when char_length({digits}) between 12 and 19 then {luhn} else false end"
    phone = r"char_length(translate(x.value, '+ ().-', '')) between 9 and 15"
    # Raw strings would turn \. around in SQL text, so this test is given as an expression.
    work = work.withColumn("_ip", F.filter("_ip", lambda x: x["value"].rlike(IP_PARTS)))
    return work.withColumn("base", S.in_order(F.concat(S.of_kind("_email", "email"), S.of_kind("_ip", "ip"), S.of_kind("_card", "card", card), S.of_kind("_phone", "phone", phone)), BASE))


def _proposals(work: DataFrame, text: str) -> DataFrame:
    """Adds ``_more``: (kind, start, stop, touches and features) of every candidate. ``touches``: it overlaps a strict one."""
    t = F.col(text)
    tests = {"handle": t.rlike(r"[(\[]at[)\]]"), "account": t.rlike("[A-Z]{2}[0-9]{2}"), "number": t.rlike("[0-9]")}
    parts = []
    for g, (name, pattern) in enumerate(GENERATORS.items()):
        work = work.withColumn("_p", S.pieces(t, pattern, tests[name])).withColumn("_p", S.places("_p"))
        work = work.withColumn(f"_{name}", F.transform("_p", _describer(t, g, name)))
        parts.append(f"_{name}")
    return work.withColumn("_more", F.concat(*parts)).drop("_p", *parts)


def _describer(text: Column, g: int, name: str):
    return lambda x: _describe(x, text, g, name)


def _describe(x: Column, text: Column, g: int, name: str) -> Column:
    value = x["value"]
    before = F.substring(text, F.greatest(x["start"] - 23, F.lit(1)), F.least(x["start"], F.lit(24)))
    after = F.substring(text, x["stop"] + 1, F.lit(1))
    n = F.char_length(F.regexp_replace(value, "[^0-9]", ""))
    seps = F.char_length(F.regexp_replace(value, r"[^ ()./-]", ""))
    digits = F.lit(8)
    for i, most in reversed(list(enumerate((6, 8, 11, 12, 15, 16, 19, 24)))):
        digits = F.when(n <= most, i).otherwise(digits)
    words = F.lit(0)
    for i, pattern in reversed(list(enumerate(CONTEXT))):
        words = F.when(before.rlike(pattern), i + 1).otherwise(words)
    return F.struct(
        F.lit(name).alias("kind"), x["start"].alias("start"), x["stop"].alias("stop"),
        F.exists("base", lambda b: (b["start"] < x["stop"]) & (b["stop"] > x["start"])).alias("touches"),
        F.lit(g).alias("gen"), digits.alias("digits"), F.least(seps, F.lit(4)).alias("seps"),
        (F.when(value.contains(" "), 1).otherwise(0) + F.when(value.contains("."), 2).otherwise(0) + F.when(value.rlike("[()-]"), 4).otherwise(0)).alias("signs"),
        F.when(before.rlike(r"\+[0-9]{0,2}\x20?$"), 1).otherwise(0).alias("plus"), words.alias("words"),
        F.when(before.rlike("[A-Za-z0-9_@.-]$") | after.rlike("[A-Za-z0-9_@]"), 1).otherwise(0).alias("joined"),
    )


class Trees:
    """Boosted trees of depth two: [(feature, cut, left, right)], left where feature <= cut; a branch is a number or such a split. A threshold for each generator, None where none is precise enough."""

    def __init__(self, start: float, trees: list, thresholds: list[float | None]):
        self.start, self.trees, self.thresholds = start, trees, thresholds

    def margin(self, x: np.ndarray) -> np.ndarray:
        def walk(node, rows):
            if not isinstance(node, tuple):
                return np.full(len(rows), node)
            f, cut, a, b = node
            return np.where(rows[:, f] <= cut, walk(a, rows), walk(b, rows))

        return self.start + sum((walk(t, x) for t in self.trees), np.zeros(len(x)))

    def column(self, x: Column) -> Column:
        def walk(node) -> Column:
            if not isinstance(node, tuple):
                return F.lit(float(node))
            f, cut, a, b = node
            return F.when(x[FEATURES[f]] <= int(cut), walk(a)).otherwise(walk(b))

        out = F.lit(float(self.start))
        for t in self.trees:
            out = out + walk(t)
        return out


def _split(x: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int):
    """The tree with the largest gain; leaves are Newton steps."""
    leaf = float(-RATE * g.sum() / (h.sum() + 1.0))
    if not depth:
        return leaf
    best, choice = 1e-9, None
    whole = g.sum() ** 2 / (h.sum() + 1.0)
    for f in range(x.shape[1]):
        for cut in np.unique(x[:, f])[:-1]:
            m = x[:, f] <= cut
            gain = g[m].sum() ** 2 / (h[m].sum() + 1.0) + g[~m].sum() ** 2 / (h[~m].sum() + 1.0) - whole
            if gain > best:
                best, choice = gain, (f, int(cut), m)
    if choice is None:
        return leaf
    f, cut, m = choice
    return (f, cut, _split(x[m], g[m], h[m], depth - 1), _split(x[~m], g[~m], h[~m], depth - 1))


def fit(cells: np.ndarray, yes: np.ndarray, total: np.ndarray, yes2: np.ndarray, total2: np.ndarray) -> Trees:
    """Trees from the counts of one half; of each generator (first feature) the lowest threshold that has PRECISION on the other half, or none."""
    kinds = len(GENERATORS)
    pos, n = yes.sum(), total.sum()
    if pos < LEAST or n - pos < 1:
        return Trees(0.0, [], [None] * kinds)
    start = math.log(pos / (n - pos))
    model = Trees(start, [], [None] * kinds)
    at = np.full(len(cells), start)
    for _ in range(ROUNDS):
        p = 1 / (1 + np.exp(-at))
        tree = _split(cells, total * p - yes, total * p * (1 - p), 2)
        model.trees.append(tree)
        at = model.margin(cells)
    for g in range(kinds):
        mine = np.flatnonzero(cells[:, 0] == g)
        if not len(mine):
            continue
        order = mine[np.argsort(-at[mine], kind="stable")]
        # Cells of one margin stand or fall together.
        last = np.append(np.flatnonzero(np.diff(at[order])), len(order) - 1)
        good, all_ = np.cumsum(yes2[order])[last], np.cumsum(total2[order])[last]
        ok = np.flatnonzero((all_ >= LEAST) & (good >= PRECISION * all_))
        if len(ok):
            model.thresholds[g] = float(at[order][last[ok[-1]]])
    return model


def lines(spark: SparkSession, n: int = LINES, patterns: list[tuple[str, bool]] = PATTERNS) -> DataFrame:
    """(id, text, first, last, yes): lines from the patterns, where the value stands (code points, last exclusive), and whether it is personal. Built in SQL, the same each time."""
    from_hash = lambda salt: F.sha2(F.concat_ws("-", F.lit(salt), "id"), 512)
    base = spark.range(n).select("id", F.pmod("id", F.lit(len(patterns))).cast("int").alias("k"), F.regexp_replace(F.concat(from_hash("d"), from_hash("e")), "[^0-9]", "").alias("d"), F.translate(from_hash("l"), "0123456789", "ghklmnprst").alias("l"))
    base = base.withColumn("line", F.get(F.array(*(F.lit(t) for t, _ in patterns)), F.col("k"))).withColumn("yes", F.get(F.array(*(F.lit(y) for _, y in patterns)), F.col("k")))
    base = base.withColumns({"before": F.substring_index("line", "{", 1), "value": F.regexp_extract("line", r"\{(.*)\}", 1), "after": F.substring_index("line", "}", -1)})

    def fill(c: Column, i: Column) -> Column:
        letter = F.substring("l", i + 1, F.lit(1))
        return F.when(c == "9", F.substring("d", i + 1, F.lit(1))).when(c == "A", F.upper(letter)).when(c == "w", F.substring("l", F.pmod(i * 6, F.lit(120)) + 1, F.lit(6))).otherwise(c)

    made = base.withColumn("made", F.array_join(F.transform(F.split("value", ""), fill), ""))
    first = F.char_length("before")
    return made.select("id", F.concat("before", "made", "after").alias("text"), first.alias("first"), (first + F.char_length("made")).alias("last"), "yes")


def train(spark: SparkSession, n: int = LINES) -> Trees:
    """Trees and thresholds from ``n`` lines; a row per feature combination, some hundreds, comes to the driver."""
    work = lines(spark, n).select(F.col("text").alias("_text"), "id", "first", "last", "yes")
    work = _proposals(_strict(work, "_text"), "_text").select("id", "first", "last", "yes", F.explode("_more").alias("x")).where("not x.touches")
    half = F.pmod(F.xxhash64("id"), F.lit(2))
    yes = F.col("yes") & (F.col("x.start") < F.col("last")) & (F.col("x.stop") > F.col("first"))
    counts = (F.sum(F.when((half == h) & cond, 1).otherwise(0)).alias(f"{name}{h}") for h in (0, 1) for name, cond in (("y", yes), ("n", F.lit(True))))
    c = work.groupBy(*(F.col(f"x.{f}").alias(f) for f in FEATURES)).agg(*counts).orderBy(*FEATURES).collect()
    if not c:
        return Trees(0.0, [], [None] * len(GENERATORS))
    x = np.array([[r[f] for f in FEATURES] for r in c])
    return fit(x, *(np.array([r[k] for r in c], float) for k in ("y0", "n0", "y1", "n1")))


def scan(docs: DataFrame, text_col: str = "text", model: Trees | None = None) -> DataFrame:
    """All columns of ``docs``, ``base`` and ``spans``: arrays of (kind, start, stop) by start and kind.

    Null and empty texts have no spans, an empty table gives no rows; repeated
    rows give equal rows; columns of the two result names are replaced, all
    others stay whatever their name. Of added spans that overlap, the kind
    listed first stays. Offsets count code points. A very long text costs in
    proportion to its length and is held by one task.
    """
    model = model or train(docs.sparkSession)
    docs = docs.drop("base", "spans")
    text = "_text"
    work = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("_row"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias(text))
    work = _proposals(_strict(work, text), text)
    ranks = F.create_map(*(F.lit(x) for pair in zip(ADDED, range(len(ADDED))) for x in pair))

    def passing(x: Column) -> Column:
        least = F.lit(None).cast("double")
        for g, t in enumerate(model.thresholds):
            if t is not None:
                least = F.when(x["gen"] == g, t - 1e-9).otherwise(least)
        return ~x["touches"] & F.coalesce(model.column(x) >= least, F.lit(False))

    work = work.withColumn("_more", F.filter("_more", passing))
    clash = lambda x: F.exists("_more", lambda y: (ranks[y["kind"]] < ranks[x["kind"]]) & (y["start"] < x["stop"]) & (y["stop"] > x["start"]))
    added = F.transform(F.filter("_more", lambda x: ~clash(x)), lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["stop"].alias("stop")))
    return work.select("_row.*", "base", S.in_order(F.concat("base", added), KINDS).alias("spans"))


def redact(found: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds ``redacted``: the text with every span replaced by its kind in brackets."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    done = F.aggregate("spans", F.struct(F.lit("").alias("out"), F.lit(0).alias("at")), lambda s, x: F.when(x["start"] < s["at"], s).otherwise(F.struct(F.concat(s["out"], F.substring(text, s["at"] + 1, x["start"] - s["at"]), F.lit("["), x["kind"], F.lit("]")).alias("out"), x["stop"].alias("at"))))
    r = unused(found, "redacted_to")
    return found.withColumn(r, done).withColumn("redacted", F.concat(F.col(r)["out"], F.substring(text, F.col(r)["at"] + 1, F.char_length(text)))).drop(r)


def digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    def count(kind: str) -> Column:
        return F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return found.select(id_col, *map(count, BASE), F.sha2(S.joined("base"), 256).alias("base_sha256"), S.joined("spans").alias("spans"))
