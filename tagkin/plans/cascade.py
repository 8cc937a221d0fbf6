"""The three distances in order of cost, stopped as soon as one is beyond delta.

A Python function inside CASE would see every row. Here its arguments are
null for all pairs that a cheaper tier has settled, so only those that reach
the last tier carry their tags to Python, in one pass over the pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from tagkin.functions import distance as D
from tagkin.plans.state import Written

DELTA = 0.25
#: Centres that may be sent to every task.
MOST_CENTERS = 4_096


def pairs_within(store: DataFrame, key: str = "provider") -> DataFrame:
    """All page pairs i < j of each provider, as columns i, j, na, nb, fa, fb, ta, tb. Quadratic in a provider's pages."""
    side = lambda i, x: store.select(F.col(key), F.col("page_id").alias(i), F.col("n").alias(f"n{x}"), F.col("bins").alias(f"f{x}"), F.col("tok").alias(f"t{x}"))
    return side("i", "a").join(side("j", "b"), key).where("i < j")


#: Sequences of a block at most, and pairs that leave a task at a time.
MOST_PER_BLOCK, AT_ONCE = 2_048, 1 << 18


def dealt_packs(items: DataFrame, per_block: int, group: list[str]) -> DataFrame:
    """([key,] x, y, block and a pack) of ``items`` ([key,] ids, tok): every two blocks x <= y of a key have their packs under x and y.

    A block is one row, its tags numbered, so that little travels however
    often it meets another. Blocks grow with their number, as each travels to
    all others. ``ids``: what a sequence stands for, a list.
    """
    blocks = lambda n: F.ceil(n / F.least(F.lit(MOST_PER_BLOCK), F.greatest(F.lit(per_block), n / 32))).cast("int").alias("blocks")
    if group:
        known = items.join(items.groupBy(*group).agg(blocks(F.count("*"))), group)
    else:
        known = items.crossJoin(F.broadcast(items.agg(F.greatest(F.lit(1), blocks(F.count("*"))).alias("blocks"))))
    known = known.withColumn("block", F.pmod(F.xxhash64("ids"), F.col("blocks")).cast("int"))

    def pack(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        tok, ids = (pa.concat_arrays(table.column(c).chunks) for c in ("tok", "ids"))
        spelt = tok.flatten().dictionary_encode(null_encoding="encode")
        kind = np.uint8 if len(spelt.dictionary) <= 1 << 8 else np.uint16 if len(spelt.dictionary) <= 1 << 16 else np.uint32
        raw = lambda x, t: pa.array([np.asarray(x).astype(t).tobytes()], pa.binary())
        numbers = spelt.indices.to_numpy(zero_copy_only=False)
        columns = [pa.array([spelt.dictionary.to_pylist()], pa.list_(spelt.dictionary.type)), raw(numbers, kind), raw(np.diff(tok.offsets), np.int64), raw(ids.flatten(), np.int64), raw(np.diff(ids.offsets), np.int64)]
        return pa.Table.from_arrays([table.column(c).slice(0, 1) for c in (*group, "block", "blocks")] + columns, names=[*group, "block", "blocks", "tags", "codes", "sizes", "ids", "counts"])

    kinds = "".join(f"{c} {items.schema[c].dataType.simpleString()}, " for c in group)
    packs = known.groupBy(*group, "block").applyInArrow(pack, f"{kinds}block int, blocks int, tags {items.schema['tok'].dataType.simpleString()}, codes binary, sizes binary, ids binary, counts binary")
    dealt = packs.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.withColumns({"x": F.least("block", "other"), "y": F.greatest("block", "other")}).drop("blocks", "other")
    # A number of partitions of its own, as few bytes are much work.
    return dealt.repartition(4 * int(items.sparkSession.conf.get("spark.sql.shuffle.partitions")), *group, "x", "y")


def unpacked(batches: Iterator[pa.RecordBatch]) -> tuple[list[tuple], int, dict]:
    """The one or two packs of a task, by block: (tags as numbers of both, end to end, sizes, ids, end to end, counts); how many kinds of tags; the task's keys. No packs where a block's other one has no rows."""
    rows = sorted((r for b in batches for r in b.to_pylist()), key=lambda r: r["block"])
    if len(rows) < 1 + (rows[0]["x"] < rows[0]["y"]):
        return [], 1, rows[0]
    code, out = {}, []
    for r in rows:
        sizes = np.frombuffer(r["sizes"], np.int64)
        kind = np.dtype(f"u{len(r['codes']) // max(1, int(sizes.sum())) or 1}")
        number = np.array([code.setdefault(t, len(code)) for t in r["tags"]] or [0], np.int64)
        out.append((number[np.frombuffer(r["codes"], kind)], sizes, np.frombuffer(r["ids"], np.int64), np.frombuffer(r["counts"], np.int64)))
    return out, max(1, len(code)), rows[0]


def scores_of_all(sequences: DataFrame, id_col: str, per_block: int = 128, key: str | None = None, both: bool = False, rounded: bool = False) -> DataFrame:
    """([key,] u, v, na, nb, lcs) of all pairs u < v of (id, tok), within each ``key`` if one is named; rows without id pair with nothing.

    Ids are dealt into blocks, of ``per_block`` or more where there are very
    many, and every two blocks meet in one task; pairs leave without their
    sequences. ``both``: every pair in both orders, each aligned anew, and
    each id with itself. ``rounded``: ([key,] u, v, lcs, d), the structural
    distance to six places.
    """
    group = [key] if key else []
    known = sequences.where(F.col(id_col).isNotNull()).select(F.array(F.col(id_col).cast("long")).alias("ids"), "tok", *group)
    fields = "u long, v long, lcs int, d double" if rounded else "u long, v long, na int, nb int, lcs int"
    names = [x.split()[0] for x in fields.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packs, kinds, first = unpacked(batches)
        if not packs:
            return
        left, right = packs[0], packs[-1]
        for one, two in [(left, right)] if len(packs) == 1 or not both else [(left, right), (right, left)]:
            (a, na, i, _), (b, nb, j, _) = one, two
            ends, step = np.r_[0, np.cumsum(na)], max(1, AT_ONCE // len(nb))
            for f in range(0, len(na), step):
                t = min(len(na), f + step)
                score = D.scores_between(a[ends[f] : ends[t]], na[f:t], b, nb, kinds)
                u, v = np.broadcast_to(i[f:t, None], score.shape), np.broadcast_to(j, score.shape)
                if both or len(packs) == 2:
                    take = np.ones(score.shape, bool)
                else:
                    take = u < v
                sizes = [np.broadcast_to(na[f:t, None], score.shape)[take], np.broadcast_to(nb, score.shape)[take]]
                u, v, score = u[take], v[take], score[take]
                if not both:
                    turn = u > v
                    u, v, sizes = np.minimum(u, v), np.maximum(u, v), [np.where(turn, sizes[1], sizes[0]), np.where(turn, sizes[0], sizes[1])]
                cols = [u, v, score, D.rounded(score, np.maximum(*sizes))] if rounded else [u, v, *(x.astype(np.int32) for x in sizes), score]
                keys = [pa.repeat(pa.scalar(first[key], keyed), len(u))] if key else []
                yield pa.RecordBatch.from_arrays([*keys, *map(pa.array, cols)], names=[*group, *names])

    keyed = to_arrow_type(known.schema[key].dataType) if key else None
    return dealt_packs(known, per_block, group).groupBy(*group, "x", "y").applyInArrow(run, f"{key} {known.schema[key].dataType.simpleString()}, {fields}" if key else fields)


def classes(store: DataFrame, id_col: str = "page_id", key: str = "provider", more: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """(heads, members), written: equal sequences of one ``key`` are one class.

    ``heads``: key, cls, tok and ``more`` (columns that follow from the
    sequence), one row a class. ``members``: key, id and cls of every row that
    has an id and a key; the others pair with nothing.
    """
    kept, more = Written(store.sparkSession, "classes"), more or []
    known = kept.keep(store.where(F.col(id_col).isNotNull() & F.col(key).isNotNull()).select(key, id_col, "tok", *more).withColumn("route", F.xxhash64("tok")))
    # The hash spreads the rows, equality of the sequences decides.
    heads = known.groupBy(key, "route", "tok").agg(*(F.first(c).alias(c) for c in more)) if more else known.select(key, "route", "tok").distinct()
    heads = kept.keep(heads.withColumn("cls", F.monotonically_increasing_id()))
    return heads.drop("route"), kept.keep(known.join(heads.select(key, "route", "tok", "cls"), [key, "route", "tok"]).select(key, id_col, "cls"))


def class_scores(heads: DataFrame, key: str = "provider") -> DataFrame:
    """(key, u, v, na, nb, lcs) of all pairs of classes u < v of each key, and of each class with itself."""
    own = heads.select(key, F.col("cls").alias("u"), F.col("cls").alias("v"), *(F.size("tok").alias(x) for x in ("na", "nb", "lcs")))
    return scores_of_all(heads.select("cls", "tok", key), "cls", key=key).unionByName(own)


def class_weights(members: DataFrame, id_col: str = "page_id", key: str = "provider") -> tuple[DataFrame, DataFrame | None]:
    """((cls, weight), (u, v, same)): rows of each class, and how many of the row pairs of two classes bear one id, which is no pair. None where ids don't repeat."""
    weights = members.groupBy("cls").agg(F.count("*").alias("weight"))
    again = members.groupBy(key, id_col).agg(F.count("*").alias("c")).where("c > 1").select(key, id_col)
    if again.isEmpty():
        return weights, None
    some = members.join(again, [key, id_col]).groupBy(key, id_col, "cls").agg(F.count("*").alias("c"))
    side = lambda i, c: some.select(key, id_col, F.col("cls").alias(i), F.col("c").alias(c))
    pairs = F.when(F.col("u") == F.col("v"), F.expr("ca * (ca - 1) div 2")).otherwise(F.col("ca") * F.col("cb"))
    return weights, side("u", "ca").join(side("v", "cb"), [key, id_col]).where("u <= v").groupBy("u", "v").agg(F.sum(pairs).alias("same"))


def weighted_pairs(store: DataFrame, key: str = "provider") -> DataFrame:
    """(r, f, d, weight): the distances of all pairs i < j of each provider, each pair of classes once, with the number of page pairs that it stands for."""
    heads, members = classes(store, key=key, more=["bins"])
    weights, same = class_weights(members, key=key)
    info = heads.select("cls", "bins").join(weights, "cls")
    side = lambda i, x: info.select(F.col("cls").alias(i), F.col("bins").alias(f"f{x}"), F.col("weight").alias(f"w{x}"))
    pairs = with_bounds(class_scores(heads, key).join(side("u", "a"), "u").join(side("v", "b"), "v")).withColumn("d", D.d_struct(F.col("lcs"), F.col("na"), F.col("nb")))
    weight = F.when(F.col("u") == F.col("v"), F.expr("wa * (wa - 1) div 2")).otherwise(F.col("wa") * F.col("wb"))
    if same is not None:
        pairs, weight = pairs.join(same, ["u", "v"], "left"), weight - F.coalesce("same", F.lit(0))
    return pairs.withColumn("weight", weight).where("weight > 0").select("r", "f", "d", "weight")


def shapes(heads: DataFrame, key: str = "provider") -> tuple[DataFrame, DataFrame]:
    """(classes, shapes), written: equal sequences of all keys are one shape.

    ``classes``: key, cls, n and shape of every class. ``shapes``: shape and
    tok, its tags as numbers. Tags are numbered in one task, which gets every
    tag once.
    """
    kept = Written(heads.sparkSession, "shapes")
    one = kept.keep(heads.select(F.xxhash64("tok").alias("route"), "tok").distinct().withColumn("shape", F.monotonically_increasing_id()))
    tags = one.select(F.explode("tok").alias("tag")).distinct().select("tag", F.row_number().over(Window.orderBy("tag")).alias("number"))
    spelt = one.select("shape", F.posexplode("tok").alias("at", "tag")).join(tags, "tag").groupBy("shape").agg(F.array_sort(F.collect_list(F.struct("at", "number"))).alias("x"))
    numbered = one.select("shape").join(spelt.select("shape", F.col("x.number").alias("tok")), "shape", "left")
    classes = heads.withColumn("route", F.xxhash64("tok")).join(one, ["route", "tok"]).select(key, "cls", F.size("tok").alias("n"), "shape")
    return kept.keep(classes), kept.keep(numbered.select("shape", F.coalesce("tok", F.array().cast("array<int>")).alias("tok")))


def middles(classes: DataFrame, shapes: DataFrame, key: str = "provider") -> DataFrame:
    """(p, q, ends, short, long) of every two shapes p < q that meet within a key: what they begin and end with alike, and the rest of both by size.

    An alignment may always match equal ends, so the score of the whole is
    ``ends`` and that of the rests. Many pairs differ in the same rests.
    """
    side = lambda x: classes.select(key, F.col("shape").alias(x))
    pairs = side("p").join(side("q"), key).where("p < q").select("p", "q").distinct()
    tok = lambda x, to: shapes.select(F.col("shape").alias(x), F.col("tok").alias(to))
    # A number of partitions of its own, as Spark sizes them by bytes and these few bytes are much work.
    parts = int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    both = pairs.join(tok("p", "a"), "p").join(tok("q", "b"), "q").repartition(parts, "p", "q")
    cut = both.withColumn("start", D.common_start(F.col("a"), F.col("b")))
    rest = lambda x: F.reverse(F.slice(x, F.col("start") + 1, F.size(x))).alias(x)
    cut = cut.select("p", "q", "start", rest("a"), rest("b"))
    cut = cut.withColumn("end", D.common_start(F.col("a"), F.col("b")))
    # Rests stay reversed, both of them, which is the same to an alignment.
    rest = lambda x: F.slice(x, F.col("end") + 1, F.size(x)).alias(x)
    cut = cut.select("p", "q", (F.col("start") + F.col("end")).alias("ends"), rest("a"), rest("b"))
    sized = lambda x: F.struct(F.size(x).alias("n"), F.col(x).alias("tok"))
    return cut.select("p", "q", "ends", F.least(sized("a"), sized("b")).alias("s"), F.greatest(sized("a"), sized("b")).alias("l")).select("p", "q", "ends", F.col("s.tok").alias("short"), F.col("l.tok").alias("long"))


def fold_scores(heads: DataFrame, key: str = "provider") -> DataFrame:
    """(u, v, na, nb, lcs) of all pairs of classes u < v of each key by built-in expressions, and of each class with itself.

    Only what is left of two shapes without equal ends is aligned, equal rests once.
    """
    kept = Written(heads.sparkSession, "fold")
    known, shape = shapes(heads, key)
    cut = kept.keep(middles(known, shape, key))
    parts = int(heads.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rests = cut.where(F.size("short") > 0).select("short", "long").distinct()
    masks = kept.keep(rests.select("long").distinct().repartition(parts, "long").withColumn("places", D.fold_masks(F.col("long"))))
    scored = kept.keep(rests.join(masks, "long").repartition(parts, "short", "long").select("short", "long", D.fold_score(F.col("long"), F.col("short"), F.col("places")).cast("int").alias("score")))
    by_shape = kept.keep(cut.join(scored, ["short", "long"], "left").select("p", "q", (F.col("ends") + F.coalesce("score", F.lit(0))).alias("lcs")))
    side = lambda c, x: known.select(key, F.col("cls").alias(c), F.col("n").alias(f"n{x}"), F.col("shape").alias(f"s{x}"))
    met = side("u", "a").join(side("v", "b"), key).where("u < v").withColumns({"p": F.least("sa", "sb"), "q": F.greatest("sa", "sb")})
    own = known.select(F.col("cls").alias("u"), F.col("cls").alias("v"), *(F.col("n").alias(x) for x in ("na", "nb", "lcs")))
    return met.join(by_shape, ["p", "q"]).select("u", "v", "na", "nb", "lcs").unionByName(own)


#: Rows of a class that are written out against as many of another at a time.
PER_CHUNK = 256


def lists(members: DataFrame, id_col: str) -> DataFrame:
    """(cls, chunk, ids): the rows of each class in lists of about PER_CHUNK."""
    chunks = members.groupBy("cls").agg(F.ceil(F.count("*") / PER_CHUNK).cast("int").alias("chunks"))
    return members.join(chunks, "cls").groupBy("cls", F.pmod(F.xxhash64(id_col), F.col("chunks")).alias("chunk")).agg(F.collect_list(id_col).alias("ids"))


def expand(scored: DataFrame, members: DataFrame, id_col: str = "page_id", i: str = "i", j: str = "j") -> DataFrame:
    """Every pair i < j of members from scored pairs (u, v) of classes, each class with itself among them; other columns of ``scored`` follow.

    Ids travel in lists of about PER_CHUNK, so what is shuffled grows with the pairs of lists and not with the pairs of rows.
    """
    written = lists(members, id_col)
    side = lambda c, x: written.select(F.col("cls").alias(c), F.col("chunk").alias(f"{x}c"), F.col("ids").alias(x))
    rest = [c for c in scored.columns if c not in ("u", "v")]
    both = scored.select("u", "v", *rest).join(side("u", "_a"), "u").join(side("v", "_b"), "v").withColumn("_own", F.col("u") == F.col("v"))
    # Dealt out by the lists, in a number of its own: a class with many copies would else be one task, and few bytes of lists make many rows.
    both = both.repartition(int(members.sparkSession.conf.get("spark.sql.shuffle.partitions")), "u", "v", "_ac", "_bc")
    both = both.select("_own", "_b", F.explode("_a").alias("_i"), *rest).select("_own", "_i", F.explode("_b").alias("_j"), *rest)
    both = both.where(F.when(F.col("_own"), F.col("_i") < F.col("_j")).otherwise(F.col("_i") != F.col("_j")))
    return both.select(F.least("_i", "_j").alias(i), F.greatest("_i", "_j").alias(j), *rest)


def pairs_by_lists(heads: DataFrame, members: DataFrame, id_col: str = "page_id", key: str = "provider", i: str = "i", j: str = "j", per_block: int = 32) -> DataFrame:
    """(i, j, lcs, d), d to six places, of every pair i < j of members within each key.

    As ``expand`` over ``class_scores``, but no scores of classes are written
    and joined: a task aligns two blocks of lists and sends a list with all
    lists of one score and size at a time.
    """
    items = lists(members, id_col).join(heads.select("cls", "tok", key), "cls").select(key, F.transform("ids", lambda x: x.cast("long")).alias("ids"), "tok")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packs, kinds, _ = unpacked(batches)
        if not packs:
            return
        (a, na, u, cu), (b, nb, v, cv) = packs[0], packs[-1]
        to_a, to_u, to_v = (np.r_[0, np.cumsum(x)] for x in (na, cu, cv))
        scaled = int(nb.max()) + int(na.max()) + 1
        step = max(1, AT_ONCE // int(to_v[-1]))

        def batch(left: list, right: list, lcs: np.ndarray, d: np.ndarray) -> pa.RecordBatch:
            listed = lambda x: pa.ListArray.from_arrays(np.r_[0, np.cumsum([len(y) for y in x])].astype(np.int32), np.concatenate(x))
            return pa.RecordBatch.from_arrays([listed(left), listed(right), pa.array(lcs.astype(np.int32)), pa.array(d)], names=["a", "b", "lcs", "d"])

        for f in range(0, len(na), step):
            t = min(len(na), f + step)
            score = D.scores_between(a[to_a[f] : to_a[t]], na[f:t], b, nb, kinds)
            most = np.maximum(na[f:t, None], nb)
            left, right, got = [], [], []
            for p in range(f, t):
                q = np.arange(p + 1 if len(packs) == 1 else 0, len(nb))
                kind = score[p - f, q].astype(np.int64) * scaled + most[p - f, q]
                order = np.argsort(kind, kind="stable")
                q, kind = q[order], kind[order]
                if len(q):
                    # Right ids in the order of their lists' scores, then cut where the score or size changes.
                    n = cv[q]
                    ids = v[np.repeat(to_v[q] - np.cumsum(n) + n, n) + np.arange(n.sum())]
                    first = np.flatnonzero(np.r_[True, kind[1:] != kind[:-1]])
                    right += np.split(ids, np.cumsum(n)[first[1:] - 1])
                    left += [u[to_u[p] : to_u[p + 1]]] * len(first)
                    got.append(kind[first])
                if len(packs) == 1:
                    own = u[to_u[p] : to_u[p + 1]]
                    left += [own[k : k + 1] for k in range(len(own) - 1)]
                    right += [own[k + 1 :] for k in range(len(own) - 1)]
                    got.append(np.full(len(own) - 1, na[p] * scaled + na[p]))
            if left:
                lcs, size = np.divmod(np.concatenate(got), scaled)
                yield batch(left, right, lcs, D.rounded(lcs, size))

    sent = dealt_packs(items, per_block, [key]).groupBy(key, "x", "y").applyInArrow(run, "a array<long>, b array<long>, lcs int, d double")
    both = sent.select("b", F.explode("a").alias("_i"), "lcs", "d").select("_i", F.explode("b").alias("_j"), "lcs", "d").where("_i <> _j")
    return both.select(F.least("_i", "_j").alias(i), F.greatest("_i", "_j").alias(j), "lcs", "d")


def with_bounds(pairs: DataFrame) -> DataFrame:
    """Adds r and f."""
    c = F.col
    return pairs.withColumns({"r": D.d_size(c("na"), c("nb")), "f": D.d_fingerprint(c("fa"), c("fb"), c("na"), c("nb"))})


def with_struct(pairs: DataFrame) -> DataFrame:
    """Adds lcs and d for every pair."""
    c = F.col
    return pairs.withColumn("lcs", D.align_score("ta", "tb")).withColumn("d", D.d_struct(c("lcs"), c("na"), c("nb")))


def d_capped(pairs: DataFrame, delta: float = DELTA) -> DataFrame:
    """Adds capped and tier: the first of r, f beyond delta, else d."""
    c = F.col
    work = with_bounds(pairs).withColumn("tier", F.when(c("r") > delta, "R").when(c("f") > delta, "F").otherwise("D"))
    open_ = lambda x: F.when(c("tier") == "D", c(x))
    work = work.withColumn("_s", D.align_score(open_("ta"), open_("tb")))
    return work.withColumn("capped", F.when(c("tier") == "R", c("r")).when(c("tier") == "F", c("f")).otherwise(D.d_struct(c("_s"), c("na"), c("nb")))).drop("_s")


def d_if_closer(pairs: DataFrame, current: str) -> DataFrame:
    """Adds closer: d where it is below the column ``current``, else null; bounds settle what they can without d."""
    c = F.col
    work = with_bounds(pairs)
    open_ = (c("r") < c(current)) & (c("f") < c(current))
    work = work.withColumn("_s", D.align_score(F.when(open_, c("ta")), F.when(open_, c("tb"))))
    d = D.d_struct(c("_s"), c("na"), c("nb"))
    return work.withColumn("closer", F.when(open_ & (d < c(current)), d)).drop("_s")


def where_near(pairs: DataFrame, delta: float = DELTA) -> DataFrame:
    """Pairs with d <= delta, the cheap bounds first."""
    return d_capped(pairs, delta).where((F.col("tier") == "D") & (F.col("capped") <= delta))


def where_far(pairs: DataFrame, delta: float = DELTA) -> DataFrame:
    return d_capped(pairs, delta).where(F.col("capped") > delta)


def size_band(n: Column, delta: float) -> Column:
    """Bands on the log of the size: sizes within the ratio 1 - delta are at most one band apart."""
    return F.floor(F.log(F.greatest(n, F.lit(1)).cast("double")) / F.lit(-math.log(1 - delta)) + F.lit(1e-9)).cast("int")


def size_band_pairs(store: DataFrame, delta: float = DELTA) -> DataFrame:
    """(i, j, r) of all pages i < j with r <= delta, joined by size bands instead of all with all.

    Both sides are keyed by band; one of them is laid into its two neighbours too. Empty pages only pair among themselves.
    """
    a = store.select(F.col("page_id").alias("i"), F.col("n").alias("na"), F.explode(F.array(*(size_band(F.col("n"), delta) + k for k in (-1, 0, 1)))).alias("band"))
    b = store.select(F.col("page_id").alias("j"), F.col("n").alias("nb"), size_band(F.col("n"), delta).alias("band"))
    r = D.d_size(F.col("na"), F.col("nb"))
    return a.join(b, "band").where("i < j").withColumn("r", r).where(F.col("r") <= delta + 1e-12).select("i", "j", "r")


def nearest_center(store: DataFrame, centers: DataFrame, key: str | None = None) -> DataFrame:
    """(page_id, center_id, d) of every page; ties to the lowest centre.

    With ``key`` a page meets its own provider's centres only, in a join that
    Spark sizes, and pages of providers without centres are left out. Without
    it ``centers`` is one list for all pages, of ``MOST_CENTERS`` rows at most.
    """
    side = lambda df, i, x: df.select(*([key] if key else []), F.col("page_id").alias(i), F.col("n").alias(f"n{x}"), F.col("bins").alias(f"f{x}"), F.col("tok").alias(f"t{x}"))
    pages, heads = side(store, "j", "b"), side(centers, "i", "a")
    if key:
        pairs = pages.join(heads, key)
    else:
        if heads.limit(MOST_CENTERS + 1).count() > MOST_CENTERS:
            raise ValueError(f"more than {MOST_CENTERS} centres for all pages alike: name the column that tells which belong to a page")
        pairs = pages.crossJoin(F.broadcast(heads))
    best = with_struct(pairs).groupBy("j").agg(F.min(F.struct("d", "i")).alias("m"))
    return best.select(F.col("j").alias("page_id"), F.col("m.i").alias("center_id"), F.col("m.d").alias("d"))
