"""Exact Jaccard components over word shingles, by prefix blocks and signature trees.

1.  Each text becomes the set of its distinct 5-word shingles; equal sets
    share one key, so copies collapse to one node before anything is paired.
2.  All shingles get one order, frequent ones last. Two sets with the wanted
    similarity share a shingle among the first few of each, so sets meet in
    the blocks of those prefix shingles and nowhere else. Blocks are split by
    size class, and blocks with the same members are one.
3.  Every block is a signature tree: nodes hold the combined token bitmaps
    and the size range of what is below. A dual traversal from the root drops
    node pairs whose largest possible overlap is too small. Of the pairs that
    are left, those leave the task that span what they connect, likeliest
    first, so a group of alike texts sends as many pairs as it has members.
4.  These pairs are verified on the whole sets. Blocks with a pair that failed
    and others that it stood for are traversed again, now with the components
    known, and send every pair that could still connect two of them.
5.  Components follow by contracting the edges.

Blocks beyond their bound are cut into chunks that share their most central
member; a pair of chunks whose members are connected by then is never built.
Keys and shingles are 64-bit digests. What is broadcast or collected has a
fixed bound: bitmaps of FILTER_BITS, and at most MOST_FREQUENT frequent
shingles (which only steer the order; any order is exact).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagkin.llm import kernels as K
from tagkin.llm.shared import Scratch

SHINGLE, PERCENT = 5, 80
#: Bytes of the smallest signature; a size class from 2^k on has 2^(k+2) bits, two to four for a shingle.
SIG_BYTES = 64
#: Of a block: members and bytes of signatures.
MOST_MEMBERS, MOST_BYTES, FAN_OUT = 2048, 1 << 23, 16
#: Words of signatures that one step of a traversal compares.
SLICE_WORDS = 1 << 19
MOST_FREQUENT, LEAST_FREQUENT = 1 << 20, 16
FILTER_BITS = 26
#: Parts of a packed shuffle, which a task holds one at a time.
LEAST_BUCKETS = 1024
#: Shingles in a piece of a set when it is verified.
PIECE = 4096


def _least(n, percent: int):
    """Shingles that a set of n must share at least."""
    return -(-n * percent // 100)


def _class(n: Column) -> Column:
    """k of the size class 2^k <= n < 2^(k+1)."""
    return F.length(F.bin(n)) - 1


def _largest(n, percent: int):
    """The largest set that one of n can link with."""
    return n * 100 // percent


def sig_bytes(k: int) -> int:
    return max(SIG_BYTES, 1 << max(k - 1, 0))


def sets(batches, id_col: str, text_col: str) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    """(rows, sorted distinct shingle hashes of each)."""
    for rows, data, begin, stop in K.chunks(batches, text_col):
        w = K.words(data, begin, stop, K.NONSPACE)
        all_ = K.shingles(w.hash, SHINGLE)
        out = []
        for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist()):
            if b - a >= SHINGLE:
                out.append(np.unique(all_[a : b - SHINGLE + 1]))
            elif b > a:
                out.append(K.shingles(w.hash[a:b], b - a))
            else:
                out.append(all_[:0])
        yield rows, out


def _key(tokens: np.ndarray) -> int:
    """A digest of the whole set."""
    if not len(tokens):
        return 0
    total = K.mix(tokens ^ np.uint64(0xD6E8FEB86659FD93)).sum(keepdims=True) + np.array([len(tokens) * 0x9E3779B97F4A7C15 & (1 << 64) - 1], np.uint64)
    return int(K.mix(total).view(np.int64)[0])


def _signature(tokens: np.ndarray, percent: int) -> bytes:
    """The bitmap as the largest class that the set has partners in needs it."""
    size = 8 * sig_bytes(_largest(len(tokens), percent).bit_length() - 1)
    bits = np.zeros(size, np.uint8)
    bits[(tokens >> np.uint64(20)) & np.uint64(size - 1)] = 1
    return np.packbits(bits).tobytes()


def _folded(sig: bytes, size: int) -> np.ndarray:
    """A signature of ``size`` bytes from one that is as long or longer."""
    words = np.frombuffer(sig, np.uint64)
    return words if len(sig) == size else np.bitwise_or.reduce(words.reshape(-1, size // 8), axis=0)


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum([len(a) for a in arrays])]).astype(np.int32)
    values = np.concatenate(arrays).view(np.int64) if arrays else np.zeros(0, np.int64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values))


def _prefix(tokens: np.ndarray, percent: int, frequent: np.ndarray, quick: np.ndarray | None) -> np.ndarray:
    n = len(tokens) - _least(len(tokens), percent) + 1
    if quick is None:
        return tokens[:n]
    late = quick[tokens >> np.uint64(44)]
    at = np.flatnonzero(late)
    late[at] = frequent[np.minimum(np.searchsorted(frequent, tokens[at]), len(frequent) - 1)] == tokens[at]
    early = tokens[~late][:n]
    return early if len(early) == n else np.concatenate([early, tokens[late][: n - len(early)]])


def _bitmap(hashes: DataFrame, column: str) -> np.ndarray:
    """A bitmap of the leading FILTER_BITS of a column of hashes; at most 2^(FILTER_BITS-6) words come to the driver."""
    word = F.shiftrightunsigned(column, 64 - FILTER_BITS + 6)
    bit = F.expr(f"shiftleft(1L, cast(shiftrightunsigned(`{column}`, {64 - FILTER_BITS}) & 63 as int))")
    rows = hashes.groupBy(word.alias("w")).agg(F.bit_or(bit).alias("b")).toPandas()
    out = np.zeros(1 << (FILTER_BITS - 6), np.uint64)
    out[rows["w"].to_numpy()] = rows["b"].to_numpy().view(np.uint64)
    return out


def _in_bitmap(hashes: np.ndarray, bitmap: np.ndarray) -> np.ndarray:
    at = hashes >> np.uint64(64 - FILTER_BITS)
    return (bitmap[at >> np.uint64(6)] >> (at & np.uint64(63))) & np.uint64(1) == 1


def _packed(rows: DataFrame, produce, consume, schema: str) -> DataFrame:
    """A shuffle of hashes in packed arrays, by leading bits.

    ``produce`` turns batches into (single, value, several, count): hashes met
    once in a stretch of the input with their value, and those met more
    often, already combined, so that a frequent hash costs one entry a
    stretch. ``consume`` gets all of these of one bucket; many buckets make a
    partition, so one of them is small against a task's memory.
    """
    buckets = max(2 * int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), LEAST_BUCKETS)

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for arrays in produce(batches):
            out: list[tuple] = []
            for kind, (t, v) in enumerate((arrays[:2], arrays[2:])):
                where = (t >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)
                order = np.argsort(where, kind="stable")
                t, v, where = t[order], v[order], where[order]
                at = np.flatnonzero(np.concatenate([[True], where[1:] != where[:-1]])) if len(t) else []
                out += [(int(where[i]), kind, t[i:j].tobytes(), v[i:j].tobytes()) for i, j in zip(at, [*at[1:], len(t)])]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), (pa.int32(), pa.int32(), pa.binary(), pa.binary()))], ["bucket", "kind", "t", "v"])

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            for bucket, kind, t, v in zip(*(c.to_pylist() for c in batch.columns)):
                if bucket != now and held:
                    yield consume(*_collected(held))
                    held = []
                now = bucket
                held.append((kind, t, v))
        if held:
            yield consume(*_collected(held))

    packed = rows.mapInArrow(split, "bucket int, kind int, t binary, v binary")
    return packed.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(gather, schema)


def _collected(held: list[tuple[int, bytes, bytes]]) -> tuple[np.ndarray, ...]:
    join = lambda kind, at, dtype: np.frombuffer(b"".join(h[at] for h in held if h[0] == kind), dtype)
    return join(0, 1, np.uint64), join(0, 2, np.int64), join(1, 1, np.uint64), join(1, 2, np.int64)


#: Entries that a task combines before it sends them.
_STRETCH = 500_000


def _frequent(docs: DataFrame, id_col: str, text_col: str, percent: int) -> np.ndarray:
    """The most frequent shingles of all plain prefixes: those in at least 16 sets or, if these are too many, in more."""

    def produce(batches: Iterator[pa.RecordBatch]):
        held, size = [], 0

        def flush():
            t, n = np.unique(np.concatenate(held), return_counts=True)
            one = n == 1
            return t[one], np.zeros(one.sum(), np.int64), t[~one], n[~one].astype(np.int64)

        for _, found in sets(batches, id_col, text_col):
            for tokens in found:
                if len(tokens):
                    held.append(_prefix(tokens, percent, tokens, None))
                    size += len(held[-1])
            if size > _STRETCH:
                yield flush()
                held, size = [], 0
        if held:
            yield flush()

    def consume(single, _, several, count) -> pa.RecordBatch:
        t, back = np.unique(np.concatenate([single, several]), return_inverse=True)
        n = np.bincount(back, np.concatenate([np.ones(len(single)), count]), len(t)).astype(np.int64)
        keep = n >= LEAST_FREQUENT
        return pa.RecordBatch.from_arrays([pa.array(t[keep].view(np.int64)), pa.array(n[keep])], ["t", "n"])

    scratch = Scratch(docs.sparkSession, "frequent")
    counts = scratch.keep(_packed(docs.select(id_col, text_col), produce, consume, "t long, n long"))
    by = counts.groupBy(F.floor(F.log2("n")).cast("int").alias("k")).agg(F.count("*").alias("c")).collect()
    total, least = 0, None
    for r in sorted(by, key=lambda r: -r["k"]):
        total += r["c"]
        if total > MOST_FREQUENT:
            break
        least = 1 << r["k"]
    out = np.zeros(0, np.uint64) if least is None else np.sort(counts.where(F.col("n") >= least).select("t").toPandas()["t"].to_numpy().view(np.uint64))
    return out


def _shared(rows: DataFrame) -> DataFrame:
    """Prefix shingles held by two different keys at least."""

    def produce(batches: Iterator[pa.RecordBatch]):
        held, size = [], 0

        def flush():
            t, key = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
            order = np.lexsort((key, t))
            t, key = t[order], key[order]
            new = np.concatenate([[True], t[1:] != t[:-1]])
            first = np.flatnonzero(new)
            last = np.append(first[1:], len(t)) - 1
            one = key[first] == key[last]
            return t[first[one]], key[first[one]], t[first[~one]], np.zeros((~one).sum(), np.int64)

        for batch in batches:
            lists = batch.column(1)
            n = np.diff(lists.offsets.to_numpy())
            held.append((lists.flatten().to_numpy().view(np.uint64), np.repeat(batch.column(0).to_numpy(), n)))
            size += len(held[-1][0])
            if size > _STRETCH:
                yield flush()
                held, size = [], 0
        if size:
            yield flush()

    def consume(single, key, several, _) -> pa.RecordBatch:
        order = np.lexsort((key, single))
        t, key = single[order], key[order]
        twice = t[1:][(t[1:] == t[:-1]) & (key[1:] != key[:-1])]
        found = np.unique(np.concatenate([several, twice]))
        return pa.RecordBatch.from_arrays([pa.array(found.view(np.int64))], ["t"])

    return _packed(rows.where("n > 0").select("key", "prefix"), produce, consume, "t long")


def describe(docs: DataFrame, frequent: np.ndarray, id_col: str, text_col: str, percent: int) -> DataFrame:
    """id, text_key, key, n, prefix and signature of every row; rows without words have n = 0 and no prefix."""
    quick = None
    if len(frequent):
        quick = np.zeros(1 << 20, bool)
        quick[frequent >> np.uint64(44)] = True
    shipped = docs.sparkSession.sparkContext.broadcast((frequent, quick))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frequent, quick = shipped.value
        for rows, found in sets(batches, id_col, text_col):
            yield pa.RecordBatch.from_arrays(
                [
                    rows.column(0),
                    rows.column(2),
                    pa.array([_key(t) for t in found], pa.int64()),
                    pa.array([len(t) for t in found], pa.int64()),
                    _lists([_prefix(t, percent, frequent, quick) if len(t) else t for t in found]),
                    pa.array([_signature(t, percent) for t in found], pa.binary()),
                ],
                ["id", "text_key", "key", "n", "prefix", "sig"],
            )

    return docs.select(id_col, text_col, F.xxhash64(text_col).alias("text_key")).mapInArrow(run, f"id {docs.schema[id_col].dataType.simpleString()}, text_key long, key long, n long, prefix array<long>, sig binary")


def _whole_sets(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str, percent: int) -> DataFrame:
    """Pieces of the wanted (key, mark, pieces), from the row whose id has that mark. Bitmaps thin out; whoever joins decides."""
    shipped = docs.sparkSession.sparkContext.broadcast((_bitmap(wanted, "key"), _bitmap(wanted, "mark")))

    def cut(key: int, mark: int, tokens: np.ndarray, pieces: int, out: list) -> None:
        at = np.searchsorted(tokens, (np.arange(1, pieces, dtype=np.uint64) << np.uint64(64 - pieces.bit_length() + 1)) if pieces > 1 else tokens[:0])
        out += [(key, mark, pieces, i, part) for i, part in enumerate(np.split(tokens, at))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys_in, marks_in = shipped.value
        known: set[tuple] = set()  # rows that repeat whole, bounded
        for rows, found in sets(batches, id_col, text_col):
            marks = rows.column(2).to_numpy()
            keep = [i for i in np.flatnonzero(_in_bitmap(marks.view(np.uint64), marks_in)).tolist() if len(found[i])]
            keys = np.array([_key(found[i]) for i in keep], np.int64)
            out: list[tuple] = []
            for at in np.flatnonzero(_in_bitmap(keys.view(np.uint64), keys_in)).tolist():
                tokens = found[keep[at]]
                if (keys[at], marks[keep[at]]) in known:
                    continue
                known.add((keys[at], marks[keep[at]]))
                pieces, last = _pieces(len(tokens)), _pieces(_largest(len(tokens), percent))
                while pieces <= last:
                    cut(keys[at], marks[keep[at]], tokens, pieces, out)
                    pieces *= 2
            if len(known) > 100_000:
                known.clear()
            if out:
                key, mark, pieces, piece, parts = zip(*out)
                yield pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(mark, pa.int64()), pa.array(pieces, pa.int32()), pa.array(piece, pa.int32()), _lists(list(parts))], ["key", "mark", "pieces", "piece", "tokens"])

    return docs.select(id_col, text_col, F.xxhash64(id_col).alias("mark")).mapInArrow(run, "key long, mark long, pieces int, piece int, tokens array<long>")


def _pieces(n: int) -> int:
    """Pieces, by leading bits, that a set is verified in when the larger one of the pair has n shingles."""
    return 1 << max(0, (max(n, 1) // PIECE).bit_length())


def _verified(docs: DataFrame, pairs: DataFrame, nodes: DataFrame, scratch: Scratch, id_col: str, text_col: str, percent: int) -> DataFrame:
    """The pairs (a, b) of keys with sizes an, bn whose sets are similar enough. Large sets meet piece by piece."""
    q = F.floor(F.greatest("an", "bn") / PIECE).cast("long")
    pairs = pairs.withColumn("pieces", F.when(q > 0, F.pow(F.lit(2), F.length(F.bin(q)))).otherwise(1).cast("int"))
    wanted = pairs.select(F.explode(F.array("a", "b")).alias("key"), "pieces").distinct().join(nodes.select("key", "mark"), "key")
    wanted = scratch.keep(wanted, "wanted")
    whole = scratch.keep(_whole_sets(docs, wanted, id_col, text_col, percent).join(wanted, ["key", "mark", "pieces"], "left_semi"), "sets")
    side = lambda x: whole.select(F.col("key").alias(x), "pieces", "piece", F.col("tokens").alias(f"{x}t"))
    both = pairs.join(side("a"), ["a", "pieces"]).join(side("b"), ["b", "pieces", "piece"])
    # Rows that repeat whole bring a piece twice.
    one = both.groupBy("a", "b", "an", "bn", "piece").agg(F.max(F.size(F.array_intersect("at", "bt"))).alias("same"))
    same = one.groupBy("a", "b", "an", "bn").agg(F.sum("same").alias("same"))
    return scratch.keep(same.where(100 * F.col("same") >= percent * (F.col("an") + F.col("bn") - F.col("same"))).select("a", "b"), "links")


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(key, comp) of all ends of the edges (a, b), comp the smallest key, by contraction.

    Each round maps every node to its smallest neighbour and the edges with
    it. Keys are digests, so rounds grow with the logarithm of a component.
    """
    edges = edges.where("a <> b")
    labels = edges.select(F.explode(F.array("a", "b")).alias("key")).distinct().withColumn("comp", F.col("key"))
    left = every = edges.count()
    while left:
        step = edges.select("a", "b").union(edges.select("b", "a")).groupBy("a").agg(F.min("b").alias("to")).select("a", F.least("a", "to").alias("to"))
        step = scratch.keep(step, "step", 2 * left)
        labels = scratch.keep(labels.join(step, labels["comp"] == step["a"], "left").select("key", F.coalesce("to", "comp").alias("comp")), "labels", 2 * every)
        new = edges.join(step.withColumnRenamed("to", "x"), "a").join(step.select(F.col("a").alias("b"), F.col("to").alias("y")), "b")
        edges = scratch.keep(new.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "edges", left)
        left = edges.count()
    return labels


class Forest:
    """Signature trees over many blocks at once, level by level: members by size, FAN_OUT to a node, one root to a block.

    ``comp``: members of one number are known to be connected. ``seen``, when
    a list, gets (level, node pairs met, node pairs left) of every step.
    """

    def __init__(self, block: np.ndarray, n: np.ndarray, sig: np.ndarray, comp: np.ndarray, seen: list | None = None):
        self.order, self.seen = np.lexsort((comp, n, block)), seen
        n, sig, block = n[self.order], sig[self.order], block[self.order]
        self.levels = [(n, n, sig, sig)]
        self.children: list[tuple[np.ndarray, np.ndarray]] = []
        while True:
            first = np.flatnonzero(np.concatenate([[True], block[1:] != block[:-1]]))
            if self.children and len(first) == len(block):
                break
            rank = np.arange(len(block)) - np.repeat(first, np.diff(np.append(first, len(block))))
            at = np.flatnonzero(rank % FAN_OUT == 0)
            lo, hi, any_, all_ = self.levels[-1]
            self.levels.append((np.minimum.reduceat(lo, at), np.maximum.reduceat(hi, at), np.bitwise_or.reduceat(any_, at), np.bitwise_and.reduceat(all_, at)))
            self.children.append((at, np.diff(np.append(at, len(block)))))
            block = block[at]
        self.join(comp)

    def join(self, comp: np.ndarray) -> None:
        c = comp[self.order]
        self.comps = [(c, c)]
        for at, _ in self.children:
            lo, hi = self.comps[-1]
            self.comps.append((np.minimum.reduceat(lo, at), np.maximum.reduceat(hi, at)))

    def _alive(self, level: int, x: np.ndarray, y: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
        """Which node pairs may hold a link between two components, and their largest possible overlaps."""
        lo, hi, any_, all_ = self.levels[level]
        c0, c1 = self.comps[level]
        # 100 * overlap >= percent * (n + m - overlap), first with the sizes alone, then with the bitmaps.
        ok = ((100 + percent) * np.minimum(hi[x], hi[y]) >= percent * (lo[x] + lo[y])) & ~((c0[x] == c1[x]) & (c0[y] == c1[y]) & (c0[x] == c0[y]))
        at = np.flatnonzero(ok)
        x, y = x[at], y[at]
        only = lambda p, q: np.bitwise_count(all_[p] & ~any_[q]).sum(1, dtype=np.int64)
        most = np.minimum(hi[x] - only(x, y), hi[y] - only(y, x))
        left = (100 + percent) * most >= percent * (lo[x] + lo[y])
        ok[at] = left
        if self.seen is not None:
            self.seen.append((level, len(ok), int(left.sum())))
        return ok, most[left]

    def pairs(self, percent: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(x, y, largest possible overlap) of the member pairs of one block that the dual traversal can't exclude, slice by slice."""
        most = max(256, SLICE_WORDS // max(1, self.levels[0][2].shape[1]))
        roots = np.arange(len(self.levels[-1][0]))
        stack = [(len(self.levels) - 1, roots[i : i + most], roots[i : i + most]) for i in range(0, len(roots), most)]
        while stack:
            level, x, y = stack.pop()
            ok, overlap = self._alive(level, x, y, percent)
            x, y = x[ok], y[ok]
            if not len(x):
                continue
            if not level:
                yield self.order[x], self.order[y], overlap
                continue
            begin, size = self.children[level - 1]
            each = size[x] * size[y]
            total = np.cumsum(each)
            at = 0
            while at < len(x):
                to = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + most, "right")))
                e = each[at:to]
                back = np.repeat(np.arange(at, to), e)
                k = np.arange(len(back)) - np.repeat(np.cumsum(e) - e, e)
                a, b = begin[x[back]] + k // size[y[back]], begin[y[back]] + k % size[y[back]]
                keep = a < b if level == 1 else a <= b
                stack.append((level - 1, a[keep], b[keep]))
                at = to

    def spanning(self, percent: int, ok) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(x, y) of a forest over the pairs for which ``ok``(x, y), likeliest first; and for every member, in how many pairs it was the first."""
        n = len(self.order)
        comp, met = np.arange(n), np.zeros(n, np.int64)
        out: list[tuple[int, int]] = []
        size, counted = self.levels[0][0][np.argsort(self.order)], False
        top = comp.tolist()

        def root(i: int) -> int:
            while top[i] != i:
                top[i] = top[top[i]]
                i = top[i]
            return i

        while True:
            best = np.full(n, -1, np.int64)
            for x, y, overlap in self.pairs(percent):
                keep = ok(x, y) & (comp[x] != comp[y])
                x, y, overlap = x[keep], y[keep], overlap[keep]
                if not counted:
                    np.add.at(met, x, 1)
                score = (overlap << 20) // np.maximum(size[x] + size[y] - overlap, 1) << 32
                np.maximum.at(best, x, score + (n - y))
                np.maximum.at(best, y, score + (n - x))
            counted = True
            at = np.flatnonzero(best >= 0)
            if not len(at):
                break
            at = at[np.argsort(-(best[at] >> 32), kind="stable")]
            for x, y in zip(at.tolist(), (n - (best[at] & 0xFFFFFFFF)).tolist()):
                a, b = root(x), root(y)
                if a != b:
                    top[max(a, b)] = min(a, b)
                    out.append((x, y))
            comp = np.array([root(i) for i in range(n)])
            self.join(comp)
        x, y = np.array(out, np.int64).reshape(-1, 2).T
        return x, y, met


#: Of the rows that a traversal reads: block g of size class k, chunks i <= j of which the row is in ``own``.
_ROW = ["k", "g", "i", "j", "own", "key", "n", "sig", "comp", "earlier"]
_PAIR = "k int, g long, i int, j int, a long, b long, an long, bn long, more boolean"


def _traverse(percent: int, again: bool):
    """Over rows sorted by block: candidate pairs of keys, a spanning forest of them or, ``again``, all of them.

    A block that a batch cuts is carried over whole. ``more``: the block has
    pairs that the one sent stands for. Again, a pair leaves in the first of
    its blocks only: where no earlier block of the one is one of the other.
    """

    def work(t: pa.Table) -> pa.RecordBatch | None:
        c = {x: t.column(x).to_numpy() for x in ("k", "g", "i", "j", "own", "key", "n", "comp")}
        k = int(c["k"][0])
        sig = np.stack([_folded(x, sig_bytes(k)) for x in t.column("sig").to_pylist()])
        new = np.concatenate([[0], (np.diff(c["g"]) != 0) | (np.diff(c["i"]) != 0) | (np.diff(c["j"]) != 0)])
        block = np.cumsum(new)
        largest = np.frexp(c["n"].astype(float))[1] - 1 == k

        # A pair belongs to the class of its larger set, and a pair of chunks to one row of each.
        def ok(x: np.ndarray, y: np.ndarray) -> np.ndarray:
            return (largest[x] | largest[y]) & ((c["i"][x] == c["j"][x]) | (c["own"][x] != c["own"][y])) & (c["key"][x] != c["key"][y])

        forest = Forest(block, c["n"], sig, c["comp"] if again else np.arange(len(block)))
        if again:
            found = [(x[o], y[o]) for x, y, o in ((x, y, ok(x, y)) for x, y, _ in forest.pairs(percent))]
            x, y = (np.concatenate([f[i] for f in found]) if found else np.zeros(0, np.int64) for i in (0, 1))
            used = np.unique(np.concatenate([x, y]))
            earlier = dict(zip(used.tolist(), map(frozenset, t.column("earlier").take(pa.array(used)).to_pylist())))
            first = np.fromiter((earlier[p].isdisjoint(earlier[q]) for p, q in zip(x.tolist(), y.tolist())), bool, len(x))
            x, y, more = x[first], y[first], np.zeros(first.sum(), bool)
        else:
            x, y, met = forest.spanning(percent, ok)
            sent, every = np.bincount(block[x], minlength=block[-1] + 1), np.bincount(block, met, block[-1] + 1)
            more = (every > sent)[block[x]]
        if not len(x):
            return None
        flip = c["key"][x] > c["key"][y]
        x, y = np.where(flip, y, x), np.where(flip, x, y)
        return pa.RecordBatch.from_arrays([pa.array(v) for v in (*(c[z][x] for z in ("k", "g", "i", "j")), c["key"][x], c["key"][y], c["n"][x], c["n"][y], more)], [f.split()[0] for f in _PAIR.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            for at in range(0, batch.num_rows, MOST_MEMBERS):
                t = pa.Table.from_batches([batch.slice(at, MOST_MEMBERS)])
                t = t if held is None else pa.concat_tables([held, t])
                k, *other = (t.column(x).to_numpy() for x in ("k", "g", "i", "j"))
                changed = np.logical_or.reduce([np.diff(v) != 0 for v in (k, *other)])
                cut, turn = np.flatnonzero(changed) + 1, np.flatnonzero(np.diff(k)) + 1
                last = int(cut[-1]) if len(cut) else 0
                begin = [0, *turn[turn < last].tolist()]
                for a, b in zip(begin, [*begin[1:], last]):
                    if b > a and (out := work(t.slice(a, b - a))) is not None:
                        yield out
                held = t.slice(last)
        if held is not None and held.num_rows and (out := work(held)) is not None:
            yield out

    return run


def _blocks(members: DataFrame, scratch: Scratch, percent: int) -> DataFrame:
    """(k, g, key, n, c): the members of each block g of size class k and their count. Of blocks with the same members one stays."""
    by = members.select("t", "key", "n", F.explode(F.sequence(_class(F.col("n")), _class(F.floor(F.col("n") * 100 / percent)))).alias("k"))
    # Two digests of 64 bits, of the members in any order.
    of = by.groupBy("t", "k").agg(F.count("*").alias("c"), F.bit_xor(F.xxhash64("key")).alias("x"), F.bit_xor(F.xxhash64("key", F.lit(1))).alias("y"), F.max(_class(F.col("n"))).alias("largest"))
    one = of.where("c > 1 and largest = k").groupBy("k", "c", "x", "y").agg(F.min("t").alias("t"))
    return scratch.keep(by.join(one.select("t", "k", "c"), ["t", "k"]).select("k", F.col("t").alias("g"), "key", "n", "c"), "blocks")


def _most_members() -> Column:
    """Members of a block or chunk of the size class in column k."""
    bytes_ = F.greatest(F.lit(SIG_BYTES), F.pow(F.lit(2), F.greatest(F.col("k") - 1, F.lit(0))))
    return F.greatest(F.lit(2), F.least(F.lit(MOST_MEMBERS), F.floor(F.lit(MOST_BYTES) / bytes_)))


def _candidates(rows: DataFrame, nodes: DataFrame, percent: int, again: bool) -> DataFrame:
    """Pairs from the traversal of rows (k, g, i, j, own, key, n, comp, earlier)."""
    rows = rows.join(nodes.select("key", "sig"), "key").select(*(F.col(c).cast("int") if c in ("k", "i", "j", "own") else F.col(c) for c in _ROW))
    return rows.repartition("k", "g", "i", "j").sortWithinPartitions("k", "g", "i", "j").mapInArrow(_traverse(percent, again), _PAIR)


def _first(blocks: DataFrame, nodes: DataFrame, members: DataFrame, percent: int) -> DataFrame:
    """Spanning pairs of all blocks. Chunks of a large block have its most central member in common: the one in most blocks, as edits bring shingles of their own."""
    most = _most_members()
    own = F.pmod(F.xxhash64("key"), F.ceil(F.col("c") / (most / 2))).cast("int")
    rows = blocks.withColumn("own", F.when(F.col("c") <= most, 0).otherwise(own))
    large = blocks.where(F.col("c") > most)
    if not large.isEmpty():
        degree = members.join(large.select("key").distinct(), "key", "left_semi").groupBy("key").agg(F.count("*").alias("d"))
        middle = large.join(degree, "key").groupBy("k", "g", "c").agg(F.max(F.struct("d", "key", "n")).alias("x"))
        middle = middle.select("k", "g", F.col("x.key").alias("key"), F.col("x.n").alias("n"), "c", F.explode(F.sequence(F.lit(0), (F.ceil(F.col("c") / (most / 2)) - 1).cast("int"))).alias("own"))
        rows = rows.unionByName(middle).distinct()
    rows = rows.withColumns({"i": F.col("own"), "j": F.col("own"), "comp": F.col("key"), "earlier": F.array().cast("array<long>")})
    return _candidates(rows, nodes, percent, False)


def _rest(blocks: DataFrame, nodes: DataFrame, labels: DataFrame, open_: DataFrame, percent: int) -> DataFrame:
    """All pairs of the open blocks (k, g) and of chunked ones that could connect two components."""
    most = _most_members()
    mine = blocks.where(F.col("c") <= most).join(open_, ["k", "g"], "left_semi").unionByName(blocks.where(F.col("c") > most))
    mine = mine.join(labels, "key", "left").withColumn("comp", F.coalesce("comp", "key"))
    by = mine.groupBy("k", "g", "c", "comp").agg(F.count("*").alias("m")).groupBy("k", "g", "c").agg(F.max(F.struct("m", "comp")).alias("x"), F.count("*").alias("comps"))
    rows = mine.join(by.where("comps > 1").select("k", "g", F.col("x.m").alias("m"), F.col("x.comp").alias("main")), ["k", "g"])
    # Chunks of the largest component come first and never meet one another.
    part = lambda n: F.ceil(n / (most / 2)).cast("int")
    inner, outer = F.when(F.col("c") <= most, 0).otherwise(part(F.col("m"))), F.when(F.col("c") <= most, 1).otherwise(part(F.col("c") - F.col("m")))
    at = lambda n: F.pmod(F.xxhash64("key"), n).cast("int")
    rows = rows.withColumns({"inner": inner, "outer": outer})
    rows = rows.withColumn("own", F.when(F.col("c") <= most, 0).when(F.col("comp") == F.col("main"), at(F.col("inner"))).otherwise(F.col("inner") + at(F.col("outer"))))
    start = F.when((F.col("c") > most) & (F.col("comp") == F.col("main")), F.col("inner")).otherwise(0)
    rows = rows.withColumn("other", F.explode(F.sequence(start, F.col("inner") + F.col("outer") - 1)))
    rows = rows.withColumns({"i": F.least("own", "other"), "j": F.greatest("own", "other")})
    # Of each key its blocks in order, as many as its prefix has shingles at most; every row takes the ones before its own along.
    all_ = rows.groupBy("key").agg(F.array_sort(F.collect_set(F.struct("k", "g"))).alias("all"))
    name = F.transform("all", lambda x: F.xxhash64(x["k"], x["g"]))
    rows = rows.join(all_.select("key", name.alias("all")), "key")
    rows = rows.withColumn("earlier", F.slice("all", F.lit(1), F.array_position("all", F.xxhash64("k", "g")).cast("int") - 1))
    return _candidates(rows, nodes, percent, True)


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = PERCENT, text_key: str | None = None) -> DataFrame:
    """id, n_shingles and component_id (smallest id reachable by links) of every row, and with ``text_key`` the text's xxhash64 under that name.

    Null and empty texts, and those without words, have no shingles, link
    with nothing and are their own component; a text with fewer than five
    words is one shingle. Rows with equal sets are linked, repeated ids share
    what their texts link with only as rows; a null id is never the smallest,
    so a component of null ids alone has none. Other columns are not read, an
    empty table gives no rows. A very long text is held by one task as a whole.
    """
    scratch = Scratch(docs.sparkSession, "neardup")
    rows, labels = _labelled(docs, scratch, id_col, text_col, percent)
    own = rows.select("id", "text_key", "key", "n").join(labels, "key", "left").withColumn("comp", F.coalesce("comp", "key"))
    # Written, so that the join below has a plain shuffle on both sides and a large component can be split.
    least = scratch.keep(own.where("n > 0").groupBy("comp").agg(F.min("id").alias("least")), "least")
    out = own.join(least, "comp", "left")
    more = [F.col("text_key").alias(text_key)] if text_key else []
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("least")).otherwise(F.col("id")).alias("component_id"), *more)


def _labelled(docs: DataFrame, scratch: Scratch, id_col: str, text_col: str, percent: int) -> tuple[DataFrame, DataFrame]:
    """The described rows, and (key, comp) of every set that links with another."""
    rows = scratch.keep(describe(docs, _frequent(docs, id_col, text_col, percent), id_col, text_col, percent), "described")
    mark = F.xxhash64("id")
    nodes = scratch.keep(rows.where("n > 0").groupBy("key").agg(F.min(F.struct(mark.alias("m"), "n", "sig")).alias("x")).select("key", F.col("x.m").alias("mark"), "x.n", "x.sig"), "nodes")
    members = _members(rows, scratch)
    blocks = _blocks(members, scratch, percent)
    sent = scratch.keep(_first(blocks, nodes, members, percent), "spanning")
    tested = sent.select("a", "b", "an", "bn").distinct()
    links = _verified(docs, tested, nodes, scratch, id_col, text_col, percent)
    labels = components(links, scratch)
    # A block is open where a pair failed that stood for others.
    open_ = sent.where("more").join(links, ["a", "b"], "left_anti").select("k", "g").distinct()
    rest = scratch.keep(_rest(blocks, nodes, labels, open_, percent).select("a", "b", "an", "bn").distinct().join(tested, ["a", "b"], "left_anti"), "rest")
    if not rest.isEmpty():
        more = _verified(docs, rest, nodes, scratch, id_col, text_col, percent)
        labels = scratch.keep(_joined(labels, more, scratch), "joined")
    return rows, labels


def _joined(labels: DataFrame, more: DataFrame, scratch: Scratch) -> DataFrame:
    """Labels after further links: only the components that these touch are contracted."""
    ends = more.select(F.explode(F.array("a", "b")).alias("key")).distinct()
    labels = labels.unionByName(ends.join(labels, "key", "left_anti").withColumn("comp", F.col("key")))
    of = lambda x: labels.select(F.col("key").alias(x), F.col("comp").alias(f"{x}c"))
    pairs = more.join(of("a"), "a").join(of("b"), "b").where("ac <> bc").select(F.least("ac", "bc").alias("a"), F.greatest("ac", "bc").alias("b")).distinct()
    new = components(scratch.keep(pairs, "between"), scratch).select(F.col("key").alias("old"), F.col("comp").alias("new"))
    return labels.join(new, labels["comp"] == new["old"], "left").select("key", F.coalesce("new", "comp").alias("comp"))


def _members(rows: DataFrame, scratch: Scratch) -> DataFrame:
    """(t, key, n) of every prefix shingle that several keys hold."""
    shared = scratch.keep(_shared(rows), "shared")
    shipped = rows.sparkSession.sparkContext.broadcast(_bitmap(shared, "t"))

    def thin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: set[int] = set()  # copies met before in this task, bounded
        for batch in batches:
            key, lists, size = batch.column(0).to_numpy(), batch.column(1), batch.column(2).to_numpy()
            flat, n = lists.flatten().to_numpy().view(np.uint64), np.diff(lists.offsets.to_numpy())
            new = np.fromiter((k not in known and not known.add(k) for k in key.tolist()), bool, len(key))
            if len(known) > 100_000:
                known.clear()
            keep = _in_bitmap(flat, shipped.value) & np.repeat(new, n)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(key, n)[keep]), pa.array(flat[keep].view(np.int64)), pa.array(np.repeat(size, n)[keep])], ["key", "t", "n"])

    found = rows.where("n > 0").select("key", "prefix", "n").mapInArrow(thin, "key long, t long, n long")
    return scratch.keep(found.join(shared, "t").select("t", "key", "n").distinct(), "members")
