"""Benchmark decontamination as a prefix-filtered set join with exact, item-sized windows.

A benchmark item is cut into windows (13 consecutive words, or the whole item
when it is shorter), a window into shingles of up to three words. All
shingles are ordered by how often they occur in the whole corpus. A document
holds a window only if it holds every shingle of it, so the rarest one is a
sufficient prefix: documents are joined with the windows by that single
shingle. The shingle's place fixes where the window would have to begin,
which gives the positional bound, and the text's word count the length
bound; what is left is verified word by word.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagkin.llm import kernels as K

WINDOW, SHINGLE = 13, 3
#: Benchmark text shipped to the executors at once; larger benchmarks go in several blocks.
BLOCK_BYTES = 16 << 20
_FILTER_BITS = 22


class Windows:
    """The windows of one block of benchmark items, grouped by length."""

    def __init__(self, items: list[tuple[str, bytes]], size: int = WINDOW, shingle: int = SHINGLE):
        self.names = [name for name, _ in items]
        raw = np.frombuffer(b"".join(t for _, t in items), np.uint8)
        stop = np.cumsum([len(t) for _, t in items], dtype=np.int64)
        w = K.words(raw, np.concatenate([[0], stop[:-1]]).astype(np.int64), stop, K.ALNUM)
        self.groups: dict[int, dict] = {}
        counts = np.diff(w.first)
        for length in sorted({int(min(c, size)) for c in counts if c}):
            g = min(shingle, length)
            starts, owner = [], []
            for i, c in enumerate(counts):
                if min(c, size) == length and c:
                    n = c - length + 1
                    starts.append(w.first[i] + np.arange(n))
                    owner.append(np.full(n, i))
            starts, owner = np.concatenate(starts), np.concatenate(owner)
            full = K.shingles(w.hash, length)[starts]
            # Equal windows of several items share one entry.
            keys, back = np.unique(full, return_inverse=True)
            first = np.full(len(keys), -1)
            first[back[::-1]] = starts[::-1]
            parts = K.shingles(w.hash, g)[first[:, None] + np.arange(length - g + 1)]
            owners = np.unique(np.stack([back, owner], 1), axis=0)
            self.groups[length] = {
                "g": g, "keys": keys, "parts": parts, "tokens": np.unique(parts),
                "owners": owners[:, 1], "from": np.searchsorted(owners[:, 0], np.arange(len(keys) + 1)),
                "words": [w.text(s, s + length) for s in first],
            }

    def index(self, counts: dict[int, np.ndarray]) -> None:
        """Choose each window's rarest shingle (ties: lowest hash) and post the window under it."""
        for length, group in self.groups.items():
            rank = np.empty(len(group["tokens"]), np.int64)
            rank[np.lexsort((group["tokens"], counts[length]))] = np.arange(len(rank))
            place = rank[np.searchsorted(group["tokens"], group["parts"])].argmin(1)
            prefix = group["parts"][np.arange(len(place)), place]
            order = np.argsort(prefix, kind="stable")
            tokens, begin = np.unique(prefix[order], return_index=True)
            group |= {"prefix": tokens, "post_from": np.append(begin, len(order)), "post": order, "place": place[order]}
            del group["parts"]


def _filter(tokens: np.ndarray) -> np.ndarray:
    out = np.zeros(1 << _FILTER_BITS, bool)
    out[tokens >> np.uint64(64 - _FILTER_BITS)] = True
    return out


def _look_up(hashes: np.ndarray, tokens: np.ndarray, quick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place in hashes, place in tokens) of all hashes that are tokens; tokens are sorted."""
    at = np.flatnonzero(quick[hashes >> np.uint64(64 - _FILTER_BITS)])
    k = np.searchsorted(tokens, hashes[at])
    ok = tokens[np.minimum(k, len(tokens) - 1)] == hashes[at]
    return at[ok], k[ok]


def _count(shipped, text_col: str):
    """Per block of rows: how many texts hold each shingle of the windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        windows: Windows = shipped.value
        quick = {n: _filter(g["tokens"]) for n, g in windows.groups.items()}
        sums = {n: np.zeros(len(g["tokens"]), np.int64) for n, g in windows.groups.items()}
        for _, data, begin, stop in K.chunks(batches, text_col):
            w = K.words(data, begin, stop, K.ALNUM)
            by_size = {g: K.shingles(w.hash, g) for g in {x["g"] for x in windows.groups.values()}}
            for n, group in windows.groups.items():
                h = by_size[group["g"]]
                at, k = _look_up(h, group["tokens"], quick[n])
                whole = w.doc[at] == w.doc[at + group["g"] - 1]
                seen = np.unique(w.doc[at[whole]] * len(group["tokens"]) + k[whole])
                sums[n] += np.bincount(seen % len(group["tokens"]), minlength=len(group["tokens"]))
        for n, s in sums.items():
            k = np.flatnonzero(s)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), n), pa.int32()), pa.array(k, pa.int32()), pa.array(s[k], pa.int64())], ["length", "k", "n"])

    return run


def _matches(w: K.Words, group: dict, length: int, quick: np.ndarray, by_size: dict) -> tuple[np.ndarray, np.ndarray]:
    """(first word, window) of all verified occurrences in the chunk."""
    at, k = _look_up(by_size[group["g"]], group["prefix"], quick)
    n = group["post_from"][k + 1] - group["post_from"][k]
    at = np.repeat(at, n)
    post = np.repeat(group["post_from"][k], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    start = at - group["place"][post]
    window = group["post"][post]
    # Bounds: the window has to lie inside the text that holds its prefix.
    doc = w.doc[at]
    ok = (start >= w.first[doc]) & (start + length <= w.first[doc + 1])
    start, window = start[ok], window[ok]
    if not len(start):
        return start, window
    run = K.shingles(w.hash, length)
    ok = run[start] == group["keys"][window]
    start, window = start[ok], window[ok]
    ok = np.fromiter((w.text(s, s + length) == group["words"][v] for s, v in zip(start.tolist(), window.tolist())), bool, len(start))
    return start[ok], window[ok]


def _scan(shipped, text_col: str, names: list[str]):
    """Adds what this block finds to ``hits`` (flat first/last pairs of merged word ranges) and ``items``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        windows: Windows = shipped.value
        quick = {n: _filter(g["prefix"]) for n, g in windows.groups.items()}
        for rows, data, begin, stop in K.chunks(batches, text_col):
            w = K.words(data, begin, stop, K.ALNUM)
            total = len(w.hash)
            edge = np.zeros(total + 1, np.int64)
            found = [np.zeros((0, 2), np.int64)]
            by_size = {g: K.shingles(w.hash, g) for g in {x["g"] for x in windows.groups.values()}}
            for n, group in windows.groups.items():
                start, window = _matches(w, group, n, quick[n], by_size)
                np.add.at(edge, start, 1)
                np.add.at(edge, start + n, -1)
                pair = np.unique(np.stack([w.doc[start], window], 1), axis=0)
                m = group["from"][pair[:, 1] + 1] - group["from"][pair[:, 1]]
                own = np.repeat(group["from"][pair[:, 1]], m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
                found.append(np.stack([np.repeat(pair[:, 0], m), group["owners"][own]], 1))
            hit = np.cumsum(edge[:-1]) > 0
            found = np.unique(np.concatenate(found), axis=0)
            hits, items = rows.column(rows.schema.get_field_index("hits")).to_pylist(), rows.column(rows.schema.get_field_index("items")).to_pylist()
            for d in np.unique(found[:, 0]).tolist():
                here = hit[w.first[d] : w.first[d + 1]]
                e = np.flatnonzero(np.diff(np.concatenate([[0], here.astype(np.int8), [0]])))
                hits[d] = _union((hits[d] or []) + e.tolist())
                items[d] = (items[d] or []) + [windows.names[i] for i in found[found[:, 0] == d, 1]]
            out = dict(zip(rows.schema.names, rows.columns)) | {"hits": pa.array(hits, pa.list_(pa.int64())), "items": pa.array(items, pa.list_(pa.string())), "n_words": pa.array(np.diff(w.first), pa.int64())}
            yield pa.RecordBatch.from_arrays([out[x] for x in names], names)

    return run


def _union(flat: list[int]) -> list[int]:
    """Merged [first, last) ranges, flat."""
    out: list[int] = []
    for a, b in sorted(zip(flat[::2], flat[1::2])):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def find(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", size: int = WINDOW, shingle: int = SHINGLE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """All columns of ``docs`` and n_words, hits, items of every row.

    ``hits``: flat, sorted, merged word ranges [first, last) covered by
    windows; ``items``: names of the items with windows here, sorted, distinct.
    Null or empty texts have no words and no hits; items without words have
    no window; equal windows of several items count for each; rows with a
    null item id are named by the empty string; repeated rows give repeated
    rows. The benchmark is shipped in blocks of at most ``block_bytes`` of
    text, all of them are matched, so its size is bounded by nothing but
    time; the corpus is never shuffled.
    """
    spark: SparkSession = docs.sparkSession
    clash = {"hits", "items", "n_words"} & set(docs.columns)
    if clash:
        docs = docs.drop(*clash)
    items = benchmark.select(F.coalesce(F.col(item_col).cast("string"), F.lit("")).alias("name"), F.coalesce(F.col(item_text), F.lit("")).alias("item"))
    total = items.agg(F.sum(F.octet_length("item"))).first()[0] or 0
    blocks = max(1, -(-total // block_bytes))
    out = docs.withColumns({"hits": F.lit(None).cast("array<long>"), "items": F.lit(None).cast("array<string>"), "n_words": F.lit(0).cast("long")})
    schema = out.schema
    for b in range(blocks):
        mine = items if blocks == 1 else items.where(F.pmod(F.xxhash64("name", "item"), F.lit(blocks)) == b)
        windows = Windows([(r["name"], r["item"].encode()) for r in mine.toLocalIterator()], size, shingle)
        if not windows.groups and b + 1 < blocks:
            continue
        counted = docs.select(text_col).mapInArrow(_count(spark.sparkContext.broadcast(windows), text_col), "length int, k int, n long").groupBy("length", "k").agg(F.sum("n").alias("n"))
        counts = {n: np.zeros(len(g["tokens"]), np.int64) for n, g in windows.groups.items()}
        for r in counted.collect() if windows.groups else []:  # as many rows as the block has shingles, at most
            counts[r["length"]][r["k"]] = r["n"]
        windows.index(counts)
        out = out.mapInArrow(_scan(spark.sparkContext.broadcast(windows), text_col, schema.names), schema)
    return out.withColumns({"hits": F.coalesce("hits", F.array().cast("array<long>")), "items": F.array_sort(F.array_distinct(F.coalesce("items", F.array().cast("array<string>"))))})


def digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """n_words, n_hit, n_items, items_sha256, contaminated of the rows of ``find``."""
    n_hit = F.expr("aggregate(hits, 0L, (s, x) -> x - s)")  # alternating sum: (last - first) of all ranges
    return (
        found.select(id_col, "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"))
        .withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))
    )
