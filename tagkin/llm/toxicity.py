"""Toxicity by multiple-instance learning: sentences combined by noisy-or, trained from document labels.

Only documents carry labels. Each sentence gets a logistic score from its
hashed words and word beginnings; a document is toxic if at least one
sentence is, so its score is one minus the product of the sentences'
complements. The gradient of the document loss runs back through that
product to the sentences, which is what teaches the model where the offence
sits. Fitting takes a bounded sample of the labelled rows; scoring covers
every row and ships nothing but the weights.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagkin.llm import kernels as K
from tagkin.llm.shared import Scratch

BITS = 18
#: Training rows taken of each class, by hash order of their id.
MAX_ROWS_PER_CLASS = 3000
EPOCHS, RATE, DECAY, START, LEAST_DOCS, Z_LEAST = 150, 0.15, 1e-4, -6.0, 4, 4.0
PREFIX = 5
_CUTS = np.zeros(256, bool)
_CUTS[[10, 13, 33, 46, 63]] = True


def features(w: K.Words, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(two feature rows per word, number of each sentence's first word, row of each sentence)."""
    shift = np.uint64(64 - BITS)
    short = w.slice_hash(w.start, np.minimum(w.end, w.start + PREFIX))
    feature = np.stack([w.hash >> shift, K.mix(short) >> shift]).astype(np.int32)
    part = np.cumsum(_CUTS[w.data])[w.start] if len(w.start) else np.zeros(0, np.int64)
    new = np.ones(len(w.start), bool)
    new[1:] = (part[1:] != part[:-1]) | (w.doc[1:] != w.doc[:-1])
    first = np.flatnonzero(new)
    return feature, first, w.doc[first]


def _sum_by(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    return np.add.reduceat(values, first) if len(first) else np.zeros(0)


def score_sentences(feature: np.ndarray, first: np.ndarray, weights: np.ndarray, bias: float) -> np.ndarray:
    return _sum_by(weights[feature[0]] + weights[feature[1]], first) + bias


def _logistic(s: np.ndarray) -> np.ndarray:
    return np.exp(-np.logaddexp(0, -s))


def combine(sentence: np.ndarray, doc: np.ndarray, n: int) -> np.ndarray:
    """Noisy-or of the sentences' logistic scores by document; nothing to read scores 0."""
    return -np.expm1(-np.bincount(doc, np.logaddexp(0, sentence), n))


class Model:
    def __init__(self, weights: np.ndarray, bias: float):
        self.weights, self.bias = weights, bias


def telling(k1: np.ndarray, k0: np.ndarray, n1: int, n0: int) -> np.ndarray:
    """Features whose share of documents differs between the classes beyond chance; the rest would only be learnt by heart."""
    both = (k1 + k0 + 1) / (n1 + n0 + 2)
    z = (k1 / max(1, n1) - k0 / max(1, n0)) / np.sqrt(both * (1 - both) * (1 / max(1, n1) + 1 / max(1, n0)))
    return (np.abs(z) >= Z_LEAST) & (k1 + k0 >= LEAST_DOCS)


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows (t, y): in how many texts of each class every feature stands."""
    seen = np.zeros((2, 1 << BITS), np.int64)
    for rows, data, begin, stop in K.chunks(batches, "t"):
        w = K.words(data, begin, stop, K.ALNUM)
        feature = features(w, begin)[0].astype(np.int64)
        each = np.unique(np.concatenate([f * len(begin) + w.doc for f in feature]))
        np.add.at(seen, (rows.column(1).to_numpy()[each % len(begin)], each // len(begin)), 1)
    at = np.flatnonzero(seen.any(0))
    yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(seen[1][at]), pa.array(seen[0][at])], ["f", "k1", "k0"])


def _told(shipped):
    """Of rows (t, y): y, number of sentences, and of every word with a telling feature its sentence and both features."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        usable = shipped.value
        for rows, data, begin, stop in K.chunks(batches, "t"):
            w = K.words(data, begin, stop, K.ALNUM)
            feature, first, owner = features(w, begin)
            sentence = np.searchsorted(first, np.arange(len(w.start)), "right") - 1
            own = np.searchsorted(owner, np.arange(len(begin)))  # of each row its first sentence
            at = np.flatnonzero(usable[feature[0]] | usable[feature[1]])
            packed = np.stack([sentence[at] - own[w.doc[at]], feature[0][at], feature[1][at]], 1).astype("<i4")
            cut = np.searchsorted(w.doc[at], np.arange(len(begin) + 1))
            out = [packed[i:j].tobytes() for i, j in zip(cut[:-1], cut[1:])]
            yield pa.RecordBatch.from_arrays([rows.column(1), pa.array(np.bincount(owner, minlength=len(begin)), pa.int64()), pa.array(out, pa.binary())], ["y", "n", "words"])

    return run


def fit(sentences: np.ndarray, words: list[bytes], labels: np.ndarray, weight: np.ndarray, usable: np.ndarray, epochs: int = EPOCHS) -> Model:
    """Full-batch Adam on the weighted document loss.

    ``sentences``: their number by document; ``words``: (sentence, feature,
    feature) of those that tell something, as 32-bit integers. Sentences
    without any such word score the bias and are only counted.
    """
    size, n = 1 << BITS, len(labels)
    if not n or labels.min() == labels.max():
        return Model(np.zeros(size, np.float32), -20.0 if not n or not labels.max() else 0.0)
    if not sentences.sum():
        return Model(np.zeros(size, np.float32), START)
    each = [np.frombuffer(x, "<i4").reshape(-1, 3) for x in words]
    doc = np.repeat(np.arange(n), [len(x) for x in each])
    sentence, f0, f1 = np.concatenate(each).T
    named, sentence_of = np.unique(doc * (int(sentences.max()) + 1) + sentence, return_inverse=True)
    owner = named // (int(sentences.max()) + 1)
    plain = sentences - np.bincount(owner, minlength=n)
    w, b = np.zeros(size), START
    m, v, mb, vb = np.zeros(size), np.zeros(size), 0.0, 0.0
    total = weight.sum()
    for t in range(1, epochs + 1):
        s = np.bincount(sentence_of, w[f0] + w[f1], len(named)) + b
        z = np.maximum(np.bincount(owner, np.logaddexp(0, s), n) + plain * np.logaddexp(0, b), 1e-9)
        dz = np.where(labels > 0, -1 / np.expm1(np.minimum(z, 50)), 1.0) * weight / total
        ds = dz[owner] * _logistic(s)
        back = ds[sentence_of]
        g = (np.bincount(f0, back, size) + np.bincount(f1, back, size)) * usable + DECAY * w
        gb = ds.sum() + (dz * plain).sum() * float(_logistic(np.float64(b)))
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        mb, vb = 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        rate = RATE * np.sqrt(1 - 0.99**t) / (1 - 0.9**t)
        w -= rate * m / (np.sqrt(v) + 1e-8)
        b -= rate * mb / (np.sqrt(vb) + 1e-8)
        w[np.abs(w) < 1e-12] = 0
    return Model(w.astype(np.float32), float(b))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_rows: int = MAX_ROWS_PER_CLASS) -> Model:
    """Fit on at most ``max_rows`` labelled rows of each class, taken by hash order of the id.

    Rows without id, label or text are not used; with labels of one class or
    none, all scores are near 0 (1 if all are toxic). Weights undo the
    sampling, so scores keep the true share of toxic rows. The driver gets
    counts of at most 2^BITS features and, of the sample, the places of
    telling words only, never texts.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "toxicity")
    known = labels.select(F.col(id_col), F.col(label_col).cast("int").alias("y")).where(F.col(id_col).isNotNull() & F.col("y").isin(0, 1))
    share = {r["y"]: r["n"] for r in known.groupBy("y").agg(F.count("*").alias("n")).collect()}
    order = F.xxhash64(F.col(id_col).cast("string"), F.lit(7))
    picked = [known.where(F.col("y") == y).orderBy(order, id_col).limit(max_rows) for y in (0, 1)]
    sample = docs.select(id_col, F.col(text_col).alias("t")).where(F.col(text_col).isNotNull()).join(F.broadcast(picked[0].unionByName(picked[1])), id_col).select("t", "y")
    sample = scratch.keep(sample, "sample")
    n = {r["y"]: r["n"] for r in sample.groupBy("y").agg(F.count("*").alias("n")).collect()}
    counts = sample.mapInArrow(_counts, "f long, k1 long, k0 long").groupBy("f").agg(F.sum("k1").alias("k1"), F.sum("k0").alias("k0")).toPandas()
    k = np.zeros((2, 1 << BITS))
    k[0][counts["f"]], k[1][counts["f"]] = counts["k1"], counts["k0"]
    usable = telling(k[0], k[1], n.get(1, 0), n.get(0, 0))
    told = sample.mapInArrow(_told(spark.sparkContext.broadcast(usable)), "y int, n long, words binary")
    # The same fit, however the rows arrive.
    rows = sorted((bytes(r["words"]), r["n"], r["y"]) for r in told.toLocalIterator())
    y = np.array([r[2] for r in rows], np.int64)
    weight = np.array([share.get(c, 0) / max(1, n[c]) for c in y.tolist()])
    return fit(np.array([r[1] for r in rows], np.int64), [r[0] for r in rows], y, weight, usable)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", offence: float = 0.5) -> DataFrame:
    """All columns of ``docs``, score, and the offending sentences (score, first and last byte of the text) by place.

    Null and empty texts score 0 and have no sentences, an empty table gives no rows; equal texts score alike; repeated rows stay;
    columns of the two result names are replaced, all others stay whatever their name. A very long text is held by one task.
    """
    docs = docs.drop("score", "offending")
    out = docs.withColumns({"score": F.lit(0.0), "offending": F.lit(None).cast("array<struct<score:double,first:int,last:int>>")})
    shipped = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias))
    names = out.columns
    kind = pa.list_(pa.struct([("score", pa.float64()), ("first", pa.int32()), ("last", pa.int32())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, bias = shipped.value
        for rows, data, begin, stop in K.chunks(batches, text_col):
            w = K.words(data, begin, stop, K.ALNUM)
            feature, first, doc = features(w, begin)
            s = score_sentences(feature, first, weights, bias)
            total = combine(s, doc, len(begin))
            p = _logistic(s)
            bad: list[list[dict]] = [[] for _ in range(len(begin))]
            last = np.append(first[1:], len(w.start)) - 1
            for i in np.flatnonzero(p >= offence).tolist():
                d = doc[i]
                bad[d].append({"score": float(p[i]), "first": int(w.start[first[i]] - begin[d]), "last": int(w.end[last[i]] - begin[d])})
            cols = dict(zip(rows.schema.names, rows.columns)) | {"score": pa.array(np.clip(total, 0, 1)), "offending": pa.array(bad, kind)}
            yield pa.RecordBatch.from_arrays([cols[x] for x in names], names)

    return out.mapInArrow(run, out.schema)


def held_out(id_col: str = "doc_id"):
    """Rows that no fit may see: crc32 of the id as text leaves 0 by 5. A null id is never held out."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))
