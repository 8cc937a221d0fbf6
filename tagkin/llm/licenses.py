"""License scans by a positional index of rare licence words.

Templates and key phrases are posted under their rarest words, with the
places those words have in them; rarity is measured over the whole corpus.
A file looks up its own rare licence words only. A posting says where the
phrase or template would have to begin, so occurrences meet on equal
beginnings; phrases are then verified word by word, templates by the share
of their rare words that agree on one beginning (a few words of slack) and
by their mandatory key phrases.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagkin.llm import kernels as K

#: Phrases whose every place counts, with their labels.
BASE_PHRASES = {
    "under the mit license": "mit",
    "apache license version 2": "apache-2",
    "cc by nc": "cc-by-nc",
}
#: Fixed values: (label, passage, mandatory key phrases) of common licence notices.
TEMPLATES = [
    ("mit-text", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files to deal in the software without restriction", ["permission is hereby granted", "without restriction"]),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", ["redistribution and use", "binary forms"]),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", ["gnu general public license"]),
    ("lgpl", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license", ["gnu lesser general public license"]),
    ("apache-2-text", "licensed under the apache license version 2 0 you may not use this file except in compliance with the license", ["apache license", "in compliance with the license"]),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0", ["mozilla public license"]),
    ("cc-by-sa", "this work is licensed under a creative commons attribution sharealike international license", ["creative commons attribution sharealike"]),
    ("cc0", "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work", ["waived all copyright"]),
    ("reserved", "all rights reserved no part of this publication may be reproduced or transmitted in any form without permission", ["all rights reserved", "reproduced or transmitted"]),
]
RARE_WORDS, SLACK, AGREEMENT = 8, 3, 0.6


class Index:
    """Phrases and templates over one small vocabulary."""

    def __init__(self, base: dict[str, str] | None = None, templates: list | None = None):
        self.base = BASE_PHRASES if base is None else base
        self.templates = TEMPLATES if templates is None else templates
        keys = [k for _, _, ks in self.templates for k in ks]
        self.phrases = [p.split() for p in [*self.base, *dict.fromkeys(k for k in keys if k not in self.base)]]
        self.number = {" ".join(p): i for i, p in enumerate(self.phrases)}
        vocabulary = sorted({x for p in self.phrases for x in p} | {x for _, t, _ in self.templates for x in t.split()}, key=K.word_hash)
        self.words = vocabulary
        self.hashes = np.array([K.word_hash(x) for x in vocabulary], np.uint64)
        self.id = {x: i for i, x in enumerate(vocabulary)}
        self.quick = np.zeros(1 << 16, bool)
        self.quick[self.hashes >> np.uint64(48)] = True

    def ids(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place, vocabulary id) of the words that are in the vocabulary."""
        at = np.flatnonzero(self.quick[hashes >> np.uint64(48)])
        k = np.minimum(np.searchsorted(self.hashes, hashes[at]), len(self.hashes) - 1)
        ok = self.hashes[k] == hashes[at]
        return at[ok], k[ok]

    def post(self, holding: dict[int, int], total: int) -> None:
        """Weigh the words by inverse document frequency and post everything under its rarest words."""
        idf = [math.log((total + 1) / (holding.get(i, 0) + 1)) for i in range(len(self.words))]
        rarest = lambda xs: sorted(range(len(xs)), key=lambda j: (-idf[self.id[xs[j]]], j))
        self.anchor = [rarest(p)[0] for p in self.phrases]
        self.posted = [[(self.id[t[j]], j) for j in rarest(t)[:RARE_WORDS]] for t in (x.split() for _, x, _ in self.templates)]


def _counts(index: Index, text_col: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, rows = np.zeros(len(index.words) + 1, np.int64), 0
        for part, data, begin, stop in K.chunks(batches, text_col):
            w = K.words(data, begin, stop, K.ALNUM)
            at, k = index.ids(w.hash)
            n[:-1] += np.bincount(np.unique(w.doc[at] * len(index.words) + k) % len(index.words), minlength=len(index.words))
            n[-1] += part.num_rows
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(n)), pa.int32()), pa.array(n, pa.int64())], ["k", "n"])

    return run


def _places(index: Index, w: K.Words, by_id: dict[int, np.ndarray], known: np.ndarray, p: int) -> np.ndarray:
    """Word numbers where phrase p stands, through the places of its rarest word."""
    phrase, anchor = index.phrases[p], index.anchor[p]
    at = by_id.get(index.id[phrase[anchor]])
    if at is None:
        return np.zeros(0, np.int64)
    start = at - anchor
    ok = (start >= w.first[w.doc[at]]) & (start + len(phrase) <= w.first[w.doc[at] + 1])
    start = start[ok]
    for j, x in enumerate(phrase):
        start = start[known[start + j] == index.id[x]]
    raw = " ".join(phrase).encode()
    return np.array([s for s in start.tolist() if w.text(s, s + len(phrase)) == raw], np.int64)


def _template(index: Index, w: K.Words, by_id: dict[int, np.ndarray], t: int) -> dict[int, float]:
    """By row: the largest share of the template's rare words that agree on one beginning."""
    start, doc, word = [], [], []
    for j, (i, place) in enumerate(index.posted[t]):
        at = by_id.get(i)
        if at is not None:
            start.append(at - place), doc.append(w.doc[at]), word.append(np.full(len(at), j))
    if len(start) < AGREEMENT * len(index.posted[t]):
        return {}
    start, doc, word = np.concatenate(start), np.concatenate(doc), np.concatenate(word)
    order = np.lexsort((start, doc))
    start, doc, word = start[order], doc[order], word[order]
    # Beginnings within the slack of each other, from each one on, in windows of as many entries as there are rare words.
    best: dict[int, float] = {}
    n = len(index.posted[t])
    near = np.searchsorted(start + doc * (w.first[-1] + SLACK + 2), start + SLACK + doc * (w.first[-1] + SLACK + 2), "right") - np.arange(len(start))
    for i in np.flatnonzero(near >= AGREEMENT * n).tolist():
        share = len(set(word[i : i + near[i]].tolist())) / n
        if share >= AGREEMENT:
            best[int(doc[i])] = max(best.get(int(doc[i]), 0), share)
    return best


def _scan(shipped, text_col: str, names: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index: Index = shipped.value
        n_base = len(index.base)
        labels_of = list(index.base.values())
        for rows, data, begin, stop in K.chunks(batches, text_col):
            w = K.words(data, begin, stop, K.ALNUM)
            at, k = index.ids(w.hash)
            known = np.full(len(w.hash), -1, np.int32)
            known[at] = k
            order = np.argsort(k, kind="stable")
            edges = np.searchsorted(k[order], np.arange(len(index.words) + 1))
            by_id = {i: at[order[edges[i] : edges[i + 1]]] for i in np.flatnonzero(np.diff(edges)).tolist()}
            places = [_places(index, w, by_id, known, p) for p in range(len(index.phrases))]
            m = len(begin)
            base: list[list[tuple[int, str]]] = [[] for _ in range(m)]
            own: list[dict[str, float]] = [{} for _ in range(m)]
            for p in range(n_base):
                for s in places[p].tolist():
                    base[w.doc[s]].append((s - int(w.first[w.doc[s]]), labels_of[p]))
            rows_with = [set(w.doc[x].tolist()) for x in places]
            for t, (label, _, keys) in enumerate(index.templates):
                holding = set.intersection(*(rows_with[index.number[x]] for x in keys)) if keys else None
                if holding is None or holding:
                    for d, share in _template(index, w, by_id, t).items():
                        if holding is None or d in holding:
                            own[d][label] = share
            found = [sorted({x for _, x in b}) for b in base]
            cols = dict(zip(rows.schema.names, rows.columns)) | {
                "n_words": pa.array(np.diff(w.first), pa.int64()),
                "n_base": pa.array([len(b) for b in base], pa.int64()),
                "first_word": pa.array([min(b)[0] if b else None for b in base], pa.int64()),
                "last_word": pa.array([max(b)[0] if b else None for b in base], pa.int64()),
                "base_labels": pa.array(found, pa.list_(pa.string())),
                "labels": pa.array([sorted({*f, *o}) for f, o in zip(found, own)], pa.list_(pa.string())),
                "score": pa.array([1.0 if f else max(o.values(), default=0.0) for f, o in zip(found, own)], pa.float64()),
            }
            yield pa.RecordBatch.from_arrays([cols[x] for x in names], names)

    return run


def scan(docs: DataFrame, index: Index | None = None, text_col: str = "text") -> DataFrame:
    """All columns of ``docs`` and n_words, n_base, first_word, last_word, base_labels, labels (arrays), score.

    Null and empty texts have no words, no labels and score 0; without a base
    phrase first_word and last_word are null; repeated rows stay; columns of
    the names added are replaced. The index has the size of the templates.
    """
    spark: SparkSession = docs.sparkSession
    index = index or Index()
    docs = docs.drop("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
    counted = docs.select(text_col).mapInArrow(_counts(index, text_col), "k int, n long").groupBy("k").agg(F.sum("n").alias("n")).collect()  # a row per template word
    holding = {r["k"]: r["n"] for r in counted}
    index.post(holding, holding.pop(len(index.words), 0))
    kinds = {"n_words": "long", "n_base": "long", "first_word": "long", "last_word": "long", "base_labels": "array<string>", "labels": "array<string>", "score": "double"}
    out = docs.withColumns({k: F.lit(None).cast(v) for k, v in kinds.items()})
    return out.mapInArrow(_scan(spark.sparkContext.broadcast(index), text_col, out.columns), out.schema)
