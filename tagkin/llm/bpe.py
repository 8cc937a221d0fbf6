"""Byte-level BPE as a deterministic automaton over tokens.

Compilation. The automaton starts with one state that carries an arc for
every byte. Each merge (a, b) then attaches a gadget: a new arc ``ab`` runs
beside every path a-b, ending where b ended, and the state behind ``a``
loses its arc ``b``. What remains are exactly the token sequences that the
merges produce. As all arcs of one label share one target, a state is named
by the token read last, and its missing arcs are known from the gadget that
removed them: arc ``v`` leaves state ``u`` unless some merge (x, y), x on the
right spine of ``u`` and y on the left spine of ``v``, came before both were
taken up into larger tokens. ``Automaton.arc`` looks that up in the table of
gadget times and remembers the answer.

Encoding is table-driven and never goes back. The labels form a second table,
from a state of the bytes read to the next by one byte: a state stands for the
longest end of what was read that begins a label, and names the labels that
end here, longest first. Every prefix of a word has exactly one sequence of
tokens, so one of those labels has an arc from the token that ends where it
begins; that one is noted for the place, and after the last byte the notes are
read back from the end. Both tables fill as they are used: transitions that
fall back to shorter ends are entered under the state they started from, arcs
under their pair. Decoding follows the arcs of the ids and emits their labels.
"""

from __future__ import annotations

import hashlib
import json
import re
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from tagkin.llm.shared import HELD

#: The split pattern of the byte-level vocabulary.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

NEVER = 1 << 60
CACHE_WORDS = 200_000
CACHE_ARCS = 400_000
MOST_STEPS = 400_000


def _byte_symbols() -> dict[str, int]:
    """The printable stand-in of every byte: itself where printable, else code points from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(rest)}


class Automaton:
    """Compiled merges. ``table`` is what gets broadcast: vocabulary labels, spines and gadget times."""

    def __init__(self, labels: list[bytes], merges: list[tuple[int, int, int]], special: dict[str, int]):
        self.labels = labels
        self.special = special
        n = len(labels)
        self.left, self.right, self.born = [-1] * n, [-1] * n, [-1] * n
        self.gadget: dict[int, dict[int, int]] = {}
        self.arcs: dict[int, bool] = {}
        named = set(special.values())
        self.usable = [bool(x) and i not in named and len(x) == 1 for i, x in enumerate(labels)]
        for time, (a, b, ab) in enumerate(merges):
            # Without a path a-b so far there is nothing to attach the gadget to.
            if not (self.usable[a] and self.usable[b]) or self.usable[ab] or not self._path(a, b):
                continue
            self.gadget.setdefault(a, {})[b] = time
            self.left[ab], self.right[ab], self.born[ab] = a, b, time
            self.usable[ab] = True
        self.id_of = {x: i for i, x in enumerate(labels) if self.usable[i]}
        self._compile()

    def _path(self, u: int, v: int) -> bool:
        """Whether state ``u`` has arc ``v`` after the gadgets attached so far."""
        spine = []
        y, until = v, NEVER
        while y >= 0:
            spine.append((y, until))
            y, until = self.left[y], self.born[y]
        gadget = self.gadget
        x, until = u, NEVER
        while x >= 0:
            cut = gadget.get(x)
            if cut:
                for y, y_until in spine:
                    time = cut.get(y)
                    # At equal times the left pair goes first, so the right one must still be free then.
                    if time is not None and time < until and time <= y_until:
                        return False
            x, until = self.right[x], self.born[x]
        return True

    def _compile(self) -> None:
        """The table over bytes. State s (0: nothing) has ``step[s << 8 | byte]``; ``ends[s]``: the labels that end there as (token, length), longest first."""
        step: dict[int, int] = {}
        own, depth, way = [-1], [0], [0]
        for x, token in self.id_of.items():
            s = 0
            for byte in x:
                key = s << 8 | byte
                t = step.get(key)
                if t is None:
                    t = step[key] = len(own)
                    own.append(-1), depth.append(depth[s] + 1), way.append(key)
                s = t
            own[s] = token
        # Shorter states come first, so the state to fall back to is ready.
        back, ends = [0] * len(own), [()] * len(own)
        self.step, self.back = step, back
        for s in sorted(range(1, len(own)), key=depth.__getitem__):
            before, byte = way[s] >> 8, way[s] & 255
            if before:
                f = back[before]
                while (t := step.get(f << 8 | byte)) is None and f:
                    f = back[f]
                back[s] = t or 0
            ends[s] = (((own[s], depth[s]),) if own[s] >= 0 else ()) + ends[back[s]]
        self.ends = ends

    def arc(self, u: int, v: int) -> bool:
        key = u << 20 | v
        got = self.arcs.get(key)
        if got is None:
            if len(self.arcs) >= CACHE_ARCS:
                self.arcs.clear()
            got = self.arcs[key] = self._path(u, v)
        return got

    def word(self, raw: bytes) -> list[int]:
        """Ids of one pre-split word."""
        whole = self.id_of.get(raw)
        if whole is not None:
            return [whole]
        step, back, ends, arcs = self.step, self.back, self.ends, self.arcs
        last, state = [-1], 0
        for at, byte in enumerate(raw, 1):
            key = state << 8 | byte
            to = step.get(key)
            if to is None:
                f = state
                while to is None and f:
                    f = back[f]
                    to = step.get(f << 8 | byte)
                to = to or 0
                if len(step) < MOST_STEPS:
                    step[key] = to
            state = to
            for t, size in ends[state]:
                u = last[at - size]
                if u < 0 or ((known := arcs.get(u << 20 | t)) is None and self.arc(u, t)) or known:
                    last.append(t)
                    break
        ids: list[int] = []
        labels, at = self.labels, len(raw)
        while at:
            ids.append(last[at])
            at -= len(labels[last[at]])
        ids.reverse()
        return ids

    def decode(self, ids: np.ndarray) -> bytes:
        """The labels of the arcs, one after the other."""
        return b"".join(map(self.labels.__getitem__, ids.tolist()))


class _Words(dict):
    """Word to its ids as bytes, filled as words turn up, emptied when full."""

    def __init__(self, automaton: Automaton):
        super().__init__()
        self.automaton = automaton

    def __missing__(self, word: str) -> bytes:
        ids = self.automaton.word(word.encode())
        got = struct.pack(f"<{len(ids)}I", *ids)
        if len(word) <= 48:
            if len(self) >= CACHE_WORDS:
                self.clear()
            self[word] = got
        return got


def _narrow_pattern() -> re.Pattern:
    """PATTERN for the built-in engine, its classes spelled out for the code points below 0x10000."""
    every = "".join(chr(c) for c in range(0x10000) if not 0xD800 <= c < 0xE000)

    def spelled(kind: str) -> str:
        return "".join(f"{re.escape(run[0])}-{re.escape(run[-1])}" for run in regex.findall(f"{kind}+", every))

    letter, number, space = spelled(r"\p{L}"), spelled(r"\p{N}"), spelled(r"\s")
    # No contraction starts like a word, so words can be tried first.
    return re.compile(f" ?[{letter}]+|'s|'t|'re|'ve|'m|'ll|'d| ?[{number}]+| ?[^{space}{letter}{number}]+|[{space}]+(?![^{space}])|[{space}]+")


class Codec:
    """Whole texts to ids and back."""

    def __init__(self, automaton: Automaton):
        self.automaton = automaton
        self.wide = re.compile("[\U00010000-\U0010ffff]").search
        self.split_narrow = _narrow_pattern().findall
        self.split_ascii = re.compile(r" ?[A-Za-z]+|'s|'t|'re|'ve|'m|'ll|'d| ?[0-9]+| ?[^\sA-Za-z0-9]+|\s+(?!\S)|\s+", re.ASCII).findall
        self.split_wide = regex.compile(PATTERN).findall
        self.cache = _Words(automaton)
        marks = sorted(automaton.special, key=len, reverse=True)
        self.marks = re.compile("(" + "|".join(map(re.escape, marks)) + ")") if marks else None

    def split(self, text: str) -> list[str]:
        if text.isascii():
            return self.split_ascii(text)
        return self.split_wide(text) if self.wide(text) else self.split_narrow(text)

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if self.marks is None or not self.marks.search(text):
            return b"".join(map(self.cache.__getitem__, self.split(text)))
        out = []
        for k, part in enumerate(self.marks.split(text)):
            out.append(np.array([self.automaton.special[part]], "<u4").tobytes() if k % 2 else b"".join(map(self.cache.__getitem__, self.split(part))))
        return b"".join(out)

    def decode(self, ids: bytes) -> str:
        return self.automaton.decode(np.frombuffer(ids, "<u4")).decode("utf-8", "replace")


def load(path: str) -> dict:
    """Labels, merges and special tokens of a tokenizer file, as plain data small enough to broadcast."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    symbols = _byte_symbols()
    vocab = spec["model"]["vocab"]
    special = {x["content"]: x["id"] for x in spec.get("added_tokens", [])}
    size = max([*vocab.values(), *special.values()]) + 1
    labels = [b""] * size
    for token, i in vocab.items():
        labels[i] = token.encode() if token in special else bytes(symbols[c] for c in token)
    for token, i in special.items():
        labels[i] = token.encode()
    merges = []
    for m in spec["model"]["merges"]:
        a, b = m if isinstance(m, list) else m.split(" ")
        merges.append((vocab[a], vocab[b], vocab[a + b]))
    return {"labels": labels, "merges": merges, "special": special}


_codecs: dict[str, Codec] = HELD.setdefault("bpe", {})


def codec(key: str, spec: dict) -> Codec:
    """The compiled codec of this process."""
    if key not in _codecs:
        _codecs[key] = Codec(Automaton(spec["labels"], spec["merges"], spec["special"]))
    return _codecs[key]


def encode_decode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """id, n_tokens, ids_sha256, decoded_sha256 (and ids, decoded with ``keep_ids``) of every whole text.

    Null and empty texts give no tokens and the digests of nothing. Rows are
    handled one by one: repeated rows give equal rows, a null id stays null,
    other columns are not read. The vocabulary (a few MB, whatever the
    corpus) is the only thing broadcast.
    """
    spark: SparkSession = docs.sparkSession
    spec = spark.sparkContext.broadcast(load(path))
    id_type = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {id_type}, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>, decoded string" if keep_ids else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path, spec.value)
        for batch in batches:
            n, sha, back, ids, texts = [], [], [], [], []
            for value in batch.column(1):
                raw = c.encode(value.as_py() or "")
                text = c.decode(raw)
                n.append(len(raw) // 4)
                sha.append(hashlib.sha256(raw).hexdigest())
                back.append(hashlib.sha256(text.encode()).hexdigest())
                if keep_ids:
                    ids.append(np.frombuffer(raw, "<u4").astype(np.int32))
                    texts.append(text)
            cols = [batch.column(0), pa.array(n, pa.int64()), pa.array(sha, pa.string()), pa.array(back, pa.string())]
            if keep_ids:
                cols += [pa.array(ids, pa.list_(pa.int32())), pa.array(texts, pa.string())]
            yield pa.RecordBatch.from_arrays(cols, [id_col, "n_tokens", "ids_sha256", "decoded_sha256", "ids", "decoded"][: len(cols)])

    return docs.select(id_col, text_col).mapInArrow(run, schema)
