"""Array kernels over the UTF-8 bytes of whole Arrow columns.

Words are found with a byte table, so that a batch of texts costs a few
vector passes and no Python step per word. All word classes used here are
closed over bytes: a byte of 0x80 or more only occurs inside a code point
beyond ASCII, and every class takes all of those or none.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from tagkin.llm.shared import release

#: Bytes of texts that one step works on: about fifty times as much memory.
CHUNK_BYTES = 1 << 19

_BASE = np.uint64(0x9E3779B97F4A7C55)
_INV = np.uint64(pow(int(_BASE), -1, 1 << 64))
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_GOLD = np.uint64(0x9E3779B97F4A7C15)

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Word bytes after A-Z are lowered: digits, a-z and everything beyond ASCII.
ALNUM = np.zeros(256, bool)
ALNUM[48:58] = ALNUM[97:123] = ALNUM[128:] = True

#: Everything but the six ASCII white-space bytes.
NONSPACE = np.ones(256, bool)
NONSPACE[[32, 9, 10, 11, 12, 13]] = False

_powers: dict[str, np.ndarray] = {}


def _power(base: np.uint64, n: int) -> np.ndarray:
    have = _powers.get(str(base))
    if have is None or len(have) < n:
        size = max(n, CHUNK_BYTES + 1)
        have = np.full(size, base, np.uint64)
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        _powers[str(base)] = have
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x + _GOLD
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


@dataclass
class Words:
    """Words of the texts of one chunk. ``start``/``end``: byte places in ``data``; ``doc``: row in the chunk."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    doc: np.ndarray
    hash: np.ndarray
    first: np.ndarray  # per row: number of its first word; one more entry at the end
    sums: np.ndarray

    def slice_hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hash of any byte ranges, equal for equal bytes."""
        return mix((self.sums[end] - self.sums[start]) * _power(_INV, len(self.sums))[start] + (end - start).astype(np.uint64) * _M2)

    def text(self, i: int, j: int) -> bytes:
        """Words i to j-1 joined by single spaces."""
        raw = self.data
        return b" ".join(raw[a:b].tobytes() for a, b in zip(self.start[i:j], self.end[i:j]))


def words(data: np.ndarray, begin: np.ndarray, stop: np.ndarray, table: np.ndarray) -> Words:
    """Words of adjoining texts: text r has the bytes begin[r] to stop[r]; A-Z are lowered first."""
    n = len(data)
    data = LOWER[data]
    inside = table[data]
    before, after = np.zeros(n, bool), np.zeros(n, bool)
    before[1:], after[:-1] = inside[:-1], inside[1:]
    some = stop > begin
    before[begin[some]] = False
    after[stop[some] - 1] = False
    start = np.flatnonzero(inside & ~before)
    end = np.flatnonzero(inside & ~after) + 1
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * _power(_BASE, n), out=sums[1:])
    first = np.searchsorted(start, np.append(begin, n))
    doc = np.repeat(np.arange(len(begin)), np.diff(first))
    out = Words(data, start, end, doc, np.zeros(0, np.uint64), first, sums)
    out.hash = out.slice_hash(start, end)
    return out


def word_hash(word: str, table: np.ndarray = ALNUM) -> int:
    """The hash that ``words`` gives to this single word."""
    raw = np.frombuffer(word.encode(), np.uint8)
    return int(words(raw, np.array([0]), np.array([len(raw)]), table).hash[0])


def shingles(hashes: np.ndarray, k: int) -> np.ndarray:
    """Order-dependent hashes of every k adjoining entries (also across texts; callers mask those)."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for j in range(k):
        out *= _M1
        out += hashes[j : j + n]
    return mix(out + np.uint64(k))


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and bytes of a string column, nulls as empty, without copying the bytes."""
    column = pc.fill_null(column, "").cast(pa.large_string())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    raw = column.buffers()[2]
    return offsets, np.zeros(0, np.uint8) if raw is None else np.frombuffer(raw, np.uint8)


def chunks(batches: Iterable[pa.RecordBatch], text: str = "text", size: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, bytes, begin, stop) of about ``size`` bytes each; a longer text forms a chunk of its own, whole."""
    release()
    for batch in batches:
        if not batch.num_rows:
            continue
        offsets, raw = buffers(batch.column(batch.schema.get_field_index(text)))
        row = 0
        while row < batch.num_rows:
            to = max(row + 1, int(np.searchsorted(offsets, offsets[row] + size, "right")) - 1)
            part = offsets[row : to + 1]
            data = raw[part[0] : part[-1]]
            yield batch.slice(row, to - row), data, part[:-1] - part[0], part[1:] - part[0]
            row = to
