"""Vectorised byte and word kernels shared by the Arrow operators.

Texts arrive as Arrow string arrays; every function works on the UTF-8 bytes of a *slab*, a run of
whole documents of bounded total size, so that the 8-byte work arrays stay small whatever the size of
an Arrow batch.  Null texts count as empty.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa

U64 = np.uint64
#: Bytes of text handled at once; a longer document makes a slab of its own.
SLAB_BYTES = 1 << 20

_rng = np.random.Generator(np.random.PCG64(20170607))
#: One odd random number for each byte value, and the odd base of the polynomial hash.
BYTE_CODE = _rng.integers(1, 2**63, 256, dtype=np.uint64) | U64(1)
BASE = U64(0x9E3779B97F4A7C15 | 5)
BASE_INV = U64(pow(int(BASE), -1, 2**64))

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Bytes of ``[^\x00-\x2F\x3A-\x60\x7B-\x7F]+`` after lower-casing: digits, a-z and all of non-ASCII.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[48:58] = ALNUM[97:123] = ALNUM[128:] = True
#: Bytes of ``[^\x20\x09-\x0D]+``.
VISIBLE = np.ones(256, dtype=bool)
VISIBLE[[32, 9, 10, 11, 12, 13]] = False


def utf8(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and int64 offsets of an Arrow string array."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=kind)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, off - off[0]


def slabs(off: np.ndarray, limit: int = SLAB_BYTES):
    """(first, last) document ranges of at most ``limit`` bytes, or one document."""
    i, n = 0, len(off) - 1
    while i < n:
        j = int(np.searchsorted(off, off[i] + limit, side="right")) - 1
        j = min(max(j, i + 1), i + 60_000, n)  # document numbers in a slab fit 16 bits
        yield i, j
        i = j


def release() -> None:
    """Memory that was freed goes back to the system, as reused workers of other steps would hold it."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def tidy(run):
    """A function over Arrow batches that leaves no freed memory behind in its worker."""

    def whole(batches):
        yield from run(batches)
        release()

    return whole


class _Powers:
    """Powers of the base, made where they are needed; they never travel with a function."""

    def __init__(self):
        self.tables = [np.ones(1, U64), np.ones(1, U64)]

    def __reduce__(self):
        return _Powers, ()

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.tables[0]) < n:
            for k, base in enumerate((BASE, BASE_INV)):
                p = np.full(max(n, SLAB_BYTES + 4096), base, U64)
                p[0] = 1
                self.tables[k] = np.multiply.accumulate(p)
        return self.tables[0][:n], self.tables[1][:n]


_powers = _Powers()


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i mod 2**64 for i < n."""
    return _powers.upto(n)


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads all 64 bits."""
    h = h ^ (h >> U64(30))
    h = h * U64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> U64(27))
    h = h * U64(0x94D049BB133111EB)
    return h ^ (h >> U64(31))


class Rolling:
    """Polynomial hash of any byte range in constant time."""

    def __init__(self, data: np.ndarray):
        up, self.down = powers(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, U64)
        np.cumsum(BYTE_CODE[data] * up[:-1], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.down[start] + (end - start).astype(U64))


def word_spans(data: np.ndarray, off: np.ndarray, member: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and number of words before each document (length docs + 1); words end with their document."""
    inside = np.zeros(len(data) + 1, dtype=bool)
    inside[:-1] = member[data]
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[off] = True
    before = np.zeros(len(data) + 1, dtype=bool)
    before[1:] = inside[:-1]
    starts = np.flatnonzero(inside & (~before | edge))
    ends = np.flatnonzero(before & (~inside | edge))
    return starts, ends, np.searchsorted(starts, off).astype(np.int64)


def owner(counts_before: np.ndarray) -> np.ndarray:
    """Document number of each item, from the running counts."""
    return np.repeat(np.arange(len(counts_before) - 1), np.diff(counts_before))


_MULT = _rng.integers(1, 2**63, 64, dtype=np.uint64) | U64(1)


def grams(words: np.ndarray, first: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the n-word windows inside each document, and running counts; ``first`` as from word_spans."""
    per = np.maximum(np.diff(first) - (n - 1), 0)
    before = np.concatenate(([0], np.cumsum(per)))
    at = np.arange(before[-1]) + np.repeat(first[:-1] - before[:-1], per)
    h = np.full(len(at), U64(n))
    for k in range(n):
        h = h + words[at + k] * _MULT[k]
    return mix(h), before


def repeated(keys: np.ndarray) -> np.ndarray:
    """Whether each key stands at least twice."""
    if len(keys) == 0:
        return np.zeros(0, bool)
    order = np.argsort(keys)
    s = keys[order]
    same = s[1:] == s[:-1]
    out = np.zeros(len(keys), bool)
    out[order[1:][same]] = True
    out[order[:-1][same]] = True
    return out


def per_doc(values: np.ndarray, before: np.ndarray) -> np.ndarray:
    """Sums of values over each document's items."""
    c = np.concatenate(([0], np.cumsum(values, dtype=np.int64)))
    return c[before[1:]] - c[before[:-1]]


def covered(starts: np.ndarray, length, size: int) -> np.ndarray:
    """Mask of positions inside [start, start + length) for any start."""
    d = np.zeros(size + 1, np.int64)
    np.add.at(d, starts, 1)
    np.add.at(d, starts + length, -1)
    return np.cumsum(d[:-1]) > 0


def by_doc(h: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Order by document, then hash; the second pass is a radix sort."""
    order = np.argsort(h)
    return order[np.argsort(doc[order].astype(np.uint16), kind="stable")]


def distinct_grams(data, off, member, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct n-word shingle hashes of each document, their running counts, and the word counts.

    A document of fewer words than n, but not none, has its whole sequence as its one shingle.
    """
    starts, ends, first = word_spans(data, off, member)
    words = Rolling(data).of(starts, ends)
    h, before = grams(words, first, n)
    doc = owner(before)
    n_words = np.diff(first)
    short = np.flatnonzero((n_words > 0) & (n_words < n))
    if len(short):
        extra = np.empty(len(short), U64)
        for k in range(1, n):
            own = short[n_words[short] == k]
            if len(own):
                v = np.full(len(own), U64(1000 + k))
                for j in range(k):
                    v = v + words[first[own] + j] * _MULT[j]
                extra[np.searchsorted(short, own)] = mix(v)
        h, doc = np.concatenate((h, extra)), np.concatenate((doc, short))
    order = by_doc(h, doc)
    h, doc = h[order], doc[order]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    h, doc = h[fresh], doc[fresh]
    return h, np.searchsorted(doc, np.arange(len(off))).astype(np.int64), n_words


def lists(values: np.ndarray, before: np.ndarray, kind=pa.int64()) -> pa.Array:
    """Arrow list array from flat values and running counts."""
    return pa.ListArray.from_arrays(pa.array(before.astype(np.int32)), pa.array(values, kind))
