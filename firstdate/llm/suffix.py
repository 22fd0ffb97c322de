"""Suffix arrays over word or byte symbols inside one slab, and what is read off them."""

from __future__ import annotations

import numpy as np

U32 = np.uint64(32)
#: Suffixes of equal runs that are looked at together.
RUNS = 1 << 17


class WordSuffixArray:
    """Suffix order of all word positions of a slab, to a depth of ``depth`` words; suffixes end with their document.

    Symbols are the upper halves of 64-bit word hashes; two consecutive words make one 64-bit key, and ties
    are broken by rank doubling, which only touches suffixes that are still tied.
    """

    def __init__(self, words: np.ndarray, first: np.ndarray, depth: int):
        n = len(words)
        self.n = n
        self.stop = np.repeat(first[1:], np.diff(first))
        high = words >> U32
        follow = np.zeros(n, np.uint64)
        if n:
            follow[:-1] = high[1:]
            follow[self.stop[self.stop > 0] - 1] = 0
        self.key = (high << U32) | follow
        order = np.argsort(self.key)
        k = self.key[order]
        fresh = np.ones(n, bool)
        fresh[1:] = k[1:] != k[:-1]
        at = np.arange(n)
        rank = np.empty(n, np.int64)
        head = np.maximum.accumulate(np.where(fresh, at, 0)) if n else at
        rank[order] = head + 1
        width = 2
        while width < depth and n:
            tied = np.zeros(n, bool)
            tied[1:] |= ~fresh[1:]
            tied[:-1] |= ~fresh[1:]
            slots = np.flatnonzero(tied)
            if not len(slots):
                break
            p = order[slots]
            q = p + width
            beyond = np.where(q < self.stop[p], rank[np.minimum(q, n - 1)], 0)
            sub = (rank[p].astype(np.uint64) << U32) | beyond.astype(np.uint64)
            o = np.argsort(sub)
            order[slots], sub = p[o], sub[o]
            new = np.ones(len(slots), bool)
            new[1:] = sub[1:] != sub[:-1]
            fresh[slots] = new
            head = np.maximum.accumulate(np.where(fresh, at, 0))
            rank[order[slots]] = head[slots] + 1
            width *= 2
        self.order = order
        self.sorted_key = k

    def _key_at(self, slot: np.ndarray, shift: int) -> np.ndarray:
        p = self.order[slot] + shift
        return np.where(p < self.stop[self.order[slot]], self.key[np.minimum(p, self.n - 1)], np.uint64(0))

    def _bound(self, lo, hi, shift, want, right: bool):
        lo, hi = lo.copy(), hi.copy()
        while True:
            live = lo < hi
            if not live.any():
                return lo
            mid = (lo + hi) // 2
            k = self._key_at(np.minimum(mid, self.n - 1), shift)
            go = live & ((k <= want) if right else (k < want))
            lo = np.where(go, mid + 1, lo)
            hi = np.where(live & ~go, mid, hi)

    def ranges(self, patterns: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Slots [lo, hi) whose suffix starts with each pattern (rows of word hashes, ``lengths`` words of them)."""
        lo, hi = np.zeros(len(patterns), np.int64), np.full(len(patterns), self.n, np.int64)
        high = patterns >> U32
        for d in range(0, patterns.shape[1], 2):
            on = (lengths > d) & (lo < hi)
            if not on.any():
                break
            both = lengths > d + 1
            second = high[:, d + 1] if d + 1 < patterns.shape[1] else np.zeros(len(patterns), np.uint64)
            least = (high[:, d] << U32) | np.where(both, second, np.uint64(0))
            most = (high[:, d] << U32) | np.where(both, second, np.uint64(0xFFFFFFFF))
            if d == 0:
                a, b = np.searchsorted(self.sorted_key, least, "left"), np.searchsorted(self.sorted_key, most, "right")
                lo, hi = np.where(on, a, lo), np.where(on, b, hi)
            else:
                a = self._bound(lo[on], hi[on], d, least[on], False)
                b = self._bound(lo[on], hi[on], d, most[on], True)
                lo[on], hi[on] = a, b
        return lo, hi


def prefix_ranks(data: np.ndarray, stop: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffix order of the positions with ``depth`` bytes before their ``stop``: (positions in order, rank of the first ``depth`` bytes).

    Ranks of 8-byte prefixes come from the bytes, those of 16, 32, ... bytes by doubling; the last step
    joins two overlapping halves.  depth is 16 or more.
    """
    n = len(data)
    room = stop - np.arange(n)
    at = np.flatnonzero(room >= 8)
    key = np.zeros(len(at), np.uint64)
    for k in range(8):
        key = (key << np.uint64(8)) | data[at + k]
    rank = np.zeros(n, np.uint64)
    width = 8
    while True:
        order = np.argsort(key)
        k = key[order]
        fresh = np.ones(len(k), bool)
        fresh[1:] = k[1:] != k[:-1]
        dense = np.cumsum(fresh)
        at = at[order]
        rank[at] = dense.astype(np.uint64)
        if width >= depth:
            return at, dense
        step = min(width, depth - width)
        at = np.flatnonzero(room >= width + step)
        key = (rank[at] << U32) | rank[at + step]
        width += step


def smaller_before(x: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """For each place the nearest place before it, not before ``begin`` of its run, with a smaller value; begin - 1 or less if there is none.

    Minima of 1, 2, 4, ... values that end at each place tell how far only larger values reach.
    """
    n = len(x)
    if not n:
        return np.zeros(0, np.int64)
    at = np.arange(n)
    longest, minima, width = int((at - begin).max()) + 1, [x], 1
    while 2 * width <= longest:
        m = minima[-1].copy()
        m[width:] = np.minimum(minima[-1][width:], minima[-1][:-width])
        minima.append(m)
        width *= 2
    p = at - 1
    for m in reversed(minima):
        p = np.where((p - width + 1 >= begin) & (m[np.maximum(p, 0)] > x), p - width, p)
        width //= 2
    return p


def longest_previous_factors(ranks: np.ndarray, position: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For suffixes in suffix order: whether the longest previous factor, and whether any other match, has the ranks' depth or more.

    A suffix's longest previous factor is its match with the previous or with the next suffix in suffix order that has a
    smaller position, whichever is longer.  Matches of the depth or more are those inside a run of equal ranks, so
    both neighbours are looked for inside the run; suffixes that are alone in theirs have shorter factors.
    """
    fresh = np.ones(len(ranks), bool)
    fresh[1:] = ranks[1:] != ranks[:-1]
    alone = fresh & np.append(fresh[1:], True)
    slots = np.flatnonzero(~alone)
    first, other = np.zeros(len(ranks), bool), ~alone
    heads = np.append(np.flatnonzero(fresh[slots]), len(slots))
    a = 0
    while a < len(heads) - 1:  # whole runs, of RUNS suffixes together unless one is longer
        b = max(int(np.searchsorted(heads, heads[a] + RUNS, side="right")) - 1, a + 1)
        own = slots[heads[a] : heads[b]]
        begin = np.repeat(heads[a:b], np.diff(heads[a : b + 1])) - heads[a]
        end = np.repeat(heads[a + 1 : b + 1], np.diff(heads[a : b + 1])) - heads[a] - 1
        last, x = len(own) - 1, position[own]
        earlier = smaller_before(x, begin) >= begin  # previous smaller position
        later = smaller_before(x[::-1], (last - end)[::-1])[::-1] >= last - end  # next smaller position, from the other end
        first[own] = earlier | later
        a = b
    return first, other
