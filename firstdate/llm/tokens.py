"""Token counts by finite-state transducers compiled from a byte-level BPE vocabulary.

Two deterministic transducers replace the tokenizer.  The first reads character classes and marks where its
words (pre-tokens) begin; texts are cut into chunks of CHUNK characters, each chunk's map from every entry
state to its exit state is computed for all chunks at once, and the maps are composed by a parallel prefix scan,
which gives each chunk its entry state.  The second reads the bytes of a word; its state is the last token of
each prefix, its transitions carry the change of the number of emitted tokens, and the sum of these changes is
the word's count.  A transition takes the one token that ends here and may follow the last token before it; which
pairs may follow each other is compiled from the merges as pairs appear.

Defined results: null and empty text have 0 bytes and 0 tokens; the vocabulary's special strings inside a text
are one token each and end the words before them, as in the library's default; all rows are kept, and other
columns are not read.
"""

from __future__ import annotations

import json
import sys
import unicodedata

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions.ship import Shared
from . import kernel as K

CHUNK = 64
#: Known words of a task beyond which no more are remembered.
REMEMBERED = 400_000

# Symbols of the word transducer: classes of characters.
LETTER, NUMBER, SPACE, WHITE, QUOTE, OTHER, STMD, RV, L_, E_, END = range(11)
# Its states; _1 and _2 tell white space of one character from more.
START, LETTERS, NUMBERS, OTHERS, QUOTED, QUOTED_RV, QUOTED_L, SPACE_1, SPACE_2, WHITE_1, WHITE_2 = range(11)
HERE, BACK = 1, 2  # output bits: a word begins at this character, at the one before
#: Unicode White_Space beyond ASCII (fixed values).
WHITE_SPACE = [0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]


def word_transducer() -> tuple[np.ndarray, np.ndarray]:
    """Next states and output bits, by state and symbol, of the published split pattern of this tokenizer family."""
    run = {**dict.fromkeys((LETTER, STMD, RV, L_, E_), LETTERS), NUMBER: NUMBERS, QUOTE: OTHERS, OTHER: OTHERS}
    step, out = np.zeros((11, 11), np.uint8), np.zeros((11, 11), np.uint8)

    def plain(state: int, symbol: int) -> tuple[int, int]:
        if symbol == END:
            return START, 0
        if symbol in (SPACE, WHITE):
            if state in (SPACE_1, SPACE_2, WHITE_1, WHITE_2):
                return (SPACE_2 if symbol == SPACE else WHITE_2), 0
            return (SPACE_1 if symbol == SPACE else WHITE_1), HERE
        to = run[symbol]
        if state == to:
            return to, 0
        if state == SPACE_1:  # a lone space belongs to what follows
            return to, 0
        if state == SPACE_2:  # the last of several does
            return to, BACK
        if symbol == QUOTE:  # begins a word: an ending may follow
            return QUOTED, (HERE | BACK if state == WHITE_2 else HERE)
        return to, (HERE | BACK if state == WHITE_2 else HERE)

    for symbol in range(11):
        for state in (START, LETTERS, NUMBERS, OTHERS, SPACE_1, SPACE_2, WHITE_1, WHITE_2):
            step[state, symbol], out[state, symbol] = plain(state, symbol)
        # after a leading quote
        if symbol in (QUOTE, OTHER):
            step[QUOTED, symbol] = OTHERS
        elif symbol in (STMD, RV, L_):
            step[QUOTED, symbol] = {STMD: START, RV: QUOTED_RV, L_: QUOTED_L}[symbol]
        else:
            step[QUOTED, symbol], out[QUOTED, symbol] = plain(OTHERS, symbol)
        for state, closing in ((QUOTED_RV, E_), (QUOTED_L, L_)):
            if symbol == closing:
                step[state, symbol] = START
            else:  # it was a quote and a word of letters
                to, bits = plain(LETTERS, symbol)
                step[state, symbol], out[state, symbol] = to, bits | BACK
    return step, out


def _character_classes() -> np.ndarray:
    table = np.full(sys.maxunicode + 1, OTHER, np.uint8)
    for c in range(sys.maxunicode + 1):
        k = unicodedata.category(chr(c))[0]
        if k in "LN":
            table[c] = LETTER if k == "L" else NUMBER
    table[list(range(9, 14)) + WHITE_SPACE] = WHITE
    table[32], table[39] = SPACE, QUOTE
    for text, symbol in (("stmd", STMD), ("rv", RV), ("l", L_), ("e", E_)):
        table[[ord(c) for c in text]] = symbol
    return table


def _byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte in vocabularies of this family."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class Transducer:
    """Compiled tables; read-only, sent to the tasks."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            given = json.load(f)
        alphabet = _byte_alphabet()
        model = given["model"]
        vocabulary = {tuple(alphabet[c] for c in t): i for t, i in model["vocab"].items() if all(c in alphabet for c in t)}
        # tokens in the order of their merges: single bytes, then one for each merge
        number = {(b,): b for b in range(256)}
        left, right = np.arange(256).tolist(), np.arange(256).tolist()
        for merge in model["merges"]:
            a, b = (tuple(alphabet[c] for c in part) for part in (merge if isinstance(merge, list) else merge.split(" ")))
            if a + b not in number and a + b in vocabulary:
                number[a + b] = len(left)
                left.append(number[a])
                right.append(number[b])
        self.left, self.right = np.array(left), np.array(right)
        tokens = sorted(number, key=number.get)
        size = np.array([len(t) for t in tokens])
        flat = np.array([b for t in tokens for b in t], np.uint8)
        stop = np.cumsum(size)
        hashes = K.Rolling(flat).of(stop - size, stop)
        self.by_length = {}
        for n in np.unique(size).tolist():
            ids = np.flatnonzero(size == n)
            o = ids[np.argsort(hashes[ids])]
            self.by_length[n] = (hashes[o], o)
        merged = (self.left[256:].astype(np.uint64) << np.uint64(32)) | self.right[256:].astype(np.uint64)
        o = np.argsort(merged)
        self.merge_key, self.merge_id = merged[o], o + 256
        self.classes = _character_classes()
        self.step, self.out = word_transducer()
        self.special = [t["content"].encode() for t in given.get("added_tokens", [])]

    # --- words -----------------------------------------------------------------------------------------

    def word_starts(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """First bytes of all words; words end with their document."""
        lead = np.flatnonzero((data & 0xC0) != 0x80)
        first = data[lead].astype(np.int64)
        extra = (first >= 0xC0).astype(np.int64) + (first >= 0xE0) + (first >= 0xF0)
        point = np.where(extra == 0, first, first & np.array([0x7F, 0x1F, 0x0F, 0x07])[extra])
        for k in (1, 2, 3):
            more = np.flatnonzero(extra >= k)
            point[more] = (point[more] << 6) | (data[lead[more] + k] & 0x3F)
        # an END after each document
        ends = np.searchsorted(lead, off[1:])
        symbols = np.insert(self.classes[point], ends, END)
        place = np.insert(lead, ends, off[1:])
        n = len(symbols)
        chunks = -(-n // CHUNK)
        grid = np.full(chunks * CHUNK, END, np.uint8)
        grid[:n] = symbols
        grid = grid.reshape(chunks, CHUNK)
        states = np.tile(np.arange(11, dtype=np.uint8), (chunks, 1))
        for k in range(CHUNK):
            states = self.step[states, grid[:, k : k + 1]]
        # prefix scan of the chunk maps by doubling
        reach, width = states.copy(), 1
        while width < chunks:
            later = np.take_along_axis(reach[width:], reach[:-width].astype(np.int64), 1)
            reach = np.concatenate((reach[:width], later))
            width *= 2
        state = np.full(chunks, START, np.uint8)
        state[1:] = reach[:-1, START]
        bits = np.empty((chunks, CHUNK), np.uint8)
        for k in range(CHUNK):
            bits[:, k] = self.out[state, grid[:, k]]
            state = self.step[state, grid[:, k]]
        bits = bits.ravel()[:n]
        begin = (bits & HERE).astype(bool)
        begin[:-1] |= (bits[1:] & BACK).astype(bool)
        begin &= symbols != END
        return place[begin]

    # --- tokens of a word ------------------------------------------------------------------------------

    def _merge_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = (a.astype(np.uint64) << np.uint64(32)) | b.astype(np.uint64)
        at = np.minimum(np.searchsorted(self.merge_key, key), len(self.merge_key) - 1)
        return np.where(self.merge_key[at] == key, self.merge_id[at], -1)

    def may_follow(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether b may stand after a: no merge across their border comes before the merges that made them.

        The border is followed inwards by undoing the later of the two tokens' merges, again and again.
        """
        good = np.ones(len(a), bool)
        live = np.arange(len(a))
        a, b = a.copy(), b.copy()
        bound = np.full(len(a), np.iinfo(np.int64).max)
        while len(live):
            across = self._merge_of(a, b)
            clash = (across >= 0) & (across < bound)
            good[live[clash]] = False
            on = ~clash & ((a >= 256) | (b >= 256))
            live, a, b = live[on], a[on], b[on]
            undo_a = a > b
            bound = np.where(undo_a, a, b + 1)
            a, b = np.where(undo_a, self.right[a], a), np.where(undo_a, b, self.left[b])
        return good


class Counter:
    """Counts of one task, with the pairs and words that it has met."""

    def __init__(self, tables: Transducer):
        self.t = tables
        self.pairs, self.pair_good = np.zeros(0, np.uint64), np.zeros(0, bool)
        self.words, self.word_counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)

    def _follows(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = (a.astype(np.uint64) << np.uint64(32)) | b.astype(np.uint64)
        at = np.searchsorted(self.pairs, key)
        known = at < len(self.pairs)
        known[known] = self.pairs[at[known]] == key[known]
        if not known.all():
            new = np.unique(key[~known])
            good = self.t.may_follow((new >> np.uint64(32)).astype(np.int64), (new & np.uint64(0xFFFFFFFF)).astype(np.int64))
            where = np.searchsorted(self.pairs, new)
            self.pairs, self.pair_good = np.insert(self.pairs, where, new), np.insert(self.pair_good, where, good)
            at = np.searchsorted(self.pairs, key)
        return self.pair_good[at]

    def count_words(self, data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Tokens of words given by their bytes' places."""
        out = np.zeros(len(size), np.int64)
        group = np.ceil(np.log2(np.maximum(size, 8))).astype(np.int64)
        for g in np.unique(group):
            rows = np.flatnonzero(group == g)
            most = max(1, 4_000_000 >> int(g))
            for r in (rows[i : i + most] for i in range(0, len(rows), most)):
                out[r] = self._count(data, start[r], size[r])
        return out

    def _count(self, data, start, size):
        order = np.argsort(-size, kind="stable")
        start, size = start[order], size[order]
        begin = np.concatenate(([0], np.cumsum(size + 1)))  # a place before each word's first byte
        at = np.repeat(start - begin[:-1] - 1, size + 1) + np.arange(begin[-1])
        text = data[np.maximum(at, 0)]
        roll = K.Rolling(text)
        inner = np.arange(begin[-1]) - np.repeat(begin[:-1], size + 1)  # bytes of the prefix that ends here
        token = {}
        for n, (hashes, ids) in self.t.by_length.items():
            p = np.flatnonzero(inner >= n)
            if not len(p):
                continue
            if n == 1:
                token[n] = (p, text[p].astype(np.int64))
                continue
            h = roll.of(p - n + 1, p + 1)
            k = np.minimum(np.searchsorted(hashes, h), len(hashes) - 1)
            hit = hashes[k] == h
            token[n] = (p[hit], ids[k[hit]])
        # by place: candidates from the longest token to the shortest
        place = np.concatenate([v[0] for v in token.values()])
        ids = np.concatenate([v[1] for v in token.values()])
        length = np.concatenate([np.full(len(v[0]), n) for n, v in token.items()])
        step = inner[place]
        o = np.lexsort((-length, step))
        place, ids, length, step = place[o], ids[o], length[o], step[o]
        last = np.full(begin[-1], -1, np.int64)
        count = np.zeros(begin[-1], np.int64)
        bounds = np.searchsorted(step, np.arange(1, int(size[0]) + 2))
        for j in range(len(bounds) - 1):
            a, b = bounds[j], bounds[j + 1]
            if a == b:
                continue
            p, t, n = place[a:b], ids[a:b], length[a:b]
            before = p - n
            good = n == j + 1
            check = np.flatnonzero(~good)
            check = check[last[before[check]] >= 0]
            good[check] = self._follows(last[before[check]], t[check])
            p, t, before = p[good], t[good], before[good]
            last[p] = t
            count[p] = count[before] + 1  # the transition's change is count[p] - count[p - 1]
        out = np.empty(len(size), np.int64)
        out[order] = count[begin[1:] - 1]
        return out

    def documents(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Tokens of each document of a slab."""
        extra = np.zeros(len(off) - 1, np.int64)
        owner = None
        raw = data.tobytes()
        cuts = []
        for s in self.t.special:
            p = raw.find(s)
            while p >= 0:
                d = int(np.searchsorted(off, p, side="right")) - 1
                if p + len(s) <= off[d + 1]:
                    cuts.append((p, p + len(s), d))
                    p = raw.find(s, p + len(s))
                else:
                    p = raw.find(s, p + 1)
        if cuts:
            np.add.at(extra, [c[2] for c in cuts], 1)
            keep = np.ones(len(data), bool)
            for a, b, _ in cuts:
                keep[a:b] = False
            edges = np.unique(np.concatenate((off, [c[0] for c in cuts], [c[1] for c in cuts])))
            moved = np.concatenate(([0], np.cumsum(keep)))
            owner = np.searchsorted(off, edges[:-1], side="right") - 1
            data, off = data[keep], moved[edges]
        start = self.t.word_starts(data, off) if len(data) else np.zeros(0, np.int64)
        total = np.zeros(len(off) - 1, np.int64)
        if len(start):
            stop = np.append(start[1:], len(data))
            doc = np.searchsorted(off, start, side="right") - 1
            h = K.Rolling(data).of(start, stop)
            u, index, inverse = np.unique(h, return_index=True, return_inverse=True)
            at = np.searchsorted(self.words, u)
            known = at < len(self.words)
            known[known] = self.words[at[known]] == u[known]
            counts = np.zeros(len(u), np.int64)
            counts[known] = self.word_counts[at[known]]
            new = np.flatnonzero(~known)
            if len(new):
                i = index[new]
                counts[new] = self.count_words(data, start[i], stop[i] - start[i])
                if len(self.words) < REMEMBERED:
                    self.words, self.word_counts = np.insert(self.words, at[new], u[new]), np.insert(self.word_counts, at[new], counts[new])
            total = np.bincount(doc, weights=counts[inverse], minlength=len(off) - 1).astype(np.int64)
        if owner is not None:
            return extra + np.bincount(owner, weights=total, minlength=len(extra)).astype(np.int64)
        return total + extra


def counts(docs: DataFrame, tables: Transducer, key: str = "doc_id", text: str = "text", limit: int = 1024) -> DataFrame:
    """key, n_bytes, n_tokens and over_limit of every row."""
    kind = docs.schema[key].dataType.simpleString()
    shared = Shared(docs.sparkSession, tables)

    def run(batches):
        counter = None
        for batch in batches:
            counter = counter or Counter(shared.value)
            data, off = K.utf8(batch.column(1))
            parts = [counter.documents(data[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in K.slabs(off)]
            n = np.concatenate(parts) if parts else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(off)), pa.array(n), pa.array(n > limit)], [key, "n_bytes", "n_tokens", "over_limit"])

    return docs.select(key, text).mapInArrow(K.tidy(run), f"`{key}` {kind}, n_bytes long, n_tokens long, over_limit boolean")
