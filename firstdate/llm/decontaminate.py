"""Benchmark decontamination by suffix arrays of the training documents.

Every slab of documents is a shard with a suffix array over its words.  Each test suffix, the benchmark
words from one position on, is binary-searched in every shard; what it finds gives the places of verbatim
matches of ``window`` words (a shorter item is one window), which chain to the longest matches.  Documents
with a match can then be removed.

Windows of one item that stand at consecutive places of the item and of the document are parts of one longer
match; a match that is shorter than a window affects no document and is not reported.

The benchmark's word hashes (8 bytes a word) go to the executors as broadcast variables, in blocks of at most
BLOCK_WORDS words that the driver makes one after the other; with more than one block each is searched by a step of
its own, over the same rows without a shuffle.

Defined results: null or empty text has no words and no hit; an item without words, or null, never occurs;
an item with a null id marks hits but is not listed; repeated items count once by id; repeated documents and
null document ids keep their rows; other columns are not read, so clashing names do no harm.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ship import Shared
from . import kernel as K
from .suffix import WordSuffixArray

WINDOW = 10
BLOCK_WORDS = 16_000_000
#: Windows that are searched at once in a shard.
AT_ONCE = 100_000


def _lower_words(column):
    data, off = K.utf8(column)
    return K.LOWER[data], off


class Probe:
    """Windows of some benchmark items: hashes of all words, and first word, length and (item << 32 | place in the item) of each window."""

    def __init__(self, texts: list[str], numbers: list[int], window: int):
        data, off = _lower_words(pa.array(texts, pa.string()))
        starts, ends, first = K.word_spans(data, off, K.ALNUM)
        self.words = K.Rolling(data).of(starts, ends)
        size = np.diff(first)
        per = np.where(size > 0, np.maximum(size - window, 0) + 1, 0)
        doc = np.repeat(np.arange(len(per)), per)
        place = np.arange(len(doc)) - np.repeat(np.cumsum(per) - per, per)
        self.start, self.lengths = first[doc] + place, np.minimum(size[doc], window)
        self.codes = (np.array(numbers, np.int64)[doc] << 32) | place
        self.window = window

    def _patterns(self, a: int, b: int) -> np.ndarray:
        k = np.arange(self.window)
        at = np.minimum(self.start[a:b, None] + k, len(self.words) - 1)
        return np.where(k < self.lengths[a:b, None], self.words[at], np.uint64(0))

    def find(self, data: np.ndarray, off: np.ndarray):
        """(words per document, starts, lengths and codes of all occurrences) in one slab; starts count from the slab's first word."""
        starts, ends, first = K.word_spans(data, off, K.ALNUM)
        words = K.Rolling(data).of(starts, ends)
        parts = [(np.zeros(0, np.int64),) * 3]
        if len(words) and len(self.lengths):
            shard = WordSuffixArray(words, first, self.window)
            for a in range(0, len(self.lengths), AT_ONCE):
                parts.append(self._occurrences(shard, words, a, min(a + AT_ONCE, len(self.lengths))))
        return first, *(np.concatenate(c) for c in zip(*parts, strict=True))

    def _occurrences(self, shard: WordSuffixArray, words: np.ndarray, a: int, b: int):
        patterns, lengths = self._patterns(a, b), self.lengths[a:b]
        lo, hi = shard.ranges(patterns, lengths)
        per = np.maximum(hi - lo, 0)
        which = np.repeat(np.arange(len(per)), per)
        at = shard.order[np.arange(len(which)) - np.repeat(np.cumsum(per) - per, per) + lo[which]]
        true = at + lengths[which] <= shard.stop[at]
        for k in range(self.window):  # whole hashes, beyond the halves that the order is made of
            true &= (lengths[which] <= k) | (words[np.minimum(at + k, len(words) - 1)] == patterns[which, k])
        which = which[true]
        return at[true], lengths[which], self.codes[a:b][which]


def _pack(first, at, lengths, codes):
    """Occurrences by document as two lists: word position * 64 + length, and code."""
    doc = np.searchsorted(first, at, side="right") - 1
    o = np.argsort(doc, kind="stable")
    doc = doc[o]
    return doc, (at[o] - first[doc]) * 64 + lengths[o], codes[o]


def longest(at: np.ndarray, lengths: np.ndarray, codes: np.ndarray) -> tuple[int, int]:
    """Longest match of one document and its first word, the smallest of several, from its occurrences."""
    item, offset = codes >> 32, codes & 0xFFFFFFFF
    o = np.lexsort((at, at - offset, item))
    at, lengths, item, diagonal = at[o], lengths[o], item[o], (at - offset)[o]
    fresh = np.ones(len(at), bool)
    fresh[1:] = (item[1:] != item[:-1]) | (diagonal[1:] != diagonal[:-1]) | (at[1:] != at[:-1] + 1)
    begin = np.flatnonzero(fresh)
    last = np.append(begin[1:], len(at)) - 1
    size = at[last] + lengths[last] - at[begin]
    return int(size.max()), int(at[begin][size == size.max()].min())


def _blocks(benchmark: DataFrame, key: str, text: str):
    """Blocks of (texts, numbers, ids as strings or None), read by the driver row by row; one block is held at a time."""
    texts, numbers, ids, size, n = [], [], [], 0, 0
    for row in benchmark.select(F.col(key).cast("string"), F.col(text)).where(F.col(text).isNotNull()).toLocalIterator():
        words = len(row[1]) // 2 + 1
        if size and size + words > BLOCK_WORDS:
            yield texts, numbers, ids
            texts, numbers, ids, size = [], [], [], 0
        size += words
        texts.append(row[1])
        numbers.append(n)
        ids.append(row[0])
        n += 1
    yield texts, numbers, ids


def _probes(spark, benchmark: DataFrame, item: str, item_text: str, window: int):
    """Broadcast probe of each block, with the ids of its items."""
    if not 0 < window < 64:
        raise ValueError("a window has 1 to 63 words")
    for texts, numbers, ids in _blocks(benchmark, item, item_text):
        yield Shared(spark, Probe(texts, numbers, window)), ids


def _search(docs: DataFrame, key: str, text: str, benchmark: DataFrame, item: str, item_text: str, window: int):
    """docs' key and text with lists of occurrences, and the item ids."""
    ids = []
    kind = docs.schema[key].dataType.simpleString()
    found = docs.select(F.col(key).alias("k"), F.col(text).alias("x"), F.lit(0).cast("long").alias("n"), F.array().cast("array<long>").alias("at"), F.array().cast("array<long>").alias("item"))
    for shared, own in _probes(docs.sparkSession, benchmark, item, item_text, window):
        ids += own

        def run(batches, shared=shared):
            probe = shared.value
            for batch in batches:
                data, off = _lower_words(batch.column(1))
                n, docs_, at, item_ = [np.zeros(0, np.int64)], [], [], []
                for i, j in K.slabs(off):
                    first, p, m, q = probe.find(data[off[i] : off[j]], off[i : j + 1] - off[i])
                    d, packed, q = _pack(first, p, m, q)
                    n.append(np.diff(first))
                    docs_.append(d + i)
                    at.append(packed)
                    item_.append(q)
                out = [pa.array(np.concatenate(n))]
                doc = np.concatenate(docs_) if docs_ else np.zeros(0, np.int64)
                before = np.searchsorted(doc, np.arange(batch.num_rows + 1)).astype(np.int64)
                for new, old in ((at, batch.column(3)), (item_, batch.column(4))):
                    new = K.lists(np.concatenate(new) if new else np.zeros(0, np.int64), before)
                    if len(old.flatten()):
                        new = pa.array([a + b for a, b in zip(old.to_pylist(), new.to_pylist(), strict=True)], pa.list_(pa.int64()))
                    out.append(new)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *out], ["k", "x", "n", "at", "item"])

        found = found.mapInArrow(K.tidy(run), f"k {kind}, x string, n long, at array<long>, item array<long>")
    return found, ids


def report(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", window: int = WINDOW) -> DataFrame:
    """key, n_words, n_hit, n_items, items_sha256, contaminated, longest_match and its first word of every row."""
    found, ids = _search(docs, key, text, benchmark, item, item_text, window)
    kind = docs.schema[key].dataType.simpleString()
    empty = hashlib.sha256(b"").hexdigest()
    named = Shared(docs.sparkSession, ids)

    def run(batches):
        ids = named.value
        for batch in batches:
            rows = batch.num_rows
            hit, count, most, place, digest = np.zeros(rows, np.int64), np.zeros(rows, np.int64), np.zeros(rows, np.int64), [None] * rows, [empty] * rows
            runs = np.diff(batch.column(3).offsets.to_numpy())
            for r in np.flatnonzero(runs):
                packed, codes = (batch.column(c)[int(r)].values.to_numpy() for c in (3, 4))
                at, m = packed // 64, packed % 64
                hit[r] = K.covered(at, m, int(batch.column(2)[int(r)].as_py())).sum()
                names = sorted({ids[i] for i in np.unique(codes >> 32).tolist()} - {None})
                count[r] = len(names)
                digest[r] = hashlib.sha256(",".join(names).encode()).hexdigest()
                most[r], place[r] = longest(at, m, codes)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), pa.array(hit), pa.array(count), pa.array(digest), pa.array(hit > 0), pa.array(most), pa.array(place, pa.int64())],
                [key, "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "longest_match", "match_word"],
            )

    return found.select("k", "k", "n", "at", "item").toDF("k", "_", "n", "at", "item").mapInArrow(K.tidy(run), f"`{key}` {kind}, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, longest_match long, match_word long")


def remove(docs: DataFrame, benchmark: DataFrame, text: str = "text", item: str = "item_id", item_text: str = "text", window: int = WINDOW) -> DataFrame:
    """The rows of ``docs``, with all their columns, that have no word inside a benchmark window."""
    for shared, _ in _probes(docs.sparkSession, benchmark, item, item_text, window):

        def run(batches, shared=shared):
            probe = shared.value
            for batch in batches:
                data, off = _lower_words(batch.column(batch.schema.get_field_index(text)))
                keep = np.ones(batch.num_rows, bool)
                for i, j in K.slabs(off):
                    first, at, _, _ = probe.find(data[off[i] : off[j]], off[i : j + 1] - off[i])
                    keep[i + np.searchsorted(first, at, side="right") - 1] = False
                yield batch.filter(pa.array(keep))

        docs = docs.mapInArrow(K.tidy(run), docs.schema)
    return docs


SQL = rf"""
with d as materialized (select row_number() over () as r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from documents),
b as materialized (select row_number() over () as q, item_id::varchar as item, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from benchmark),
bw as (select q, item, m, o, array_to_string(ws[o + 1 : o + m], ' ') as x from (select *, unnest(range(0, len(ws) - m + 1)) as o from (select *, least(len(ws), {WINDOW}) as m from b where len(ws) > 0))),
dw as (select r, m, p, array_to_string(ws[p + 1 : p + m], ' ') as x from (select r, ws, m, unnest(range(0, len(ws) - m + 1)) as p from d, (select distinct m from bw) where len(ws) >= m)),
h as materialized (select r, q, item, m, o, p from dw join bw using (m, x)),
hit as (select r, count(distinct w) as n_hit from (select r, unnest(range(p, p + m)) as w from h) group by r),
named as (select r, count(distinct item) as n_items, string_agg(distinct item, ',' order by item) as items from h group by r),
island as (select r, q, p - o as diagonal, p, m, p - row_number() over (partition by r, q, p - o order by p) as run from h),
chain as (select r, min(p) as p, max(p + m) - min(p) as size from island group by r, q, diagonal, run),
best as (select r, max(size) as size, min(p) filter (size = top) as p from (select *, max(size) over (partition by r) as top from chain) group by r)
select doc_id, cast(len(ws) as bigint) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, sha256(coalesce(items, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated,
  cast(coalesce(size, 0) as bigint) as longest_match, cast(p as bigint) as match_word
from d left join hit using (r) left join named using (r) left join best using (r)
"""
