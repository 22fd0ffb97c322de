"""Quality rules: base text statistics and a hashed n-gram log-likelihood ratio.

Two multinomials over hashed word uni- and bigrams are counted, one over all documents (raw corpus) and
one over the trusted documents, both whole.  A document's score is the mean of log p_trusted - log p_raw
over its n-grams, so length cancels; a fixed threshold decides.

Defined results: null or empty text has no words, fails the base rule and has score 0.  Repeated rows,
null ids and extra columns pass through row by row.  Without trusted rows every score is 0.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .vectors import summed

SYMBOL = np.zeros(256, dtype=bool)
SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True
#: Buckets of each multinomial.
BUCKETS = 1 << 14
#: Additive mass of each bucket, as a share of an average bucket.
SMOOTHING = 0.5
#: Documents whose mean log ratio is below this are dropped.
THRESHOLD = -0.12
#: Least words of a document that is trusted by rule.
TRUSTED_WORDS = 20


def _buckets(data, off, buckets):
    """Buckets of all uni- and bigrams with the running counts of each kind."""
    starts, ends, first = K.word_spans(data, off, K.VISIBLE)
    words = K.Rolling(data).of(starts, ends)
    two, before = K.grams(words, first, 2)
    mask = K.U64(buckets - 1)
    return starts, ends, first, words, (words & mask).astype(np.int64), (two & mask).astype(np.int64), before


def fit(docs: DataFrame, text: str = "text", trusted: str | None = None, buckets: int = BUCKETS) -> np.ndarray:
    """Log ratio of each bucket.

    ``trusted`` names a boolean column that marks the trusted documents; without it those are trusted that
    break no base rule at all: TRUSTED_WORDS words or more, no symbol, no repeated line, no repeated window.
    Both counts are taken in one scan that moves no text.
    """
    rows = docs.select(F.col(text).alias("_x"), (F.col(trusted) if trusted else F.lit(None)).cast("boolean").alias("_m")).where("_x is not null")
    by_rule = trusted is None

    def add(batch: pa.RecordBatch, total: np.ndarray) -> None:
        data, off = K.utf8(batch.column(0))
        good = np.asarray(batch.column(1).fill_null(False).to_numpy(zero_copy_only=False), bool)
        for i, j in K.slabs(off):
            own, at = data[off[i] : off[j]], off[i : j + 1] - off[i]
            cut = _buckets(own, at, buckets)
            flag = good[i:j]
            if by_rule:
                n, _, symbols, dup, rep = _statistics(own, at, cut)
                flag = (n >= TRUSTED_WORDS) & (symbols + dup + rep == 0)
            for b, run in ((cut[4], cut[2]), (cut[5], cut[6])):
                total[:buckets] += np.bincount(b, minlength=buckets)
                total[buckets:] += np.bincount(b[np.repeat(flag, np.diff(run))], minlength=buckets)

    counts = summed(rows, 2 * buckets, add)
    raw, trust = counts[:buckets].astype(float), counts[buckets:].astype(float)
    if not trust.sum() or not raw.sum():
        return np.zeros(buckets)
    p, q = (c + SMOOTHING * c.sum() / buckets for c in (trust, raw))
    return np.log(p / p.sum()) - np.log(q / q.sum())


def apply(docs: DataFrame, ratio: np.ndarray, text: str = "text", key: str = "doc_id", threshold: float = THRESHOLD) -> DataFrame:
    """One row per document: key, base statistics, base_failed, score and kept."""
    buckets = len(ratio)
    table = ratio.astype(np.float64)
    kind = docs.schema[key].dataType.simpleString()
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score"]

    def run(batches):
        for batch in batches:
            data, off = K.utf8(batch.column(1))
            parts = [_measure(data[off[i] : off[j]], off[i : j + 1] - off[i], table, buckets) for i, j in K.slabs(off)]
            cols = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0)] * 6
            n, chars, symbols, dup, rep, score = cols
            failed = (n < 10) | (100 * rep > 20 * n)
            out = [pa.array(c.astype(np.int64)) for c in (n, chars, symbols, dup, rep)]
            out += [pa.array(failed.astype(bool)), pa.array(~failed.astype(bool) & (score >= threshold)), pa.array(score.astype(float))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *out], [key, *names])

    shape = f"`{key}` {kind}, " + ", ".join(f"{x} long" for x in names[:5]) + ", base_failed boolean, kept boolean, score double"
    return docs.select(key, text).mapInArrow(K.tidy(run), shape)


def _statistics(data, off, cut):
    starts, _, first, words = cut[:4]
    n = np.diff(first)
    head = (data & 0xC0) != 0x80
    doc_sum = lambda mask: np.diff(np.concatenate(([0], np.cumsum(mask)))[off])
    chars = doc_sum(head & K.VISIBLE[data])
    symbols = doc_sum(SYMBOL[data])
    # lines: each document's start and what follows each line feed
    edge = np.zeros(len(data) + 1, bool)
    edge[off[:-1][np.diff(off) > 0]] = True
    edge[1:][data == 10] = True
    begin = np.flatnonzero(edge[:-1])
    stop = np.append(begin[1:], len(data))
    stop = np.where((stop > begin) & (data[np.maximum(stop - 1, 0)] == 10), stop - 1, stop) if len(begin) else stop[:0]
    real = np.searchsorted(starts, stop) > np.searchsorted(starts, begin)
    begin, stop = begin[real], stop[real]
    doc = (np.searchsorted(off, begin, side="right") - 1).astype(np.int64)
    h = K.Rolling(data).of(begin, stop)
    order = K.by_doc(h, doc)
    again = np.zeros(len(h), bool)
    again[order[1:]] = (h[order[1:]] == h[order[:-1]]) & (doc[order[1:]] == doc[order[:-1]])
    dup = np.bincount(doc[again], minlength=len(n))
    # words in five-word windows that stand twice
    five, before5 = K.grams(words, first, 5)
    twice = K.repeated(K.mix(five + K.owner(before5).astype(np.uint64) * K.U64(0xD6E8FEB86659FD93)))
    at = np.arange(before5[-1]) + np.repeat(first[:-1] - before5[:-1], np.diff(before5))
    rep = K.per_doc(K.covered(at[twice], 5, len(words)), first)
    return n, chars, symbols, dup, rep


def _measure(data, off, table, buckets):
    cut = _buckets(data, off, buckets)
    _, _, first, _, one, two, before2 = cut
    n, chars, symbols, dup, rep = _statistics(data, off, cut)
    total = lambda b, run: np.diff(np.concatenate(([0.0], np.cumsum(table[b])))[run])
    grams = n + np.diff(before2)
    score = (total(one, first) + total(two, before2)) / np.maximum(grams, 1)
    return n, chars, symbols, dup, rep, np.round(score, 9)
