"""Naive Bayes over yearly unigram models, plain and averaged along time by a box kernel.

With additive mass the score of a year splits into a part that no word touches and a sparse part over the cells
(word, year) that were seen in some year of the window:

    score(y | d) = log prior(y) + |d| log b(y) + sum over seen words tf log(1 + e(y, w) / b(y))

where b is the mean mass of an unseen word over the window and e the mean of counts over totals.  predict() says that
in joins; predict_merged() joins documents by blocks and makes no row for a year; predict_dense() broadcasts the seen
cells, whose number vocabulary times years bounds, and moves no text.

Defined results: a document without a known word gets the year of the greatest prior and base; a document without any
row in its bag is not predicted by predict(), and by predict_dense() like one without known words; ties go to the earlier
year; a null term is no term; no training rows leave the smoothing alone, and no documents give no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ship import Shared


def prior(train: DataFrame, years: DataFrame, year: str = "epoch_year", add: float = 1.0) -> DataFrame:
    """year and log_prior over the whole label range."""
    seen = train.groupBy(F.col(year).alias("year")).agg(F.count("*").alias("n"))
    grid = years.join(seen, "year", "left").select("year", (F.coalesce("n", F.lit(0)) + add).alias("m"))
    return grid.crossJoin(F.broadcast(grid.agg(F.sum("m").alias("t")))).select("year", F.log(F.col("m") / F.col("t")).alias("log_prior"))


def fit(counts: DataFrame, years: DataFrame, size: int, alpha: float = 0.01, kernel: int = 1, edge: str = "truncate", smoothing: str = "constant") -> tuple[DataFrame, DataFrame]:
    """Model as (year, log_base) and (term, year, gain) from counts (term, year, cnt) over a vocabulary of ``size`` terms.

    kernel: years that are averaged (1 is the plain model).  edge: truncate divides by the years that exist, zero by
    the kernel, extend also uses counts of years outside the label range.  smoothing: constant gives every term the
    mass alpha; background gives it alpha times size times its share of all counts.
    """
    spark = counts.sparkSession
    if alpha <= 0:
        raise ValueError("the sparse form needs some mass for unseen words")
    low, high = kernel // 2, kernel - 1 - kernel // 2
    pool = counts if edge == "extend" else counts.join(F.broadcast(years), "year", "left_semi")
    base_years = years if edge != "extend" else years.select("year").unionByName(pool.select("year").distinct()).distinct()
    totals = base_years.join(pool.groupBy("year").agg(F.sum("cnt").alias("n")), "year", "left").select("year", F.coalesce("n", F.lit(0)).alias("n"), (F.coalesce("n", F.lit(0)) + alpha * size).alias("d"))
    # years of each window
    window = years.select("year", F.explode(F.sequence(F.col("year") - low, F.col("year") + high)).alias("t")).join(totals.select(F.col("year").alias("t"), "d"), "t")
    divisor = F.lit(kernel).cast("double") if edge == "zero" else F.count("*").cast("double")
    bases = window.groupBy("year").agg(divisor.alias("k"), (F.sum(1 / F.col("d")) / divisor).alias("g"))
    cells = pool.join(F.broadcast(totals.select("year", "d")), "year").select("term", (F.col("cnt") / F.col("d")).alias("c"), F.explode(F.sequence(F.col("year") - high, F.col("year") + low)).alias("year"))
    cells = cells.join(F.broadcast(bases), "year").groupBy("term", "year").agg((F.sum("c") / F.first("k")).alias("e"), F.first("g").alias("g"))
    if smoothing == "background":
        share = counts.groupBy("term").agg(F.sum("cnt").alias("f"))
        share = share.crossJoin(F.broadcast(share.agg(F.sum("f").alias("all"))))
        mass = share.select("term", (alpha * size * F.col("f") / F.col("all")).alias("a"))
        gains = cells.join(mass, "term").select("term", "year", F.log(1 + F.col("e") / (F.col("a") * F.col("g"))).alias("gain"))
    else:
        gains = cells.select("term", "year", F.log(1 + F.col("e") / (alpha * F.col("g"))).alias("gain"))
    return bases.select("year", F.log(alpha * F.col("g")).alias("log_base")), gains


#: The most frequent terms of a vocabulary, whose rows are dealt to SALTS tasks each when they meet their gains.
HOT_TERMS, SALTS = 256, 32


def predict(bags: DataFrame, model: tuple[DataFrame, DataFrame], priors: DataFrame, vocabulary: DataFrame | None = None, key: str = "doc_id") -> DataFrame:
    """key, predicted_year and score; ties go to the earlier year.  Terms outside the vocabulary are ignored.

    With a vocabulary (term, term_id by falling frequency) the rows of hot terms are salted.
    """
    base, gains = model
    if vocabulary is not None:
        known = bags.join(vocabulary.select("term"), "term", "left_semi")
    else:
        known = bags
    docs = bags.select(key).distinct().join(known.groupBy(key).agg(F.sum("tf").alias("len")), key, "left").select(key, F.coalesce("len", F.lit(0)).alias("len"))
    grid = docs.crossJoin(F.broadcast(base.join(priors, "year")))
    if vocabulary is not None and "term_id" in vocabulary.columns:
        hot = F.broadcast(vocabulary.where(F.col("term_id") < HOT_TERMS).select("term", F.lit(SALTS).alias("_s")))
        known = known.join(hot, "term", "left").withColumn("_s", F.pmod(F.xxhash64(key), F.coalesce("_s", F.lit(1))).cast("int"))
        gains = gains.join(hot, "term", "left").withColumn("_s", F.explode(F.sequence(F.lit(0), F.coalesce("_s", F.lit(1)) - 1)))
    on = ["term", "_s"] if "_s" in gains.columns else ["term"]
    seen = known.join(gains, on).groupBy(key, "year").agg(F.sum(F.col("tf") * F.col("gain")).alias("s"))
    total = grid.join(seen, [key, "year"], "left").select(key, "year", F.round(F.col("log_prior") + F.col("len") * F.col("log_base") + F.coalesce("s", F.lit(0.0)), 6).alias("score"))
    return total.groupBy(key).agg(F.max(F.struct("score", (-F.col("year")).alias("y"))).alias("b")).select(key, (-F.col("b.y")).cast("int").alias("predicted_year"), F.col("b.score").alias("score"))


class Cells:
    """Seen (term, year) counts as arrays, with what every kernel needs; years are the label range."""

    def __init__(self, counts: pa.Table, terms: pa.Array, years: np.ndarray, alpha: float, log_prior: np.ndarray):
        self.years, self.alpha, self.log_prior = years, alpha, log_prior
        inside = np.isin(counts["year"].to_numpy(), years)
        counts = counts.filter(pa.array(inside)).sort_by([("term", "ascending"), ("year", "ascending")])
        self.terms = terms.take(pc.sort_indices(terms))
        index = pc.index_in(counts["term"].combine_chunks(), value_set=self.terms).to_numpy()
        self.first = np.searchsorted(index, np.arange(len(self.terms) + 1))
        self.at, self.cnt = np.searchsorted(years, counts["year"].to_numpy()), counts["cnt"].to_numpy().astype(float)
        self.d = np.bincount(self.at, weights=self.cnt, minlength=len(years)) + alpha * len(terms)

    def windows(self, kernel: int) -> tuple[np.ndarray, np.ndarray]:
        y = np.arange(len(self.years))
        return np.maximum(y - kernel // 2, 0), np.minimum(y + kernel - 1 - kernel // 2, len(y) - 1) + 1

    def scores(self, flat: pa.Array, off: np.ndarray, kernels: list[int]):
        """Scores (documents by years) for each kernel; ``flat`` are the documents' words, cut at ``off``."""
        y = len(self.years)
        at = pc.index_in(flat, value_set=self.terms).fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        doc = np.repeat(np.arange(len(off) - 1), np.diff(off))[at >= 0]
        cell, tf = np.unique(doc * max(len(self.terms), 1) + at[at >= 0], return_counts=True)
        doc, term = cell // max(len(self.terms), 1), cell % max(len(self.terms), 1)
        length = np.bincount(doc, weights=tf, minlength=len(off) - 1)
        used, term = np.unique(term, return_inverse=True)
        sums = {k: np.zeros((len(off) - 1, y)) for k in kernels}
        for a in range(0, len(used), STEP):  # terms in steps, so that the rows by year stay small
            own = used[a : a + STEP]
            per = self.first[own + 1] - self.first[own]
            src = np.repeat(self.first[own] - (np.cumsum(per) - per), per) + np.arange(per.sum())
            share = np.zeros((len(own), y + 1))
            share[np.repeat(np.arange(len(own)), per), self.at[src] + 1] = self.cnt[src] / self.d[self.at[src]]
            total = np.cumsum(share, axis=1)
            rows = np.flatnonzero((term >= a) & (term < a + STEP))
            for k in kernels:
                lo, hi = self.windows(k)
                gain = np.log1p((total[:, hi] - total[:, lo]) / (hi - lo) / (self.alpha * self.base(k)))
                for r in (rows[i : i + STEP] for i in range(0, len(rows), STEP)):  # rows come by document
                    begin = np.flatnonzero(np.append(True, doc[r][1:] != doc[r][:-1])) if len(r) else r
                    if len(r):
                        sums[k][doc[r][begin]] += np.add.reduceat(gain[term[r] - a] * tf[r, None], begin, axis=0)
        return {k: np.round(self.log_prior + length[:, None] * np.log(self.alpha * self.base(k)) + v, 6) for k, v in sums.items()}

    def base(self, kernel: int) -> np.ndarray:
        lo, hi = self.windows(kernel)
        c = np.concatenate(([0.0], np.cumsum(1 / self.d)))
        return (c[hi] - c[lo]) / (hi - lo)


#: Terms, and rows of a document and a term, that are scored at once.
STEP = 1 << 13


def predict_dense(df: DataFrame, counts: DataFrame, years: DataFrame, vocabulary: DataFrame, priors: DataFrame, kernels: list[int], alpha: float = 0.01, key: str = "doc_id", words: str = "tokens", limit: int = 30_000_000) -> DataFrame:
    """key, kernel, predicted_year and score for all kernels in one pass over the texts, with windows cut at the label range.

    ``counts`` (term, year, cnt), taken within the vocabulary (term), has at most vocabulary times years rows, which is checked against ``limit`` before they
    are broadcast; beyond it use predict().
    """
    if counts.limit(limit + 1).count() > limit:
        raise ValueError("the model has too many cells to broadcast; use predict()")
    grid = years.join(priors, "year").orderBy("year").toArrow()
    terms = vocabulary.where("term is not null").select("term").toArrow()["term"].combine_chunks()
    table = counts.join(vocabulary.select("term"), "term", "left_semi").select("term", F.col("year").cast("int").alias("year"), F.col("cnt").cast("long").alias("cnt")).toArrow()
    model = Cells(table, terms if isinstance(terms, pa.Array) else pa.array([], pa.string()), grid["year"].to_numpy(), alpha, grid["log_prior"].to_numpy())
    shared = Shared(df.sparkSession, model)
    kind = df.schema[key].dataType.simpleString()

    def run(batches):
        model = shared.value
        for whole in batches:
            for batch in (whole.slice(i, 512) for i in range(0, whole.num_rows, 512)):
                lists = batch.column(1).fill_null([])
                off = lists.offsets.to_numpy().astype(np.int64)
                scores = model.scores(lists.flatten(), off - off[0], kernels)
                for k, s in scores.items():
                    best = s.argmax(axis=1)
                    yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(batch.num_rows, k, np.int32)), pa.array(model.years[best].astype(np.int32)), pa.array(s[np.arange(len(best)), best])], [key, "kernel", "predicted_year", "score"])

    return df.select(key, words).mapInArrow(run, f"{key} {kind}, kernel int, predicted_year int, score double")


#: Documents of a block, whose scores by year one task holds.
BLOCK = 1 << 14


class Windows:
    """Base and gains of fit() for the cells of single terms; ``base`` are the years that have totals, ``years`` those of the prior."""

    def __init__(self, years: np.ndarray, log_prior: np.ndarray, base: np.ndarray, d: np.ndarray, alpha: float, kernel: int, edge: str, share: float | None):
        self.years, self.log_prior, self.at, self.d, self.alpha, self.share = years, log_prior, base, d, alpha, share
        self.lo, self.hi = np.searchsorted(base, years - kernel // 2), np.searchsorted(base, years + kernel - 1 - kernel // 2, "right")
        self.k = np.full(len(years), float(kernel)) if edge == "zero" else (self.hi - self.lo).astype(float)
        c = np.concatenate(([0.0], np.cumsum(1 / d)))
        self.g = (c[self.hi] - c[self.lo]) / self.k

    def gains(self, years: pa.ListArray, counts: pa.ListArray) -> np.ndarray:
        """Gains (terms by years) of the terms whose cells are given as lists."""
        owner = np.repeat(np.arange(len(years)), np.diff(years.offsets.to_numpy()))
        year, cnt = years.flatten().to_numpy(), counts.flatten().to_numpy().astype(float)
        place = np.minimum(np.searchsorted(self.at, year), len(self.at) - 1)
        inside = self.at[place] == year
        part = np.zeros((len(years), len(self.at) + 1))
        np.add.at(part, (owner[inside], place[inside] + 1), cnt[inside] / self.d[place[inside]])
        total = np.cumsum(part, axis=1)
        mass = self.alpha * self.g
        if self.share is not None:
            mass = self.share * np.bincount(owner, weights=cnt, minlength=len(years))[:, None] * self.g
        return np.log1p((total[:, self.hi] - total[:, self.lo]) / self.k / mass)


def predict_merged(bags: DataFrame, counts: DataFrame, years: DataFrame, vocabulary: DataFrame, priors: DataFrame, alpha: float = 0.01, kernel: int = 1, edge: str = "truncate", smoothing: str = "constant", key: str = "doc_id", blocks: int | None = None) -> DataFrame:
    """key, predicted_year and score as predict() has them from the model that fit() makes of ``counts`` within the vocabulary (term, term_id).

    Documents are dealt to blocks, so a hot term's rows are salted by their documents.  A block gets the cells of all
    terms; sorted by term, each term's cells stream past its rows, and a task holds the scores of its documents only.
    A repeated row of a bag adds up, and a null key is a document.
    """
    if alpha <= 0:
        raise ValueError("the sparse form needs some mass for unseen words")
    spark, kind = bags.sparkSession, bags.schema[key].dataType.simpleString()
    size = vocabulary.count()
    prior_ = years.join(priors, "year").orderBy("year").select(F.col("year").cast("int").alias("year"), "log_prior").toArrow()
    label = np.array(sorted(r[0] for r in years.select(F.col("year").cast("int")).distinct().toLocalIterator()), np.int64)
    seen = {r["year"]: r["n"] for r in counts.groupBy(F.col("year").cast("int").alias("year")).agg(F.sum("cnt").alias("n")).toLocalIterator()}
    at = np.unique(np.concatenate((label, np.array(list(seen), np.int64)))) if edge == "extend" else label
    d = np.array([seen.get(int(y), 0) for y in at]) + alpha * size
    share = alpha * size / max(sum(seen.values()), 1) if smoothing == "background" else None
    model = Shared(spark, Windows(prior_["year"].to_numpy().astype(np.int64), prior_["log_prior"].to_numpy(), at, d, alpha, kernel, edge, share))
    if blocks is None:
        blocks = -(-bags.select(key).distinct().count() // BLOCK)
    blocks = max(blocks, 1)

    ids = vocabulary.where("term is not null").select("term", "term_id")
    rows = bags.join(ids, "term", "left").select(F.pmod(F.xxhash64(key), F.lit(blocks)).cast("int").alias("block"), F.coalesce("term_id", F.lit(-1)).alias("t"), F.lit(True).alias("own"), F.col(key).alias("k"), F.col("tf").cast("long").alias("tf"), F.lit(None).cast("array<int>").alias("years"), F.lit(None).cast("array<long>").alias("counts"))
    cells = counts.join(ids, "term").groupBy("term_id").agg(F.collect_list(F.struct(F.col("year").cast("int").alias("y"), F.col("cnt").cast("long").alias("c"))).alias("s"))
    cells = cells.select(F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"), F.col("term_id").alias("t"), F.lit(False).alias("own"), F.lit(None).cast(kind).alias("k"), F.lit(0).cast("long").alias("tf"), F.col("s.y").alias("years"), F.col("s.c").alias("counts"))
    merged = rows.unionByName(cells).repartition(blocks, "block").sortWithinPartitions("block", "t", "own")

    def run(batches):
        m = model.value
        wide = len(m.years)
        block, place, sums, length, last = None, {}, np.zeros((0, wide)), np.zeros(0), (None, None)

        def best():
            score = np.round(m.log_prior + length[: len(place), None] * np.log(m.alpha * m.g) + sums[: len(place)], 6)
            top = score.argmax(axis=1)
            return pa.RecordBatch.from_arrays([pa.array(list(place), types), pa.array(m.years[top].astype(np.int32)), pa.array(score[np.arange(len(top)), top])], [key, "predicted_year", "score"])

        for whole in batches:
            types, of = whole.column(3).type, whole.column(0).to_numpy()
            cut = [0, *(np.flatnonzero(np.diff(of)) + 1).tolist(), len(of)]
            for i, j in zip(cut[:-1], cut[1:], strict=True):
                batch = whole.slice(i, j - i)
                if not batch.num_rows:
                    continue
                if of[i] != block:
                    if place and wide:
                        yield best()
                    block, place, last = of[i], {}, (None, None)
                    sums, length = np.zeros((0, wide)), np.zeros(0)
                t, own = batch.column(1).to_numpy(), batch.column(2).to_numpy(zero_copy_only=False)
                mine, theirs = np.flatnonzero(own), np.flatnonzero(~own)
                named = batch.column(3).take(pa.array(mine)).dictionary_encode("encode")
                index = np.array([place.setdefault(k, len(place)) for k in named.dictionary.to_pylist()], np.int64)
                doc, tf = index[named.indices.to_numpy()] if len(mine) else np.empty(0, np.int64), batch.column(4).to_numpy()[mine]
                if len(place) > len(length):
                    more = max(len(place), 2 * len(length), 1024) - len(length)
                    sums, length = np.concatenate((sums, np.zeros((more, wide)))), np.concatenate((length, np.zeros(more)))
                np.add.at(length, doc[t[mine] >= 0], tf[t[mine] >= 0])
                # a row's cells are the nearest above it, or those left by the batch before
                near = np.searchsorted(theirs, mine) - 1
                met = near >= 0
                met[met] = t[theirs[near[met]]] == t[mine[met]]
                kept = np.append(np.unique(near[met]), [len(theirs) - 1] if len(theirs) else []).astype(np.int64)
                kept = np.unique(kept)
                at_ = pa.array(theirs[kept])
                gain = m.gains(batch.column(5).take(at_), batch.column(6).take(at_)) if len(kept) else np.zeros((0, wide))
                which = np.full(len(mine), -1)
                which[met] = np.searchsorted(kept, near[met])
                if last[0] is not None:
                    gain = np.concatenate((gain, last[1][None]))
                    which[(near < 0) & (t[mine] == last[0])] = len(gain) - 1
                rows_ = np.flatnonzero(which >= 0)
                rows_ = rows_[np.argsort(doc[rows_], kind="stable")]
                for r in (rows_[a : a + STEP] for a in range(0, len(rows_), STEP)):
                    begin = np.flatnonzero(np.append(True, doc[r][1:] != doc[r][:-1]))
                    sums[doc[r][begin]] += np.add.reduceat(gain[which[r]] * tf[r, None], begin, axis=0)
                if len(theirs):
                    last = (t[theirs[-1]], gain[len(kept) - 1].copy())
        if place and wide:
            yield best()

    return merged.mapInArrow(run, f"{key} {kind}, predicted_year int, score double")
