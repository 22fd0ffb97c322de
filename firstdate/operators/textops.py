"""Texts as pages, tokens, bags, vocabularies and shingles.

Defined results: null texts have no tokens, no pages and no shingles; equal terms of equal totals are ranked by term; texts of
fewer words than a shingle have none; repeated rows count as often as they come in bags keyed by more than an id, and
add up in those keyed by it; empty tables give empty results.
"""

from __future__ import annotations

from hashlib import md5

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def core_text(df: DataFrame, pages: str = "pages", head: float = 0.10, tail: float = 0.06, min_head: int = 10) -> DataFrame:
    """Pages after the first ``head`` share, ``min_head`` at least, and before the last ``tail`` share; in-row, without a shuffle."""
    n = F.size(pages)
    first = F.greatest(F.lit(min_head), F.ceil(head * n).cast("int"))
    kept = F.greatest(F.lit(0), n - first - F.ceil(tail * n).cast("int"))
    core = F.when(kept > 0, F.slice(F.col(pages), first + 1, kept)).otherwise(F.slice(F.col(pages), 1, 0))
    return df.withColumn("n_pages", n).withColumn("n_kept", kept.cast("int")).withColumn("is_empty", kept == 0).withColumn(pages, core)


def core_tokens(df: DataFrame, words: str = "tokens", page: int = 10, **limits) -> DataFrame:
    """df with the tokens of its core pages only; a page is a run of ``page`` tokens."""
    n = F.ceil(F.size(words) / page).cast("int")
    cut = F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.transform(F.sequence(i * page, F.least(i * page + page, F.size(words)) - 1), lambda j: F.get(words, j))))
    paged = df.withColumn("_pages", F.coalesce(cut, F.array().cast("array<array<string>>")))
    return core_text(paged, "_pages", **limits).withColumn(words, F.flatten("_pages")).drop("_pages", "n_pages", "n_kept", "is_empty")


def tokens(df: DataFrame, text: str = "text", name: str = "tokens") -> DataFrame:
    return df.withColumn(name, F.regexp_extract_all(F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit(r"(\p{L}+)"), 1))


def bag(df: DataFrame, keys: list[str], words: str = "tokens") -> DataFrame:
    """keys, term and tf; counts are partial before the shuffle."""
    return df.select(*keys, F.explode(words).alias("term")).groupBy(*keys, "term").agg(F.count("*").alias("tf"))


def row_bags(df: DataFrame, key: str, words: str = "tokens") -> DataFrame:
    """key, term and tf of each row, counted in Arrow batches without a shuffle; the same as bag() if no key repeats."""
    kind = df.schema[key].dataType.simpleString()

    def run(batches):
        for batch in batches:
            lists = batch.column(1).fill_null([])
            code = lists.flatten().dictionary_encode("encode")
            many, n = max(len(code.dictionary), 1), np.diff(lists.offsets.to_numpy())
            cell, tf = np.unique(np.repeat(np.arange(len(n)), n) * many + code.indices.to_numpy(), return_counts=True)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(cell // many)), code.dictionary.take(pa.array(cell % many)), pa.array(tf.astype(np.int64))], [key, "term", "tf"])

    return df.select(key, words).mapInArrow(run, f"{key} {kind}, term string, tf long")


def vocabulary(bags: DataFrame, size: int = 100_000) -> DataFrame:
    """The most frequent terms with their ranks; ties by term."""
    from pyspark.sql import Window as W

    top = bags.groupBy("term").agg(F.sum("tf").alias("total")).orderBy(F.desc("total"), "term").limit(size)
    return top.withColumn("term_id", (F.row_number().over(W.orderBy(F.desc("total"), "term")) - 1).cast("int"))


def small_hash(c: Column, digits: int = 7) -> Column:
    """Leading hex digits of md5 as a number; 7 digits are 28 bits."""
    return F.conv(F.substring(F.md5(c), 1, digits), 16, 10).cast("long")


def bound(value: Column, use) -> Column:
    """use(value) with ``value`` evaluated once; an expression inlined into a lambda would run for each element."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def gram(words: Column, i: Column, n: int) -> Column:
    """The n words from place i on, counted from 1; a slice would copy the whole array for each place."""
    return F.concat_ws(" ", *[F.get(words, i + (k - 1)) for k in range(n)])


def shingle_sets(df: DataFrame, key: str = "record_id", n: int = 3, words: str = "tokens", name: str = "shingles") -> DataFrame:
    """key and the sets of shingles() with seven digits, in Arrow batches; words that texts in a row have in common are hashed once."""
    kind = df.schema[key].dataType.simpleString()

    def grams(text: bytes, lengths: np.ndarray, met: dict[bytes, bytes]) -> np.ndarray:
        ends = np.cumsum(lengths + 1)
        starts = [0, *ends[:-1].tolist()]
        found = [text[i:j] for i, j in zip(starts, (ends[n - 1 :] - 1).tolist(), strict=False)]
        for g in set(found).difference(met):
            met[g] = md5(g).digest()[:4]
        digests = b"".join(map(met.__getitem__, found))
        return np.unique(np.frombuffer(digests, ">u4") >> 4).astype(np.int32)

    def run(batches):
        for batch in batches:
            lists = batch.column(1).fill_null([])
            # words are not made one by one: a text and the lengths of its words tell where its shingles are
            off, lengths = lists.offsets.to_numpy(), pc.binary_length(lists.values).to_numpy(zero_copy_only=False)
            texts = pc.binary_join(lists.cast(pa.list_(pa.binary())), b" ")
            sets, have, met = [], {}, {}
            for i in range(batch.num_rows):
                own = lengths[off[i] : off[i + 1]]
                known = texts[i].as_py()
                if known not in have:
                    if len(have) > 8:
                        have, met = {}, {}
                    have[known] = grams(known, own, met) if len(own) >= n else np.empty(0, np.int32)
                sets.append(have[known])
            ends = np.cumsum([0, *map(len, sets)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.empty(0, np.int32), *sets])))], [key, name])

    return df.select(key, words).mapInArrow(run, f"{key} {kind}, {name} array<int>")


def shingles(df: DataFrame, n: int = 3, words: str = "tokens", name: str = "shingles", digits: int = 7) -> DataFrame:
    """Set of hashed word n-grams, in-row."""

    def grams(w: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(w) - n + 1)), lambda i: i + n - 1 <= F.size(w))
        return F.sort_array(F.array_distinct(F.transform(starts, lambda i: small_hash(gram(w, i, n), digits))))

    return df.withColumn(name, bound(F.col(words), grams))
