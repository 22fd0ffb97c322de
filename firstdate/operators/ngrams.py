"""Yearly n-gram counts and series over time.

Defined results: null or short texts have no n-grams of an order; a null year is counted as a year of its own and meets no
spine; years without a text have a count, a total and a share of 0; repeated rows count as often as they come unless
``dedupe`` groups them; of rows of one group and year any stands for it, so they should be equal; no rows give none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .textops import bound, gram


def build(df: DataFrame, year: str = "epoch_year", words: str = "tokens", n_max: int = 5, n_min: int = 1, dedupe: str | None = None) -> DataFrame:
    """n, ngram, year and cnt; all orders from one explode, counted before the shuffle.

    ``dedupe`` names a column of duplicate groups: only the earliest row of each group is counted.
    """
    if dedupe:
        df = df.groupBy(dedupe).agg(F.min_by(F.struct(year, words), F.col(year)).alias("_r")).select(f"_r.{year}", f"_r.{words}")

    def of(n: int, w: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(w))), lambda i: i + n - 1 <= F.size(w))
        return F.transform(starts, lambda i: F.struct(F.lit(n).alias("n"), gram(w, i, n).alias("ngram")))

    grams = bound(F.col(words), lambda w: F.flatten(F.array(*[of(n, w) for n in range(n_min, n_max + 1)])))
    return df.select(F.col(year).alias("year"), F.explode(grams).alias("g")).groupBy("g.n", "g.ngram", "year").agg(F.count("*").alias("cnt")).select("n", "ngram", "year", "cnt")


def sizes(df: DataFrame, year: str = "epoch_year", words: str = "tokens", n_max: int = 5) -> DataFrame:
    """n, year, and the number, occurrences and largest count of n-grams: the size of the table that build() makes.

    Only 64-bit digests of the n-grams are shuffled; of some billion in one year two may be taken for one.
    """

    def of(n: int, w: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(w))), lambda i: i + n - 1 <= F.size(w))
        return F.transform(starts, lambda i: F.struct(F.lit(n).alias("n"), F.xxhash64(gram(w, i, n)).alias("g")))

    grams = bound(F.col(words), lambda w: F.flatten(F.array(*[of(n, w) for n in range(1, n_max + 1)])))
    cnt = df.select(F.col(year).alias("year"), F.explode(grams).alias("g")).groupBy("g.n", "g.g", "year").agg(F.count("*").alias("c"))
    return cnt.groupBy("n", "year").agg(F.count("*").alias("ngrams"), F.sum("c").alias("cnt"), F.max("c").alias("largest"))


def series(tbl: DataFrame, terms: list[str], years: DataFrame) -> DataFrame:
    """term, year, cnt, total and rel_freq of phrases over a gap-free spine; the total is that of the phrase's order."""
    orders = sorted({len(t.split()) for t in terms})
    totals = tbl.where(F.col("n").isin(orders)).groupBy("n", "year").agg(F.sum("cnt").alias("total"))
    spark = tbl.sparkSession
    wanted = F.broadcast(spark.createDataFrame([(t, len(t.split())) for t in terms], "term string, n int"))
    hits = tbl.where(F.col("ngram").isin(terms)).select(F.col("ngram").alias("term"), "year", "cnt")
    grid = years.crossJoin(wanted).join(totals, ["n", "year"], "left").join(hits, ["term", "year"], "left")
    return grid.select("term", "year", F.coalesce("cnt", F.lit(0)).alias("cnt"), F.coalesce("total", F.lit(0)).alias("total"), F.when(F.col("total") > 0, F.coalesce("cnt", F.lit(0)) / F.col("total")).otherwise(0.0).alias("rel_freq"))


def moving_average(rows: DataFrame, k: int = 50, value: str = "rel_freq", name: str = "smoothed") -> DataFrame:
    """Mean over k years around each year of a gap-free series."""
    half = k // 2
    return rows.withColumn(name, F.avg(value).over(W.partitionBy("term").orderBy("year").rowsBetween(-half, k - 1 - half)))


def compare(tbl: DataFrame, first: str, second: str, years: DataFrame) -> DataFrame:
    """year, freq_1, freq_2 and their ratio, for two phrases of any order."""
    s = series(tbl, [first, second], years)
    at = lambda t: F.max(F.when(F.col("term") == t, F.col("rel_freq")))
    return s.groupBy("year").agg(at(first).alias("freq_1"), at(second).alias("freq_2")).withColumn("ratio", F.when(F.col("freq_2") > 0, F.col("freq_1") / F.col("freq_2")))
