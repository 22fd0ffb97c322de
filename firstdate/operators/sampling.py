"""Deterministic samples by hash order, replayable in any engine.

Defined results: a null key comes first in the order; equal hashes go by key, and repeated rows are drawn each for itself;
rows of a null stratum are a stratum; fewer rows than asked for are all drawn; no rows give none.  The columns sample,
draw_rank and stratum are the results' own and replace what has these names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def order_key(key: str, seed: str) -> Column:
    return F.md5(F.concat(F.lit(seed), F.col(key).cast("string")))


def uniform(df: DataFrame, key: str, m: int, seed: str = "u", sample: str = "uniform") -> DataFrame:
    """The m rows of smallest hash; a top-k, never a full sort."""
    top = df.orderBy(order_key(key, seed), key).limit(m)
    return top.withColumn("sample", F.lit(sample)).withColumn("draw_rank", F.row_number().over(W.orderBy(order_key(key, seed), key)))


def subset(df: DataFrame, ids: DataFrame, key: str, m: int, seed: str = "f", sample: str = "subset") -> DataFrame:
    """A uniform sample of the rows listed in ``ids``."""
    return uniform(df.join(ids.select(key).distinct(), key, "left_semi"), key, m, seed, sample)


def by_stratum(df: DataFrame, stratum: Column, key: str, per: int, seed: str = "s", sample: str = "stratified") -> DataFrame:
    """Up to ``per`` rows of smallest hash from each stratum; ranks beyond it are pruned before the shuffle."""
    at = W.partitionBy("stratum").orderBy(order_key(key, seed), key)
    return df.withColumn("stratum", stratum).withColumn("draw_rank", F.row_number().over(at)).where(F.col("draw_rank") <= per).withColumn("sample", F.lit(sample))


def by_decade(df: DataFrame, year: str, key: str, per: int, lo: int = 1750, hi: int = 1922, seed: str = "s") -> DataFrame:
    return by_stratum(df.where(F.col(year).between(lo, hi)), (F.floor(F.col(year) / 10) * 10).cast("int"), key, per, seed)


def holdings(df: DataFrame, percent: int, slot: str = "holding_slot") -> DataFrame:
    """What a library holds that has ``percent`` of all editions."""
    return df.where(F.col(slot) < percent)


def select_listed(df: DataFrame, listed: DataFrame, key: str, lang: str = "en", year: str = "rival_year", after: int = 1700) -> DataFrame:
    """Books of an external list in one language that are set after a year."""
    return df.where((F.col("lang") == lang) & (F.col(year) > after)).join(listed.select(key).distinct(), key, "left_semi")
