"""Arrow functions and SQL functions of the dating methods.

Defined results: null or empty sets have no signature; null errors are left out of intervals, and a group without any has
none; null texts have no words; groups of the grouped functions must fit one task, so use them on keys of bounded groups;
empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def signature(m: int = 64):
    """Arrow scalar function: MinHash signature of a shingle set."""
    from ..operators.neardup import PRIME, family

    a, b = (np.array(x, np.int64) for x in family(m))

    @F.pandas_udf("array<long>")
    def sign(sets: pd.Series) -> pd.Series:
        return sets.map(lambda s: ((np.asarray(s, np.int64)[:, None] * a + b) % PRIME).min(axis=0).tolist() if s is not None and len(s) else None)

    return sign


def draw(b, i, n):
    """Place that resample b draws at its i-th turn among n; the same integers in any engine."""
    return (b * 2654435761 + i * 40503 + b * i * 97) % 2147483647 % n


def mean_interval(B: int = 200):
    """Arrow aggregate function: percentile interval of a group's mean over replayable resamples of its sorted values."""

    @F.pandas_udf("array<double>")
    def interval(e: pd.Series) -> list:
        x = np.sort(e.dropna().to_numpy(float))
        if not len(x):
            return [None, None]
        means = np.array([x[draw(b, np.arange(len(x), dtype=np.int64), len(x))].mean() for b in range(B)])
        lo, hi = np.quantile(means, [0.025, 0.975])
        return [float(lo), float(hi)]

    return interval


def positions():
    """Table function: words of a text with their page and place; its analysis checks the argument and gives the columns."""
    from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, udtf
    from pyspark.sql.types import IntegerType, StringType, StructType

    @udtf
    class Positions:
        @staticmethod
        def analyze(text: AnalyzeArgument) -> AnalyzeResult:
            if text.dataType != StringType():
                raise ValueError("a text is needed")
            return AnalyzeResult(StructType().add("page", IntegerType()).add("place", IntegerType()).add("word", StringType()))

        def eval(self, text: str):
            import re

            place = 0
            for page, block in enumerate((text or "").split("\n")):
                for w in re.findall(r"[^\W\d_]+", block.lower()):
                    yield page, place, w
                    place += 1

    return Positions


def group_ridge(df: DataFrame, group: str, vector: str, label: str, lam: float = 1.0) -> DataFrame:
    """Exact ridge inside each group of bounded size (grouped map): group, n and training error."""

    def fit(pdf: pd.DataFrame) -> pd.DataFrame:
        x, y = np.array(pdf[vector].tolist(), float), pdf[label].to_numpy(float)
        c, m = x.mean(axis=0), y.mean()
        beta = np.linalg.solve((x - c).T @ (x - c) + lam * np.eye(x.shape[1]), (x - c).T @ (y - m))
        return pd.DataFrame({group: [pdf[group].iloc[0]], "n": [len(y)], "mae": [round(float(np.abs((x - c) @ beta + m - y).mean()), 6)]})

    return df.groupBy(group).applyInPandas(fit, f"{group} {df.schema[group].dataType.simpleString()}, n long, mae double")


def compared(left: DataFrame, right: DataFrame, on: str, value: str) -> DataFrame:
    """Cogrouped map: the key, rows on either side and the sum of ``value`` on the right, for keys of bounded groups."""

    def both(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({on: [key[0]], "n_left": [len(a)], "n_right": [len(b)], "total": [round(float(b[value].sum()), 4) if value in b else 0.0]})

    return left.groupBy(on).cogroup(right.groupBy(on)).applyInPandas(both, f"{on} {left.schema[on].dataType.simpleString()}, n_left long, n_right long, total double")


def register_sql(spark: SparkSession) -> None:
    """SQL functions that the optimizer inlines."""
    spark.sql("create or replace temporary function first25(x string) returns string return left(x, 25)")
    spark.sql("create or replace temporary function year_bucket(y int, width int) returns int return cast(floor(y / width) * width as int)")
