"""Hold-outs, author-disjoint folds, exclusion of test authors, and tuning on training data.

Defined results: rows without an author are one author in folds and are never excluded for an author; equal hashes go by
key; a null error counts in no mean; no rows give no folds and no errors.  The columns split and fold are the results'
own, and names must not begin with an underscore.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def holdout(df: DataFrame, key: str, n_test: int = 500, by: str = "sample", seed: str = "h") -> DataFrame:
    """split = test for the n_test rows of smallest hash in each sample, train for the rest."""
    rank = F.row_number().over(W.partitionBy(by).orderBy(F.md5(F.concat(F.lit(seed), F.col(key).cast("string"))), key))
    return df.withColumn("split", F.when(rank <= n_test, "test").otherwise("train"))


def sizes(df: DataFrame, by: str = "sample") -> DataFrame:
    return df.groupBy(by).agg(F.count_if(F.col("split") == "train").alias("n_train"), F.count_if(F.col("split") == "test").alias("n_test"))


def exclude_authors(train: DataFrame, test: DataFrame, author: str = "author", prefix: int = 25) -> DataFrame:
    """Training rows whose author, by leading characters, wrote no test row."""
    named = test.select(F.left(author, F.lit(prefix)).alias("_a")).distinct()
    return train.withColumn("_a", F.left(author, F.lit(prefix))).join(named, "_a", "left_anti").drop("_a")


def author_folds(df: DataFrame, author: str = "author", k: int = 10, prefix: int = 25, balance: str = "hash", grain: int = 100) -> DataFrame:
    """fold 0..k-1, never splitting an author; rows without author are one author.

    hash: by the author's name alone.  greedy: authors of a share of 1 / (k * grain) of all rows or more, at most k * grain
    of them, go by falling size to the smallest fold; what the others' hashes put into each fold is counted before.
    """
    name = F.coalesce(F.left(author, F.lit(prefix)), F.lit(""))
    hashed = F.pmod(F.conv(F.substring(F.md5(name), 1, 7), 16, 10).cast("long"), F.lit(k)).cast("int")
    if balance == "hash":
        return df.withColumn("fold", hashed)
    counts = df.groupBy(name.alias("_a"), hashed.alias("_f")).agg(F.count("*").alias("n"))
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    large = F.col("n") * (k * grain) >= total
    load = [0] * k
    for row in counts.where(~large).groupBy("_f").agg(F.sum("n").alias("n")).collect():
        load[row["_f"]] = row["n"]
    fold = []
    for row in counts.where(large).orderBy(F.desc("n"), "_a").collect():
        i = min(range(k), key=lambda j: (load[j], j))
        load[i] += row["n"]
        fold.append((row["_a"], i))
    table = df.sparkSession.createDataFrame(fold, "_a string, _g int")
    return df.withColumn("_a", name).join(F.broadcast(table), "_a", "left").withColumn("fold", F.coalesce("_g", hashed)).drop("_a", "_g")


def cross_predict(df: DataFrame, k: int, run: Callable[[DataFrame, DataFrame], DataFrame], key: str = "doc_id") -> DataFrame:
    """Predictions of each fold by a model of the others; run(train, test) returns key and predicted."""
    out = None
    for i in range(k):
        part = run(df.where(F.col("fold") != i), df.where(F.col("fold") == i)).withColumn("fold", F.lit(i))
        out = part if out is None else out.unionByName(part)
    return out


def tune(errors: DataFrame, parameter: str) -> float:
    """Value of smallest mean error over folds from (parameter, mae); ties to the smaller value."""
    return errors.groupBy(parameter).agg(F.avg("mae").alias("m")).orderBy("m", parameter).first()[parameter]
