"""Analysis of text models: disagreement, contributions, minimal removal, cohorts.

Defined results: rows with a null date or prediction have a null distance, come last among disagreements and are nearer to
nothing (a tie); a document without features keeps its prediction and reaches only a target equal to it; equal weights go
by term; a document without a prediction is not explained; empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def disagreements(df: DataFrame, a: str, b: str, key: str, k: int = 100) -> DataFrame:
    """The k rows whose two dates lie farthest apart."""
    d = F.datediff(a, b) if dict(df.dtypes)[a] == "date" else F.col(a) - F.col(b)
    return df.withColumn("gap", F.abs(d)).orderBy(F.desc("gap"), key).limit(k)


def closer_to(df: DataFrame, pred: str, composed: str, narrated: str) -> DataFrame:
    """Distances of a prediction from composition and from narrated time, and which is smaller."""
    a, b = F.abs(F.col(pred) - F.col(composed)), F.abs(F.col(pred) - F.col(narrated))
    return df.withColumn("gap_composition", a).withColumn("gap_narrative", b).withColumn("nearer", F.when(a < b, "composition").when(a > b, "narrative").otherwise("tie"))


def contributions(x: DataFrame, beta: DataFrame, value: str | None = None) -> DataFrame:
    """doc_id, term_id, x, beta and their product."""
    v = F.col(value).cast("double") if value else F.lit(1.0)
    return x.join(beta, "term_id").select("doc_id", "term_id", v.alias("x"), "beta", (v * F.col("beta")).alias("contribution"))


def top_terms(contribs: DataFrame, k: int = 10, absolute: bool = True) -> DataFrame:
    """The k strongest terms of each document; ranks beyond k are pruned before the shuffle."""
    strength = F.abs("contribution") if absolute else F.col("contribution")
    at = W.partitionBy("doc_id").orderBy(F.desc(strength), "term_id")
    return contribs.withColumn("rank", F.row_number().over(at)).where(F.col("rank") <= k)


def counterfactual(contribs: DataFrame, docs: DataFrame, rank_by: str = "contribution") -> DataFrame:
    """Fewest removals that carry a prediction to its target.

    ``docs`` has doc_id, predicted, target.  Removals go by falling weight of the needed sign; their running sum
    passes the shift at the smallest possible number, since any as many others shift by no more.
    rank_by: contribution (x times beta) or beta.
    """
    met = contribs.join(docs.select("doc_id", "predicted", "target"), "doc_id")
    down = F.col("target") < F.col("predicted")
    signed = F.when(down, F.col("contribution")).otherwise(-F.col("contribution"))
    weight = F.when(down, F.col(rank_by)).otherwise(-F.col(rank_by))
    need = F.abs(F.col("predicted") - F.col("target"))
    at = W.partitionBy("doc_id").orderBy(F.desc("w"), "term_id")
    useful = met.withColumn("s", signed).withColumn("w", weight).withColumn("need", need).where("s > 0").withColumn("k", F.row_number().over(at)).withColumn("sum", F.sum("s").over(at.rowsBetween(W.unboundedPreceding, 0)))
    used = useful.where(F.col("sum") - F.col("s") < F.col("need"))
    per = used.groupBy("doc_id").agg(F.count("*").alias("k"), F.max("sum").alias("shift"), F.array_sort(F.collect_list(F.struct("k", "term_id", "contribution"))).alias("removed"))
    size = contribs.groupBy("doc_id").agg(F.count("*").alias("n_features"))
    out = docs.select("doc_id", "predicted", "target").join(size, "doc_id", "left").join(per, "doc_id", "left")
    shift, gap = F.coalesce("shift", F.lit(0.0)), F.abs(F.col("predicted") - F.col("target"))
    reached = shift >= gap
    n = F.when(gap == 0, 0).otherwise(F.coalesce("k", F.lit(0)))
    new = F.when(F.col("target") < F.col("predicted"), F.col("predicted") - shift).otherwise(F.col("predicted") + shift)
    return out.select("doc_id", F.when(reached, n).cast("long").alias("n_removed"), F.coalesce("n_features", F.lit(0)).alias("n_features"), F.when(reached, n / F.col("n_features")).alias("share"), F.when(gap == 0, F.col("predicted")).otherwise(new).alias("new_prediction"), reached.alias("reached"), F.coalesce("removed", F.array().cast("array<struct<k:int,term_id:int,contribution:double>>")).alias("removed"))


def flip_label(contribs: DataFrame, scores: DataFrame) -> DataFrame:
    """Fewest removals that carry a linear classifier's score (doc_id, score) to its boundary at 0."""
    return counterfactual(contribs, scores.select("doc_id", F.col("score").alias("predicted"), F.lit(0.0).alias("target")))


def cohort_usage(df: DataFrame, term: str, cohort: str, year: str, words: str = "tokens") -> DataFrame:
    """Use of a term by author cohort and year of composition, with both margins."""
    n = F.size(F.filter(words, lambda w: w == term))
    return df.withColumn("_n", n).withColumn("_t", F.size(words)).cube(cohort, year).agg(F.sum("_n").alias("cnt"), F.sum("_t").alias("total"))
