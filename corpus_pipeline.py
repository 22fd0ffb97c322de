"""Cleaning of a corpus in stages, each written as Parquet and read again by the next.

quality -> near duplicates -> copied spans -> benchmark passages -> mixing.  Every stage works on all rows that
its predecessor kept; all but the last return the columns of documents, and the last adds the epoch, the order, the
domain and the words of each use to them.  What a stage stored and read goes when its result is written.

Defined results: null texts are empty ones, which the classifier scores like any text; rows that agree in every column
are one document; null ids, languages and sources are kept; no documents give no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from firstdate.llm import decontaminate, jaccard, mixing, quality, spans
from firstdate.sources.tables import made, release, stored

#: Words of the shingles and percent of their similarity, for near duplicates.
NEAR_WORDS, NEAR_PERCENT = 5, 80


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts, trained on labels with crc32 remainder 1 to 4 by 5."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(5)) != 0)
    return quality.accepted(docs, quality.fit(docs, labels))


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the smallest id; of rows with that id, one of its group."""
    return jaccard.representatives(docs, n=NEAR_WORDS, percent=NEAR_PERCENT)


def cut_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of 200-byte strings cut out of the texts; the first stays."""
    return spans.removed(docs, keep="first").withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a ten-word window of the benchmark."""
    return decontaminate.remove(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Half of the words that are left, by the target weights: the cleaned documents, with the epoch and order of each use."""
    return mixing.mix(docs, mixing.domain_of(F.col("source")), mixing.WEIGHTS, carry=True)


STAGES = [
    ("quality classifier", keep_good),
    ("n-gram Jaccard join", keep_one_of_each),
    ("suffix-array dedup", cut_copies),
    ("benchmark decontamination", drop_contaminated),
    ("mixing sources to target weights", mix_sources),
]
#: The classifier cannot be expressed in SQL; stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    since = made()
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        release(spark, since)
    return STAGES[-1][1](spark, docs, sf_dir)
