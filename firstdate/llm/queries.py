"""Queries opN_<name> of this subpackage, each over its whole table, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontaminate, jaccard, language, licences, mixing, quality, rules, spans, tokens


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trusted target: documents that break no base rule at all; raw corpus: all documents."""
    docs = _table(spark, sf_dir, "documents")
    return rules.apply(docs, rules.fit(docs))


def _remainder(n: int):
    return F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(n))


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality of every document; labels with remainder 0 by 5 are held out."""
    docs = _table(spark, sf_dir, "documents")
    machine = quality.fit(docs, _table(spark, sf_dir, "labels").where(_remainder(5) != 0))
    return quality.score(docs, machine).select("doc_id", (_remainder(5) == 0).alias("held_out"), "score", "predicted")


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document; rows with remainder 1 by 3 are held out."""
    docs = _table(spark, sf_dir, "documents")
    net = language.fit(docs.where(_remainder(3) != 1))
    return language.predict(docs, net).select("doc_id", (_remainder(3) == 1).alias("held_out"), "lang_pred", "score")


def op3_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of every document inside ten-word windows of benchmark items."""
    return decontaminate.report(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document by the byte-level vocabulary of 50k entries."""
    from firstdate import _tokenizer_assets

    return tokens.counts(_table(spark, sf_dir, "documents"), tokens.Transducer(_tokenizer_assets.path("byte_bpe_50k.json")))


def op6_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence notices of every document."""
    docs = _table(spark, sf_dir, "documents")
    return licences.scan(docs, licences.idf(docs))


def op7_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of every document inside 200-byte strings that start anywhere else; every copy goes."""
    return spans.report(_table(spark, sf_dir, "documents"), keep="none")


def op8_chat_perspectives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every conversation from the view of each of its participants."""
    return chat.digests(_table(spark, sf_dir, "conversations"))


def op9_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half of all words, by weights over domain, language and source, at most two epochs of each leaf."""
    return mixing.mix(_table(spark, sf_dir, "documents"), mixing.domain_of(F.col("source")), mixing.WEIGHTS)


def op10_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of documents linked by four-word shingles at 85 percent."""
    return jaccard.classes(_table(spark, sf_dir, "documents"))


QUERIES = {
    q.__name__: q
    for q in (
        op1_quality_classifier,
        op2_language_id,
        op3_benchmark_decontamination,
        op4_quality_rules,
        op5_token_counts,
        op6_licence_scan,
        op7_suffix_array_dedup,
        op8_chat_perspectives,
        op9_source_mixing,
        op10_ngram_jaccard_join,
    )
}
#: Operators that SQL cannot express at the size of the oracle's tables are tested against brute force instead.
SQL: dict[str, str] = {
    "op3_benchmark_decontamination": decontaminate.SQL,
    "op6_licence_scan": licences.SQL,
    "op7_suffix_array_dedup": spans.SQL,
    "op8_chat_perspectives": chat.SQL,
    "op9_source_mixing": mixing.SQL.replace("{docs}", "documents"),
    "op10_ngram_jaccard_join": jaccard.SQL,
}
