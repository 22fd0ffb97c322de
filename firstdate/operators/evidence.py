"""Evidence of first publication from several sources, rules of attribution, and exclusions.

Defined results: claims with a null year say nothing, with a null source come from one unnamed source that does not count
among the sources; of equal years the first source by name stands; a null mark of approximation counts as exact; repeated
claims support as often as they come; a null text is not called non-text; no claims give no works.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def resolve(ev: DataFrame, min_support: int = 1, approx_policy: str = "keep") -> DataFrame:
    """Earliest year of each work with its source; an earlier year counts only with ``min_support`` claims of it.

    approx_policy: keep all claims, drop approximate ones, or prefer_exact (approximate ones only where a work has no other).
    """
    ev = ev.where("year is not null").withColumn("approximate", F.coalesce("approximate", F.lit(False)))
    if approx_policy == "drop":
        ev = ev.where(~F.col("approximate"))
    claims = ev.groupBy("work_id", "year").agg(F.count("*").alias("support"), F.min("source").alias("source"), F.min(F.col("approximate").cast("int")).alias("rough"))
    order = F.struct(*([F.col("rough")] if approx_policy == "prefer_exact" else []), F.col("year"), F.col("source"))
    best = claims.where(F.col("support") >= min_support).groupBy("work_id").agg(F.min(order).alias("b"), F.max("year").alias("latest"))
    sources = ev.groupBy("work_id").agg(F.count_distinct("source").alias("n_sources"))
    return best.join(sources, "work_id").select("work_id", F.col("b.year").alias("first_year"), F.col("b.source").alias("source"), "n_sources", (F.col("b.year") < F.col("latest")).alias("moved_earlier"))


def coverage(ev: DataFrame) -> DataFrame:
    """Works, claims and approximate share by source, with a total row."""
    return ev.rollup("source").agg(F.count("*").alias("claims"), F.count_distinct("work_id").alias("works"), F.round(F.avg(F.col("approximate").cast("int")), 6).alias("approximate_share"))


def heaping(ev: DataFrame) -> DataFrame:
    """Share of years that end in 0 or 5 by source, against the fifth expected."""
    ends = (F.col("year") % 5 == 0).cast("int")
    return ev.groupBy("source").agg(F.count("*").alias("claims"), F.round(F.avg(ends), 6).alias("share_0_5"), F.round(F.avg(ends) - 0.2, 6).alias("excess"))


def attribute(df: DataFrame, rule: str) -> DataFrame:
    """translation: earliest edition of each expression; core: earliest edition of the core work, supplements ignored;
    serial: when the last part needed stands complete."""
    if rule == "translation":
        return df.groupBy("work_id", "expression_id").agg(F.min("date").alias("first_date"))
    if rule == "core":
        return df.where("is_core").groupBy("work_id").agg(F.min("date").alias("first_date"))
    if rule == "serial":
        parts = df.where(F.col("part") <= F.col("needed")).groupBy("work_id", "needed", "part").agg(F.min("date").alias("d"))
        done = parts.groupBy("work_id", "needed").agg(F.count("*").alias("n"), F.min("d").alias("first_part"), F.max("d").alias("first_date"))
        return done.where("n = needed").select("work_id", "first_part", "first_date")
    raise ValueError(rule)


def exclusions(df: DataFrame, lang: str = "en", min_letters: float = 0.6, min_tokens: int = 3, contained: DataFrame | None = None) -> DataFrame:
    """doc_id and reason, a row for each reason: non_english, non_text, no_author, compilation, abridgment.

    ``contained`` has (whole, part, kind); two parts or more in one whole, or a benchmark passage, make a
    compilation, and a part contained in a longer document an abridgment.
    """
    letters = F.length(F.regexp_replace("text", r"[^\p{L}]", ""))
    n_tokens = F.size(F.regexp_extract_all(F.col("text"), F.lit(r"(\p{L}+)"), 1))
    reasons = F.filter(
        F.array(
            F.when(~F.col("lang").eqNullSafe(lang), "non_english"),
            F.when((letters < min_letters * F.length("text")) | (n_tokens < min_tokens), "non_text"),
            F.when(F.col("author").isNull() | (F.col("author") == ""), "no_author"),
        ),
        lambda r: r.isNotNull(),
    )
    out = df.select("doc_id", F.explode(reasons).alias("reason"))
    if contained is not None:
        whole = contained.groupBy(F.col("whole").alias("doc_id")).agg(F.count_if(F.col("kind") == "passage").alias("p"), F.count_if(F.col("kind") == "document").alias("d")).where("p >= 1 or d >= 2").select("doc_id", F.lit("compilation").alias("reason"))
        part = contained.where("kind = 'document'").select(F.col("part").alias("doc_id"), F.lit("abridgment").alias("reason")).distinct()
        out = out.unionByName(whole).unionByName(part)
    return out


def keep(df: DataFrame, reasons: DataFrame, key: str = "doc_id") -> DataFrame:
    return df.join(reasons.select(key).distinct(), key, "left_anti")
