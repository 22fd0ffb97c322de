"""Dates from catalogue records: the rights-driven date, the earliest date, and duplicates by metadata."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _fields() -> Column:
    """All dates of a record; nulls are skipped by array_min and array_max."""
    return F.concat(F.array("date1", "date2"), F.coalesce("custom_dates", F.array().cast("array<date>")))


def rights_date(df: DataFrame, name: str = "rights_date") -> DataFrame:
    """Conservative date: Date 1 of reprints, the copyright date where it is the publication's, else the latest date seen."""
    ruled = F.when(F.col("date_type") == "reprint", F.col("date1")).when(F.col("date_type") == "copyright", F.col("copyright_date"))
    return df.withColumn(name, F.coalesce(ruled, F.array_max(_fields())))


def early_date(df: DataFrame, name: str = "early_date") -> DataFrame:
    """Earliest date of any field."""
    return df.withColumn(name, F.array_min(_fields()))


def clean_year(year: Column, lo: int = 1000, hi: int = 2100) -> Column:
    """Year from text or number; null where it is none or out of range."""
    y = F.expr(f"try_cast({year} as int)") if isinstance(year, str) else year.try_cast("int")
    return F.when(y.between(lo, hi), y)


def work_key(title: str = "title", author: str = "author", prefix: int | None = 25, normalise: str | None = None) -> list[Column]:
    """Leading characters of title and author; normalise: None, `lower` (case and blanks) or `article` (a leading article too)."""
    out = []
    for name in (title, author):
        c = F.col(name)
        if normalise:
            c = F.lower(F.trim(F.regexp_replace(c, r"\s+", " ")))
        if normalise == "article" and name == title:
            c = F.regexp_replace(c, r"^(the|an?|der|die|das|le|la|les|el|los|las) ", "")
        out.append((c if prefix is None else F.left(c, F.lit(prefix))).alias(f"key_{name}"))
    return out


def dedup_date(df: DataFrame, base: str = "early_date", prefix: int | None = 25, title: str = "title", author: str = "author", normalise: str | None = None, require_both: bool = True, only: DataFrame | None = None, on: str = "record_id", name: str = "dedup_date") -> DataFrame:
    """Earliest base date among records with the same leading characters of title and author.

    One partial aggregate by key, so a famous work sends a row for each map task, not for each edition; the minima
    are joined back.  ``only`` (with column ``on``) restricts the answer to wanted records: their keys filter
    the records before the aggregate.  With ``require_both`` a record without title or author is a group of its own.
    """
    a, b = work_key(title, author, prefix, normalise)
    keyed = df.select("*", a.alias("_t"), b.alias("_a"))
    whole = F.coalesce((F.col("_t") != "") & (F.col("_a") != ""), F.lit(False)) if require_both else F.lit(True)
    keyed = keyed.withColumn("_ok", whole)
    wanted = keyed if only is None else keyed.join(only.select(on).distinct(), on, "left_semi")
    pool = keyed.where("_ok")
    if only is not None:
        keys = wanted.where("_ok").select("_t", "_a").distinct()
        pool = pool.join(keys, pool["_t"].eqNullSafe(keys["_t"]) & pool["_a"].eqNullSafe(keys["_a"]), "left_semi")
    least = pool.groupBy(F.col("_t").alias("_t2"), F.col("_a").alias("_a2")).agg(F.min(base).alias("_m"), F.count("*").alias("_n"))
    met = wanted.join(least, F.col("_t").eqNullSafe(F.col("_t2")) & F.col("_a").eqNullSafe(F.col("_a2")) & F.col("_ok"), "left")
    return met.withColumn(name, F.coalesce("_m", base)).withColumn("group_size", F.coalesce("_n", F.lit(1))).drop("_t", "_a", "_ok", "_t2", "_a2", "_m", "_n")
