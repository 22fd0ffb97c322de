"""Derived catalogues over the given tables: editions, dated documents, planted editions, web books, serials.

Each view comes twice, as a DataFrame and as a DuckDB common table expression of the same rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import table

WORD = r"\p{L}+"


def words_of(text: str):
    """Lower-case letter runs of a text column."""
    return F.regexp_extract_all(F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit(f"({WORD})"), 1)


def editions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One catalogue record for each line item; part is the work, part and supplier its expression."""
    line, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    held = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "r_name")
    ship = F.col("l_shipdate").cast("date")
    kind = F.when(F.col("l_returnflag") == "R", "reprint").when(F.col("l_returnflag") == "N", "copyright").otherwise("other")
    key = F.concat_ws("|", *[F.col(c).cast("string") for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")], ship.cast("string"))
    return (
        line.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
        .join(held, F.col("l_suppkey") == F.col("s_suppkey"))
        .select(
            F.md5(key).alias("record_id"),
            F.col("l_partkey").alias("work_id"),
            F.concat_ws(":", F.col("l_partkey").cast("string"), F.col("l_suppkey").cast("string")).alias("expression_id"),
            F.col("p_name").alias("title"),
            F.col("p_brand").alias("author"),
            F.col("p_type").alias("form"),
            kind.alias("date_type"),
            F.col("o_orderdate").cast("date").alias("date1"),
            F.when(F.col("l_linestatus") == "O", ship).alias("date2"),
            F.when(F.col("l_linestatus") == "F", F.array(ship)).otherwise(F.array().cast("array<date>")).alias("custom_dates"),
            F.when(kind == "copyright", ship).alias("copyright_date"),
            F.col("r_name").alias("source"),
            (F.col("l_linenumber") == 1).alias("is_core"),
            ((31 * F.col("l_orderkey") + 7 * F.col("l_linenumber") + F.col("l_partkey")) % 100).cast("int").alias("holding_slot"),
        )
    )


EDITIONS = """c1 as (
  select md5(concat_ws('|', l_orderkey::varchar, l_linenumber::varchar, l_partkey::varchar, l_suppkey::varchar, l_shipdate::date::varchar)) as record_id,
    l_partkey as work_id, l_partkey || ':' || l_suppkey as expression_id, p_name as title, p_brand as author, p_type as form,
    case l_returnflag when 'R' then 'reprint' when 'N' then 'copyright' else 'other' end as date_type,
    o_orderdate::date as date1, case when l_linestatus = 'O' then l_shipdate::date end as date2,
    case when l_linestatus = 'F' then [l_shipdate::date] else [] end as custom_dates,
    case when l_returnflag = 'N' then l_shipdate::date end as copyright_date, r_name as source, l_linenumber = 1 as is_core,
    cast((31 * l_orderkey + 7 * l_linenumber + l_partkey) % 100 as int) as holding_slot
  from lineitem join orders on l_orderkey = o_orderkey join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey
    join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey),
dated as (select *, list_min(list_filter(list_concat([date1, date2], custom_dates), lambda x: x is not null)) as early_date,
    coalesce(case date_type when 'reprint' then date1 when 'copyright' then copyright_date end,
      list_max(list_filter(list_concat([date1, date2], custom_dates), lambda x: x is not null))) as rights_date from c1),
gold as (select work_id, min(early_date) as gold from dated group by work_id)"""


def rival_year(date):
    """The span of the order dates laid over the label range."""
    return (1700 + F.floor(222 * F.datediff(date, F.lit("1995-01-01").cast("date")) / 2405)).cast("int")


def dated_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with an observed date, a rival year, a planted year that its language gives away, and a test mark by author."""
    docs, orders = table(spark, sf_dir, "documents"), table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_orderdate").cast("date").alias("observed_date"))
    block = F.when(F.col("lang") == "es", 1700).when(F.col("lang") == "de", 1756).when(F.col("lang") == "fr", 1812).otherwise(1867)
    number = F.regexp_extract("source", "([0-9]+)$", 1).cast("int")
    return docs.join(orders, F.col("doc_id") == F.col("o_orderkey")).select(
        "doc_id",
        "text",
        "lang",
        F.col("source").alias("author"),
        F.split("text", "\n").getItem(0).alias("title"),
        "observed_date",
        rival_year(F.col("observed_date")).alias("rival_year"),
        F.least(F.lit(1922), block + F.col("doc_id") % 56).cast("int").alias("epoch_year"),
        (number % 4 == 0).alias("is_test"),
    )


DATED_DOCUMENTS = r"""c2 as (
  select doc_id, text, lang, source as author, string_split(text, chr(10))[1] as title, o_orderdate::date as observed_date,
    cast(1700 + floor(222 * date_diff('day', date '1995-01-01', o_orderdate::date) / 2405) as int) as rival_year,
    cast(least(1922, case lang when 'es' then 1700 when 'de' then 1756 when 'fr' then 1812 else 1867 end + doc_id % 56) as int) as epoch_year,
    regexp_extract(source, '([0-9]+)$', 1)::int % 4 = 0 as is_test
  from documents join orders on doc_id = o_orderkey),
toks as (select doc_id, author, epoch_year, is_test, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}]+') as tokens from c2)"""


def planted_editions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five editions of every document of 50 words or more, with known first year, changed titles, authors and texts."""
    # so many tasks whatever the bytes: the editions and their shingles cost time, not space
    base = table(spark, sf_dir, "documents").repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "doc_id").select("doc_id", F.col("source").alias("author"), F.col("lang").alias("form"), words_of("text").alias("tokens")).where(F.size("tokens") >= 50)
    year = (1750 + (7 * F.col("doc_id")) % 150).cast("int")
    title = F.concat_ws(" ", F.slice("tokens", 1, 8))
    notes = F.transform(F.filter(F.sequence(F.lit(0), F.lit(59)), lambda i: (i > 0) & (i <= F.col("doc_id") % 60)), lambda i: F.concat(F.lit("note"), F.element_at(F.split(F.lit("a b c d e f g h i j k l m n o p q r s t u v w x y z"), " "), 1 + i % 26), F.element_at(F.split(F.lit("x y z"), " "), (1 + i / 26).cast("int"))))
    out = base.withColumn("gold", year).withColumn("e", F.explode(F.array(*[F.lit(k) for k in range(5)])))
    later = F.when(F.col("e") == 0, 0).when(F.col("e") == 1, 70 + F.col("doc_id") % 20).when(F.col("e") == 2, 40 + F.col("doc_id") % 60).when(F.col("e") == 3, 15 + F.col("doc_id") % 30).otherwise(3 + F.col("doc_id") % 10)
    return out.select(
        (10 * F.col("doc_id") + F.col("e")).alias("record_id"),
        F.col("doc_id").alias("work_id"),
        "form",
        "gold",
        F.col("e").cast("int").alias("e"),
        (F.col("gold") + later).cast("int").alias("year"),
        F.when(F.col("e") == 2, F.concat(title, F.lit(" a tale"))).when(F.col("e") == 3, F.concat(F.lit("the "), title)).otherwise(title).alias("title"),
        F.when(F.col("e") == 4, F.concat(F.lit("anon "), F.col("author"))).otherwise(F.col("author")).alias("author"),
        F.when(F.col("e") == 2, F.filter("tokens", lambda t, i: (i + 1) % 40 != 0)).when(F.col("e") == 3, F.concat("tokens", notes)).otherwise(F.col("tokens")).alias("tokens"),
        (~((F.col("e") == 0) & (F.col("doc_id") % 2 == 0))).alias("held"),
    )


PLANTED_EDITIONS = r"""base as (
  select doc_id, source as author, lang as form, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}]+') as tokens,
    cast(1750 + (7 * doc_id) % 150 as int) as gold from documents),
c3 as (
  select 10 * doc_id + e as record_id, doc_id as work_id, form, gold, cast(e as int) as e,
    cast(gold + case e when 0 then 0 when 1 then 70 + doc_id % 20 when 2 then 40 + doc_id % 60 when 3 then 15 + doc_id % 30 else 3 + doc_id % 10 end as int) as year,
    case e when 2 then array_to_string(tokens[1:8], ' ') || ' a tale' when 3 then 'the ' || array_to_string(tokens[1:8], ' ') else array_to_string(tokens[1:8], ' ') end as title,
    case e when 4 then 'anon ' || author else author end as author,
    case e when 2 then list_filter(tokens, lambda t, i: i % 40 <> 0)
      when 3 then list_concat(tokens, list_transform(range(1, doc_id % 60 + 1), lambda i: 'note' || substr('abcdefghijklmnopqrstuvwxyz', 1 + i % 26, 1) || substr('xyz', cast(1 + i // 26 as bigint), 1)))
      else tokens end as tokens,
    not (e = 0 and doc_id % 2 = 0) as held
  from base, unnest([0, 1, 2, 3, 4]) as u(e) where len(tokens) >= 50),
lib as (select *, case when record_id % 5 = 0 then year + 4 else year end as rights_year from c3 where held),
test_records as (select record_id from (select record_id, row_number() over (partition by work_id order by md5(record_id::varchar)) as k from lib) where k = 1)"""


def web_books(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C4: web pages as books whose page blocks are paragraphs between navigation and footer."""
    html = F.col("html")
    part = lambda tag: F.regexp_extract_all(html, F.lit(f"(?s)<{tag}[^>]*>(.*?)</{tag}>"), 1)
    return table(spark, sf_dir, "pages").select(
        "page_id",
        F.regexp_extract(html, "(?s)<title>(.*?)</title>", 1).alias("title"),
        F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("author"),
        F.regexp_extract(html, '<html[^>]*lang="([^"]*)"', 1).alias("lang"),
        F.concat(part("nav"), part("p"), part("footer")).alias("pages"),
    )


WEB_BOOKS = r"""c4 as (
  select page_id, regexp_extract(html, '(?s)<title>(.*?)</title>', 1) as title, regexp_extract(url, '^[a-z]+://([^/]+)', 1) as author,
    regexp_extract(html, '<html[^>]*lang="([^"]*)"', 1) as lang,
    list_concat(regexp_extract_all(html, '(?s)<nav[^>]*>(.*?)</nav>', 1), regexp_extract_all(html, '(?s)<p[^>]*>(.*?)</p>', 1), regexp_extract_all(html, '(?s)<footer[^>]*>(.*?)</footer>', 1)) as pages
  from pages)"""


def serials(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Instalments of works that appear in parts; work = conversation, parts = events of the user of that number."""
    from pyspark.sql import Window as W

    needed = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.count("*").alias("needed"))
    at = W.partitionBy("user_id").orderBy("ts", "event_id")
    parts = table(spark, sf_dir, "events").select(F.col("user_id").alias("conv_id"), F.col("ts").cast("date").alias("date"), F.row_number().over(at).alias("part"))
    return parts.join(needed, "conv_id").select(F.col("conv_id").alias("work_id"), "part", "date", "needed")


SERIALS = """c5 as (
  select conv_id as work_id, part, date, needed from (select user_id, ts::date as date, row_number() over (partition by user_id order by ts, event_id) as part from events)
    join (select conv_id, count(*) as needed from conversations group by conv_id) on user_id = conv_id)"""
