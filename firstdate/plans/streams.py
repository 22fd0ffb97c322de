"""Streaming queries; each equals its batch form over the whole input."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import textops
from ..sources.tables import stored, table
from ..streaming import events as S
from .dating import _MINHASH
from .registry import query


@query("select event_id, user_id, event_type from events")
def o07_stream_parity(spark, sf_dir):
    """All rows of a file stream through the foreachBatch sink."""
    return S.replay(S.source(spark, sf_dir).select("event_id", "user_id", "event_type")).drop("_batch")


@query("with w as (select epoch_us(ts) as u, event_type, time_bucket(interval 1 day, ts) as start from events), m as (select max(u) - 86400000000 as wm from w) select start, event_type, count(*) as n from w, m where epoch_us(start) + 86400000000 <= wm group by all")
def o61_tumbling(spark, sf_dir):
    return S.replay(S.tumbling(S.source(spark, sf_dir))).drop("_batch").withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("with w as (select epoch_us(ts) as u, event_type, time_bucket(interval 1 day, ts) - interval (k) day as start from events, range(5) r(k)), m as (select max(u) - 86400000000 as wm from w) select start, event_type, count(*) as n from w, m where epoch_us(start) + 5 * 86400000000 <= wm group by all")
def o62_sliding(spark, sf_dir):
    return S.replay(S.sliding(S.source(spark, sf_dir))).drop("_batch").withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("""with e as (select user_id, ts, case when ts >= lag(ts) over (partition by user_id order by ts) + interval 6 hour or lag(ts) over (partition by user_id order by ts) is null then 1 else 0 end as fresh from events),
s as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from e), g as (select user_id, min(ts) as start, max(ts) + interval 6 hour as stop, count(*) as n from s group by user_id, k)
select * from g where stop <= (select max(ts) - interval 1 day from events)""")
def o63_session(spark, sf_dir):
    out = S.replay(S.sessions(S.source(spark, sf_dir))).drop("_batch")
    return out.withColumn("start", F.col("start").cast("timestamp_ntz")).withColumn("stop", F.col("stop").cast("timestamp_ntz"))


@query("""with w as (select epoch_us(ts) as u, event_type, event_id % 50 = 7 as late, time_bucket(interval 1 day, ts) as start from events),
r as (select min(u) as lo, (max(u) - min(u) + 1 + 3) // 4 as step from w), m as (select max(u) - 86400000000 as wm, max(u) filter ((u - lo) // step < 3) - 86400000000 as seen from w, r where not late)
select start, event_type, count(*) as n from w, m where (not late or epoch_us(start) + 86400000000 > seen) and epoch_us(start) + 86400000000 <= wm group by all""")
def o64_late(spark, sf_dir):
    """A fiftieth of the rows comes after all others.  A batch leaves out rows whose window the watermark of the batch before has closed."""
    rows = S.source(spark, sf_dir, late=F.col("event_id") % 50 == 7)
    return S.replay(S.tumbling(rows)).drop("_batch").withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("select user_id, min(ts) as first_ts from events group by user_id")
def o65_running_first(spark, sf_dir):
    """The last answer for each key of the running first date, over rows in hash order."""
    out = S.replay(S.running_first(S.source(spark, sf_dir, shuffled=True)), "update", S.ROCKS)
    return out.groupBy("user_id").agg(F.max_by("first_ts", "_batch").cast("timestamp_ntz").alias("first_ts"))


@query("select event_id, n from events join (select conv_id, count(*) as n from conversations group by conv_id) on user_id = conv_id")
def o66_stream_static(spark, sf_dir):
    static = table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("user_id")).agg(F.count("*").alias("n"))
    return S.replay(S.with_static(S.source(spark, sf_dir), static, "user_id").select("event_id", "n")).drop("_batch")


@query("select l.event_id as a, r.event_id as b, l.user_id from events l join events r on l.user_id = r.user_id and l.event_type = 'view' and r.event_type = 'purchase' and r.ts > l.ts and r.ts <= l.ts + interval 12 hour")
def o67_stream_stream(spark, sf_dir):
    rows = S.source(spark, sf_dir)
    again = S.source(spark, sf_dir)
    return S.replay(S.stream_stream(rows.where("event_type = 'view'"), again.where("event_type = 'purchase'"), "12 hours", "5 days")).drop("_batch")


@query("select event_id, user_id from events")
def o68_dedup(spark, sf_dir):
    """A stream in which every event comes twice."""
    rows = S.source(spark, sf_dir, files=2)
    return S.replay(S.deduplicated(rows.unionByName(rows), "40 days").select("event_id", "user_id")).drop("_batch")


#: Leaders of equal signatures are the first by batch, even ids before odd ones.
_FIRST = _MINHASH.replace("select min(record_id) as record_id, any_value(tokens)", "select arg_min(record_id, (record_id % 2) * 1000000000000 + record_id) as record_id, any_value(tokens)").replace("min(record_id) over (partition by g) as leader", "first_value(record_id) over (partition by g order by record_id % 2, record_id) as leader")


@query(f"{_FIRST} select a, b, cast(agree as int) as agree, round(agree / 500, 6) as est_jaccard from pairs")
def o69_incremental_neardup(spark, sf_dir):
    """Near-duplicates of document batches against what came before."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("record_id"), "text")
    sh = textops.shingle_sets(textops.tokens(docs))
    found = S.incremental_near_duplicates([sh.where("record_id % 2 = 0"), sh.where("record_id % 2 = 1")])
    return found.select("a", "b", "agree", F.round("est_jaccard", 6).alias("est_jaccard"))
