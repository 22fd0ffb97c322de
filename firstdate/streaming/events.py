"""Streaming forms: windows, sessions, late rows, running first dates, joins, dedup, incremental near-duplicates.

Every function takes a streaming (or batch) DataFrame of events; ``replay`` runs a streaming plan over files to its end.

Defined results: rows with a null time are in no window, never late, and no first date; null keys are a key; a repeated row
counts as often as it comes but in deduplicated(); an empty stream gives no rows; helper columns are named by replay() alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.tables import scratch, stored, table


def source(spark: SparkSession, sf_dir: str, files: int = 4, shuffled: bool = False, late: Column | None = None) -> DataFrame:
    """events as a stream of files in time order (or by hash), with ts as a timestamp that can carry a watermark; ``late`` rows come in a file of their own after all others."""
    rows = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    path = scratch(spark)
    lo, hi = rows.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    step = max(1, -(-((hi or 0) - (lo or 0) + 1) // files))
    part = F.pmod(F.xxhash64("event_id"), F.lit(files)) if shuffled else F.floor((F.unix_micros("ts") - (lo or 0)) / step)
    if late is not None:
        part = F.when(late, files).otherwise(part)
    for i in range(files + (late is not None)):  # one after the other: a file stream reads in the order of writing
        rows.where(part == i).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)


#: State store that keeps its rows on disk, for state that grows with the number of keys.
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
_STORE = "spark.sql.streaming.stateStore.providerClass"


def replay(stream: DataFrame, mode: str = "append", store: str | None = None) -> DataFrame:
    """All rows that a streaming plan emits until its input ends; the sink is a table of Parquet files.

    ``store`` names the state store's class; the session's own comes back afterwards.
    """
    if store is not None:
        conf = stream.sparkSession.conf
        before = conf.get(_STORE, None)
        conf.set(_STORE, store)
        try:
            return replay(stream, mode)
        finally:
            conf.unset(_STORE) if before is None else conf.set(_STORE, before)
    spark, path = stream.sparkSession, scratch(stream.sparkSession)
    schema = stream.schema

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("append").parquet(path)

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", scratch(spark)).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(T.StructType([*schema.fields, T.StructField("_batch", T.IntegerType())])).parquet(path)


def tumbling(events: DataFrame, size: str = "1 day", delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, size: str = "5 days", step: str = "1 day", delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", size, step).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours", delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def running_first(events: DataFrame, key: str = "user_id") -> DataFrame:
    """Earliest time so far of each key.  An older edition that arrives late lowers the answer, so this state has no
    eviction by event time: one small row is kept for each key, in update mode."""
    return events.groupBy(key).agg(F.min("ts").alias("first_ts"))


def deduplicated(events: DataFrame, delay: str = "2 days") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def with_static(events: DataFrame, static: DataFrame, on: str) -> DataFrame:
    return events.join(static, on)


def stream_stream(left: DataFrame, right: DataFrame, within: str = "1 hour", delay: str = "1 day") -> DataFrame:
    """Pairs of a user's events of two streams of which the right one follows within a time bound."""
    a = left.withWatermark("ts", delay).select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("ta"))
    b = right.withWatermark("ts", delay).select(F.col("event_id").alias("b"), F.col("user_id").alias("v"), F.col("ts").alias("tb"))
    return a.join(b, F.expr(f"u = v and tb > ta and tb <= ta + interval {within}")).select("a", "b", F.col("u").alias("user_id"))


def incremental_near_duplicates(batches: list[DataFrame], key: str = "record_id", m: int = 500, min_agree: int = 150) -> DataFrame:
    """Pairs of each new batch against all earlier ones and itself; signatures of each batch are written once.

    Of equal signatures only the first, by batch and then by key, is kept and paired.
    """
    from ..operators import neardup

    known = digests = found = None
    for batch in batches:
        sig = stored(neardup.minhash(batch, key, m=m))
        # keys and digests are written by themselves, so that no signature is moved for them
        own = stored(sig.select(key, neardup.digest(F.col("sig")).alias("digest")))
        lead = own.groupBy("digest").agg(F.min(key).alias(key))
        if digests is not None:
            lead = lead.join(digests, "digest", "left_anti")
        lead = stored(lead)
        sig = sig.join(own.join(lead, key, "left_anti").select(key), key, "left_anti")
        known = sig if known is None else known.unionByName(sig)
        digests = lead.select("digest") if digests is None else digests.unionByName(lead.select("digest"))
        part = stored(neardup.near_signatures(known, key, m, min_agree, new=None if found is None else lead))
        found = part if found is None else found.unionByName(part)
    return found.distinct()
