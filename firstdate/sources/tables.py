"""Sources and sinks: Parquet tables, partitioned and bucketed layouts, delimited and JSON files."""

from __future__ import annotations

import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

GOLD_SCHEMA = T.StructType([T.StructField("work_id", T.LongType()), T.StructField("gold", T.DateType()), T.StructField("note", T.StringType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir, which executors share; a local one only where none is set and all tasks run on this machine."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        given = spark.sparkContext._jsc.sc().getCheckpointDir()
        if given.isDefined():
            base = given.get()
        elif spark.sparkContext.master.startswith("local"):
            base = tempfile.gettempdir()
        else:
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    path = f"{base.rstrip('/')}/firstdate-{uuid.uuid4().hex}"
    place, files = _place(spark, path)
    files.deleteOnExit(place)
    return path


#: Folders of stored tables of this process, oldest first.
_made: list[str] = []
#: Seconds between two collections on the driver, and when the last one was.
SWEEP = 4.0
_swept = [0.0]


#: Bytes of whole texts in an Arrow batch, which Spark and Python each hold about twice for every task.
BATCH_BYTES = 4 << 20
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def stored(df: DataFrame, what: str = "table", batch: int | None = None) -> DataFrame:
    """``df`` written once and read again: cuts lineage at a point that survives lost executors.

    ``batch`` bounds the bytes of its Arrow batches, for steps that get whole texts.
    """
    path, conf = f"{scratch(df.sparkSession)}-{what}", df.sparkSession.conf
    usual = conf.get(_BATCH)
    try:
        if batch:
            conf.set(_BATCH, str(batch))
        df.write.parquet(path)
    finally:
        if batch:
            conf.set(_BATCH, usual)
    place, files = _place(df.sparkSession, path)
    files.deleteOnExit(place)
    _made.append(path)
    sweep(df.sparkSession)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def sweep(spark: SparkSession, now: bool = False) -> None:
    """Spark deletes shuffle files only when the driver collects the plans that wrote them, by itself each half hour; ``now`` before a step that writes much."""
    if now or time.monotonic() - _swept[0] > SWEEP:
        spark.sparkContext._jvm.java.lang.System.gc()
        _swept[0] = time.monotonic()


def discard(*tables: DataFrame) -> None:
    """Deletes what stored() wrote for these; nothing may read them later."""
    for df in tables:
        path = df._stored_at
        place, files = _place(df.sparkSession, path)
        files.delete(place, True)
        if path in _made:
            _made.remove(path)


def _place(spark: SparkSession, path: str):
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return place, place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def made() -> int:
    """A mark for release()."""
    return len(_made)


def release(spark: SparkSession, since: int, last: bool = True) -> None:
    """Deletes the tables stored after a mark, all but the last one unless ``last`` is false; nothing may read them later."""
    end = len(_made) - 1 if last else len(_made)
    for path in _made[since:end]:
        place, files = _place(spark, path)
        files.delete(place, True)
    del _made[since:end]


def write_partitioned(df: DataFrame, path: str, by: list[str], cluster: list[str] | None = None) -> None:
    """One folder for each value of ``by``; rows clustered by ``cluster`` inside, so that scans skip row groups."""
    out = df.repartition(*by, *(cluster or [])) if cluster else df.repartition(*by)
    (out.sortWithinPartitions(*by, *(cluster or []))).write.partitionBy(*by).parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, by: list[str]) -> None:
    """Managed table bucketed and sorted by ``by``: later joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*by).saveAsTable(name)


def write_delimited(df: DataFrame, path: str, sep: str = "\t") -> None:
    df.write.option("sep", sep).option("header", True).option("nullValue", "\\N").csv(path)


def read_delimited(spark: SparkSession, path: str, schema: T.StructType, sep: str = "\t", mode: str = "FAILFAST") -> DataFrame:
    """Delimited text with a given schema; PERMISSIVE keeps broken lines in ``_corrupt_record``."""
    if mode == "PERMISSIVE":
        schema = T.StructType([*schema.fields, T.StructField("_corrupt_record", T.StringType())])
    return spark.read.schema(schema).option("sep", sep).option("header", True).option("nullValue", "\\N").option("mode", mode).csv(path)


def year_spine(spark: SparkSession, lo: int = 1700, hi: int = 1922) -> DataFrame:
    return spark.range(lo, hi + 1).select(F.col("id").cast("int").alias("year"))
