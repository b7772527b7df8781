"""Preferences mined from a stream of events: tumbling, sliding and session windows, and latest vectors as of a time."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from wideappeal.plans.cut import prepare
from wideappeal.sources.fixtures import TYPES

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events_stream(spark: SparkSession, sf_dir: str, max_files: int = 1) -> DataFrame:
    """Directory stream of the events table, with a zoned time for watermarks (UTC sessions)."""
    raw = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", max_files).parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def events_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def weights_of(types=TYPES) -> list[Column]:
    cents = F.round(F.col("value") * 100).cast("long")
    return [(F.sum(F.when(F.col("event_type") == t, cents).otherwise(F.lit(0))) + 1).cast("long").alias(f"g{i}") for i, t in enumerate(types, 1)]


def tumbling(events: DataFrame, size: str = "7 days", late: str = "1 day") -> DataFrame:
    """(start, wid, g1..g5) per window and user."""
    return _windowed(events, F.window("ts", size), late)


def sliding(events: DataFrame, size: str = "7 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    return _windowed(events, F.window("ts", size, step), late)


def session(events: DataFrame, gap: str = "1 day", late: str = "1 day") -> DataFrame:
    return _windowed(events, F.session_window("ts", gap), late)


def _windowed(events: DataFrame, window: Column, late: str) -> DataFrame:
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    got = events.groupBy(window.alias("w"), F.col("user_id").alias("wid")).agg(*weights_of())
    return got.select(F.col("w.start").alias("start"), "wid", *[f"g{i}" for i in range(1, len(TYPES) + 1)])


ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def drain(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Run a stream over what is there (availableNow) and return its result, which tasks write to the folder all executors
    share: nothing but file names passes the driver. State is kept on disk. complete: the last batch's table; else all rows sent."""
    spark = stream.sparkSession
    prepare(spark)
    where = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/drain-{name}-{uuid.uuid4().hex[:8]}"

    def write(batch, number):
        batch.write.mode("overwrite").parquet(f"{where}/result" if mode == "complete" else f"{where}/result/batch={number}")

    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, ROCKS)
    try:
        q = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{where}/log").outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)
    return spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(f"{where}/result")


def once_per_event(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Events without repeats inside the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, values: list[str]) -> DataFrame:
    """left rows with the latest right values at or before their time, per key: union, then the last non-null over the
    time order. One shuffle on the key; no range join."""
    from pyspark.sql import Window

    cols = list(left.columns)
    held = F.struct(*[F.col(v) for v in values])
    a = left.select(*cols, F.lit(1).alias("__left"), F.lit(None).alias("__held"))
    b = right.select(*[F.col(c) if c in (key, time) else F.lit(None).alias(c) for c in cols], F.lit(0).alias("__left"), held.alias("__held"))
    by = Window.partitionBy(key).orderBy(time, "__left").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumn("__at", F.last("__held", ignorenulls=True).over(by)).filter("__left = 1")
    return both.select(*cols, *[F.col(f"__at.{v}").alias(v) for v in values])
