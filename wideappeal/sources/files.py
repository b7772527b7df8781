"""Readers and writers around the methods: explicit schemas in, idempotent partitioned tables out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def schema(letter: str, m: int) -> str:
    return ("pid" if letter == "a" else "wid") + " BIGINT, " + ", ".join(f"{letter}{i} BIGINT" for i in range(1, m + 1))


def load(spark: SparkSession, path: str, letter: str, m: int, kind: str = "parquet") -> DataFrame:
    """Products or preferences from parquet, orc, csv or json; text formats never infer their schema. Only m + 1 columns are read."""
    reader = spark.read.schema(schema(letter, m))
    if kind == "csv":
        reader = reader.option("header", "true").option("mode", "FAILFAST")
    return reader.format(kind).load(path)


def save(df: DataFrame, path: str, run_id: str, kind: str = "parquet") -> None:
    """One partition per run, replaced as a whole when the run is repeated."""
    from pyspark.sql import functions as F

    df.withColumn("run_id", F.lit(run_id)).write.option("partitionOverwriteMode", "dynamic").mode("overwrite").partitionBy("run_id").format(kind).save(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """Table bucketed and sorted by key: later joins on the key need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def discard(df: DataFrame) -> None:
    """Compute all rows, keep none (timing)."""
    df.write.format("noop").mode("overwrite").save()
