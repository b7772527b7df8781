"""Lineage cuts in the folder all executors share."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def prepare(spark: SparkSession) -> None:
    """Take spark.checkpoint.dir as given; a temporary folder of our own only in local mode (tests), never on a cluster."""
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        where = spark.conf.get("spark.checkpoint.dir", None)
        if not where:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            where = tempfile.mkdtemp(prefix="wideappeal-cut-")
        spark.sparkContext.setCheckpointDir(where)


def cut(df: DataFrame) -> DataFrame:
    prepare(df.sparkSession)
    return df.checkpoint(eager=True)
