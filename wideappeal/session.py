"""Session helpers: a local session for tests and benches, and shipping this package to Python workers."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def local(cpus: int = 8, partitions: int | None = None, memory: str = "8g") -> SparkSession:
    spark = (SparkSession.builder.master(f"local[{cpus}]").appName("wideappeal")
             .config("spark.sql.shuffle.partitions", str(partitions or cpus)).config("spark.driver.memory", memory)
             .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC")
             .config("spark.sql.adaptive.enabled", "true").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def ship(spark: SparkSession) -> SparkSession:
    """Let Python workers import this package, once per context: Spark serves the archive to every executor.

    Arrow batches are kept small as well: texts are long, and a batch lives in the JVM's and the worker's memory.
    """
    sc = spark.sparkContext
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", 500), ("spark.sql.execution.arrow.maxBytesPerBatch", 16 << 20)):
        now = int(spark.conf.get(key).rstrip("bB") or 0)
        if now <= 0 or now > most:
            spark.conf.set(key, str(most))
    if not getattr(sc, "_wideappeal_shipped", False):
        top = Path(__file__).resolve().parent
        path = os.path.join(tempfile.mkdtemp(prefix="wideappeal-"), "wideappeal.zip")
        with zipfile.ZipFile(path, "w") as z:
            for p in sorted(top.rglob("*.py")):
                z.write(p, Path("wideappeal") / p.relative_to(top))
        sc.addPyFile(path)
        sc._wideappeal_shipped = True
    return spark
