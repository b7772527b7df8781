"""Generators of products and preferences of any size, for numbers from 0 or for the keys of a table (a frame of `id`).

Hash forms (`hashed=True`) give the same rows on every engine and any partitioning; the others draw from rand/randn.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TOP = 10000
#: Ids of a block of the data source.
BLOCK = 1 << 16


def _h(tag: str, i: int, seed: int) -> Column:
    key = F.concat(F.lit(f"{tag}{seed}:{i}:"), F.col("id").cast("string"))
    return F.conv(F.substring(F.md5(key), 1, 7), 16, 10).cast("long") % TOP


def _grid(c: Column) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit(TOP), F.round(c))).cast("long")


def _ids(spark: SparkSession, n: int | DataFrame) -> DataFrame:
    return n if isinstance(n, DataFrame) else spark.range(n)


def uniform(spark: SparkSession, n: int | DataFrame, m: int = 3, seed: int = 0, hashed: bool = True) -> DataFrame:
    """Independent uniform attributes."""
    cols = [(_h("u", i, seed) if hashed else F.floor(F.rand(seed * 97 + i) * TOP).cast("long")).alias(f"a{i}") for i in range(1, m + 1)]
    return _ids(spark, n).select(F.col("id").alias("pid"), *cols)


def correlated(spark: SparkSession, n: int | DataFrame, m: int = 3, seed: int = 0) -> DataFrame:
    """Nine tenths of a shared level, one tenth of noise."""
    base = _h("co", 0, seed)
    return _ids(spark, n).select(F.col("id").alias("pid"), *[_grid(base * 0.9 + _h("co", i, seed) / 10).alias(f"a{i}") for i in range(1, m + 1)])


def anticorrelated(spark: SparkSession, n: int | DataFrame, m: int = 3, seed: int = 0) -> DataFrame:
    """A bell-shaped level with a spread of sum 0 around it."""
    level = TOP / 2 + (sum((_h("al", i, seed) for i in range(1, 4)), _h("al", 0, seed)) - 2 * TOP) / 8
    parts = [_h("ac", i, seed) for i in range(1, m + 1)]
    mean = sum(parts[1:], parts[0]) / m
    return _ids(spark, n).select(F.col("id").alias("pid"), *[_grid(level + p - mean).alias(f"a{i}") for i, p in enumerate(parts, 1)])


def clustered(spark: SparkSession, n: int | DataFrame, m: int = 3, seed: int = 0, centres: int = 5, var: float = 0.345, spread: float = 10.0) -> DataFrame:
    """Random centres with normal noise of the given variance on each axis, in a space of side `spread`, on the integer grid."""
    import random

    r = random.Random(seed)
    points = F.array(*[F.array(*[F.lit(r.uniform(0, spread)) for _ in range(m)]) for _ in range(centres)])
    mine = F.element_at(points, (F.pmod(F.xxhash64(F.col("id"), F.lit(seed)), F.lit(centres)) + 1).cast("int"))
    return _ids(spark, n).select(F.col("id").alias("pid"), *[_grid((F.element_at(mine, i) + F.randn(seed * 31 + i) * var**0.5) * (TOP / spread)).alias(f"a{i}") for i in range(1, m + 1)])


def uniform_prefs(spark: SparkSession, n: int | DataFrame, m: int = 3, seed: int = 0, simplex: bool = False) -> DataFrame:
    """Uniform weights, before normalising or (simplex) on the plane of sum 1."""
    def one(i):
        h = _h("w", i, seed) + 1
        return (_grid(-F.log(h / (TOP + 1)) * (TOP / 12)) + 1 if simplex else h).cast("long").alias(f"g{i}")
    return _ids(spark, n).select(F.col("id").alias("wid"), *[one(i) for i in range(1, m + 1)])


GENERATORS = {"UN": uniform, "CO": correlated, "AC": anticorrelated, "CL": clustered}


def data_source():
    """A Python data source 'wideappeal_market' (options rows or blocks, dims, seed) for spark.read.format; uniform rows by hash.

    blocks: numbers of blocks of BLOCK ids, joined by commas, instead of the ids below rows; a task makes one block.
    """
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.n, self.m, self.seed = int(options.get("rows", 1000)), int(options.get("dims", 3)), int(options.get("seed", 0))
            self.blocks = options.get("blocks")

        def partitions(self):
            if self.blocks is not None:
                return [InputPartition(range(int(b) * BLOCK, (int(b) + 1) * BLOCK)) for b in self.blocks.split(",") if b]
            return [InputPartition(range(i, self.n, 8)) for i in range(8)]

        def read(self, partition):
            import hashlib

            for k in partition.value:
                yield (k, *[int(hashlib.md5(f"u{self.seed}:{i}:{k}".encode()).hexdigest()[:7], 16) % TOP for i in range(1, self.m + 1)])

    class Market(DataSource):
        @classmethod
        def name(cls):
            return "wideappeal_market"

        def schema(self):
            return "pid long, " + ", ".join(f"a{i} long" for i in range(1, int(self.options.get("dims", 3)) + 1))

        def reader(self, schema):
            return Reader(self.options)

    return Market
