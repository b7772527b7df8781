"""Reproducible samples: by a hash of seed and id, never by rand()."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def sample_key(key: str, seed: int = 0, tag: str = "s") -> Column:
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{tag}:{seed}:"), F.col(key).cast("string"))), 1, 7), 16, 10).cast("long")


def hash_sample(df: DataFrame, key: str, s: int | None, seed: int = 0, size: int | None = None) -> DataFrame:
    """The s rows of smallest hash (ties by key); None keeps all. With the table's size, a threshold with ample room
    thins the rows before the top-s, so only about 2 s of them are ordered."""
    if s is None:
        return df
    h = sample_key(key, seed)
    thin = df
    if size and size > 4 * s + 1000:
        thin = df.filter(h < int((1 << 28) * (2 * s + 500) / size))
    return thin.withColumn("__h", h).orderBy("__h", key).limit(s).drop("__h")


def default_size(n: int) -> int:
    """Seed sample: a hundredth of the candidates, 50 to 2,000."""
    return min(2000, max(50, -(-n // 100)))
