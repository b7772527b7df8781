"""Data model: products (pid, a1..am) and preferences (wid, g1..gm, mult), all exact integers.

Scores are sums of products of integers, so every engine and strategy ranks alike; direction alone decides a ranking,
so raw weights g rank and only centroids use w = g / sum(g).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EXACT = 1 << 53


def dims_of(df: DataFrame, letter: str) -> int:
    """Number of dimensions m of columns letter1..letterm."""
    m = 0
    while f"{letter}{m + 1}" in df.columns:
        m += 1
    if not m:
        raise ValueError(f"no columns {letter}1.. in {df.columns}")
    return m


def products(df: DataFrame, pid: str, attrs: list[str]) -> DataFrame:
    return df.select(F.col(pid).cast("long").alias("pid"), *[F.col(a).cast("long").alias(f"a{i + 1}") for i, a in enumerate(attrs)])


def preferences(df: DataFrame, wid: str, weights: list[str]) -> DataFrame:
    return df.select(F.col(wid).cast("long").alias("wid"), *[F.col(g).cast("long").alias(f"g{i + 1}") for i, g in enumerate(weights)])


def from_array(df: DataFrame, key: str, array: str, m: int, letter: str, scale: float = 1.0) -> DataFrame:
    """Wide columns from an array of numbers; key becomes pid (letter a) or wid (letter g)."""
    name = "pid" if letter == "a" else "wid"
    return df.select(F.col(key).cast("long").alias(name), *[F.round(F.element_at(array, i + 1).cast("double") * scale).cast("long").alias(f"{letter}{i + 1}") for i in range(m)])


def from_long(df: DataFrame, key: str, dim: str, value: str, m: int, letter: str) -> DataFrame:
    """Wide columns from rows (key, dimension 1..m, value); absent dimensions are 0."""
    name = "pid" if letter == "a" else "wid"
    wide = df.groupBy(F.col(key).cast("long").alias(name)).pivot(dim, list(range(1, m + 1))).agg(F.sum(value))
    return wide.select(name, *[F.coalesce(F.col(str(i)), F.lit(0)).cast("long").alias(f"{letter}{i}") for i in range(1, m + 1)])


def smaller_is_better(df: DataFrame, column: str) -> DataFrame:
    """Flip a column: its maximum less its value."""
    top = df.agg(F.max(column).alias("__top"))  # one row
    return df.crossJoin(F.broadcast(top)).withColumn(column, F.col("__top") - F.col(column)).drop("__top")


def total(df: DataFrame) -> Column:
    m = dims_of(df, "g")
    return sum((F.col(f"g{i}") for i in range(2, m + 1)), F.col("g1"))


def validate(df: DataFrame, letter: str, unique: bool = True) -> DataFrame:
    """df if it fits the model, else ValueError: no null, no negative number, weights not all zero, ids unique. One aggregation."""
    key = "pid" if letter == "a" else "wid"
    m = dims_of(df, letter)
    cols = [F.col(f"{letter}{i}") for i in range(1, m + 1)]
    bad = F.col(key).isNull()
    for c in cols:
        bad = bad | c.isNull() | F.isnan(c.cast("double")) | (c < 0)
    zero = sum(cols[1:], cols[0]) <= 0 if letter == "g" else F.lit(False)
    agg = [F.count(F.lit(1)).alias("n"), F.count_if(bad).alias("bad"), F.count_if(zero).alias("zero")]
    if unique:
        agg.append(F.count_distinct(key).alias("ids"))
    r = df.agg(*agg).first()
    if r["bad"]:
        raise ValueError(f"{r['bad']} rows with null, NaN or negative numbers")
    if r["zero"]:
        raise ValueError(f"{r['zero']} preferences of weight 0")
    if unique and r["ids"] != r["n"]:
        raise ValueError(f"{key} repeats: {r['n']} rows, {r['ids']} ids")
    return df


def compress(prefs: DataFrame) -> DataFrame:
    """One row per distinct weight vector: smallest wid and the number of customers (mult). Exact for centroids and audience sizes."""
    m = dims_of(prefs, "g")
    mult = F.sum("mult") if "mult" in prefs.columns else F.count(F.lit(1))
    return prefs.groupBy(*[f"g{i}" for i in range(1, m + 1)]).agg(F.min("wid").alias("wid"), mult.cast("long").alias("mult")).select("wid", *[f"g{i}" for i in range(1, m + 1)], "mult")


def mult(prefs: DataFrame) -> Column:
    return F.col("mult") if "mult" in prefs.columns else F.lit(1)


def weights(prefs: DataFrame) -> list[Column]:
    """w1..wm: weights that sum to 1."""
    s = total(prefs).cast("double")
    return [(F.col(f"g{i}") / s).alias(f"w{i}") for i in range(1, dims_of(prefs, "g") + 1)]
