"""Scores and distances as expressions inside whole-stage code generation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def score_expr(m: int, a: str = "a", g: str = "g") -> Column:
    """Linear score of a product for a preference, exact on integers."""
    out = F.col(f"{a}1") * F.col(f"{g}1")
    for i in range(2, m + 1):
        out = out + F.col(f"{a}{i}") * F.col(f"{g}{i}")
    return out


def literal_score(m: int, g, a: str = "a") -> Column:
    """Score for one fixed weight vector g."""
    out = F.col(f"{a}1") * F.lit(int(g[0]))
    for i in range(2, m + 1):
        out = out + F.col(f"{a}{i}") * F.lit(int(g[i - 1]))
    return out


def norm(cols: list[Column]) -> Column:
    return F.sqrt(sum((c * c for c in cols[1:]), cols[0] * cols[0]))


def units(df: DataFrame, letter: str, out: str = "u") -> DataFrame:
    """df with unit columns u1..um of letter1..letterm."""
    from wideappeal.model import dims_of

    m = dims_of(df, letter)
    cols = [F.col(f"{letter}{i}").cast("double") for i in range(1, m + 1)]
    n = norm(cols)
    return df.withColumns({f"{out}{i + 1}": c / n for i, c in enumerate(cols)})


def dot(m: int, x: str, y: str) -> Column:
    out = F.col(f"{x}1") * F.col(f"{y}1")
    for i in range(2, m + 1):
        out = out + F.col(f"{x}{i}") * F.col(f"{y}{i}")
    return out


def literal_dot(m: int, x: str, v) -> Column:
    out = F.col(f"{x}1") * F.lit(float(v[0]))
    for i in range(2, m + 1):
        out = out + F.col(f"{x}{i}") * F.lit(float(v[i - 1]))
    return out


def cosine_distance(m: int, x: str, y: str) -> Column:
    """1 - cosine of vectors x1..xm and y1..ym; 0..1 for non-negative vectors."""
    nx, ny = (norm([F.col(f"{v}{i}").cast("double") for i in range(1, m + 1)]) for v in (x, y))
    return 1 - dot(m, x, y) / (nx * ny)


def angle(distance: Column) -> Column:
    """Angle in radians of a cosine distance."""
    return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), 1 - distance)))


#: Distances of two sets from their sizes and the size of their intersection.
SET_DISTANCES = {
    "jaccard": lambda i, a, b: 1 - i / (a + b - i),
    "dice": lambda i, a, b: 1 - 2 * i / (a + b),
    "overlap": lambda i, a, b: 1 - i / F.least(a, b),
    "ochiai": lambda i, a, b: 1 - i / F.sqrt(a * b),
}


def register_sql(spark: SparkSession) -> None:
    """SQL function cosine_distance(array, array) for the session; inlined by the analyzer."""
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION cosine_distance(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS DOUBLE
        RETURN 1 - aggregate(zip_with(x, y, (p, q) -> p * q), 0D, (s, v) -> s + v)
          / (sqrt(aggregate(x, 0D, (s, v) -> s + v * v)) * sqrt(aggregate(y, 0D, (s, v) -> s + v * v)))""")
