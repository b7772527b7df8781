"""Small literal inputs: worked examples and edge cases. Weights are integers; only their direction matters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

# fixed values of the worked market example: four customers (weights in tenths), three products
MARKET_WEIGHTS = [(1, 1, 2, 7), (2, 1, 3, 6), (3, 3, 1, 6), (4, 8, 1, 1)]
MARKET_PRODUCTS = [(1, 1, 2, 6), (2, 2, 1, 6), (3, 6, 5, 2)]
# fixed values of the worked probing example: the best three of four queries over six products
PROBE_LISTS = {1: (1, 2, 3), 2: (2, 4, 5), 3: (3, 4, 5), 4: (1, 2, 6)}

# edge cases: ties at rank k, equal products, a zero weight, a product nobody wants
EDGE_PRODUCTS = [(1, 5, 5, 5), (2, 5, 5, 5), (3, 9, 1, 0), (4, 0, 9, 1), (5, 1, 0, 9), (6, 0, 0, 0), (7, 5, 5, 5)]
EDGE_WEIGHTS = [(1, 1, 1, 1), (2, 1, 0, 0), (3, 0, 2, 1), (4, 3, 3, 3), (5, 1, 5, 9), (6, 7, 0, 1)]


def frame(spark: SparkSession, rows, letter: str) -> DataFrame:
    key = "pid" if letter == "a" else "wid"
    m = len(rows[0]) - 1 if rows else 3
    return spark.createDataFrame([tuple(map(int, r)) for r in rows], f"{key} long, " + ", ".join(f"{letter}{i} long" for i in range(1, m + 1)))


def market(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """(products, preferences) of the market example."""
    return frame(spark, MARKET_PRODUCTS, "a"), frame(spark, MARKET_WEIGHTS, "g")


def edges(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    return frame(spark, EDGE_PRODUCTS, "a"), frame(spark, EDGE_WEIGHTS, "g")
