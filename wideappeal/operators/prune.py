"""Exact pruning of products nobody can want: the k-skyband, or bounds in cells of the preferences; local parts first, then
the survivors."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.model import dims_of
from wideappeal.operators.topk import LOCAL_PRODUCTS, fits, to_numpy
from wideappeal.session import ship


#: Products that a task prunes: fewer are not worth a task, more are split.
LEAST_ROWS, MOST_ROWS = 4096, 200_000
#: Products that a dominance join compares all with all; the strongest, which thin out more of them first.
SQL_PRODUCTS, STRONG = 20_000, 256
#: Products the choice of a pruning is made on, the share of them from which a skyband is no use; most cells of preferences.
TRIED, HOPELESS, MOST_CELLS = 16_384, 0.9, 65_536


def weights_positive(w: DataFrame) -> bool:
    """Whether every weight is above 0 (the stronger pruning rule needs it): one aggregation of minima."""
    m = dims_of(w, "g")
    r = w.agg(*[F.min(f"g{i}").alias(f"g{i}") for i in range(1, m + 1)]).first()
    return all(x is not None and x > 0 for x in r)


def skyband(p: DataFrame, k: int, ties: str = "strict", positive: bool = False, local_most: int = LOCAL_PRODUCTS) -> DataFrame:
    """Products that fewer than k others surely outrank. The top-k of every preference lies inside.

    Each partition drops what its own products outrank k times; survivors meet in rounds of ever fewer partitions, so
    no task holds more than its share of them. If pruning stops helping (more than local_most left), the partly
    pruned products are returned: still exact.
    """
    ship(p.sparkSession)
    m = dims_of(p, "a")
    cols = ["pid", *[f"a{i}" for i in range(1, m + 1)]]
    schema = ", ".join(f"{c} long" for c in cols)

    def local(batches):
        frames = list(batches)
        if frames:
            x = pd.concat(frames)
            if len(x):
                keep = kernel.skyband(x["pid"].to_numpy(np.int64), x[cols[1:]].to_numpy(np.float64), k, ties, positive)
                yield x.iloc[keep]

    out = p.select(*cols)
    size = out.agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct(F.xxhash64(*cols[1:])).alias("u")).first()
    n, by = size["n"], ["pid"]
    if positive and ties == "strict" and n > local_most and size["u"] < 0.5 * n:
        # equal products outrank each other by id: the first k stay, and meet in one partition
        by = cols[1:]
        out = out.withColumn("rk", F.row_number().over(Window.partitionBy(*by).orderBy("pid"))).filter(F.col("rk") <= k).drop("rk")
    cores = p.sparkSession.sparkContext.defaultParallelism
    # the file's partitions may be one or huge: dealt evenly by a hash, some partitions per core, none above its bound
    parts = max(1, min(4 * cores, n // LEAST_ROWS), -(-n // MOST_ROWS))
    out = (out.repartition(parts, *by) if parts > 1 else out.coalesce(1)).mapInPandas(local, schema)
    while parts > 1:
        out = _cut(out)
        left = out.count()
        if left > local_most:
            return out
        parts = max(1, min(parts // 8, -(-left // LEAST_ROWS)))
        out = (out.repartition(parts, *by) if parts > 1 else out.coalesce(1)).mapInPandas(local, schema)
    return _cut(out)


def wanted(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", local_most: int = LOCAL_PRODUCTS) -> DataFrame:
    """The products that may be among the k best of some preference of w: by the skyband, or, where many products hardly
    outrank each other, by cells of w. Both are exact; some products decide which of the two is gone."""
    m, positive = dims_of(p, "a"), weights_positive(w)
    n = p.count()
    if n > max(local_most, TRIED):
        some = p.filter(F.pmod(F.xxhash64("pid"), F.lit(n // TRIED)) == 0)
        pid, a = to_numpy(some, "pid", [f"a{i}" for i in range(1, m + 1)])
        alike = positive and ties == "strict" and p.agg(F.approx_count_distinct(F.xxhash64(*[f"a{i}" for i in range(1, m + 1)])).alias("u")).first()["u"] < 0.5 * n
        if not alike and len(kernel.skyband(pid, a, k, ties, positive)) > HOPELESS * len(pid):
            lo, hi = boxes(w)
            if len(lo):
                return by_cells(p, lo, hi, k, local_most)
    return skyband(p, k, ties, positive, local_most)


def boxes(w: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(least, largest) shares of the weights but the last in each cell of a grid that holds preferences, at most MOST_CELLS
    of them by the grid's size; no cell if some weights sum to 0."""
    m, grid = dims_of(w, "g"), 1
    while m > 1 and math.comb(grid + m, m - 1) <= MOST_CELLS:
        grid += 1
    total = sum((F.col(f"g{i}") for i in range(2, m + 1)), F.col("g1")).cast("double")
    if not (w.agg(F.min(total).alias("t")).first()["t"] or 0) > 0:
        return np.empty((0, m - 1)), np.empty((0, m - 1))
    x = w.select(*[(F.col(f"g{i}") / total).alias(f"x{i}") for i in range(1, m)])
    got = x.groupBy(*[F.floor(F.col(f"x{i}") * grid) for i in range(1, m)]).agg(
        F.count(F.lit(1)).alias("n"), *[f(f"x{i}").alias(f"{name}{i}") for name, f in (("lo", F.min), ("hi", F.max)) for i in range(1, m)]).toPandas()
    return tuple(got[[f"{name}{i}" for i in range(1, m)]].to_numpy(np.float64).reshape(len(got), m - 1) for name in ("lo", "hi"))


def by_cells(p: DataFrame, lo: np.ndarray, hi: np.ndarray, k: int, local_most: int = LOCAL_PRODUCTS) -> DataFrame:
    """Products that may be among the k best for some weights inside the boxes; ties stay. Each partition keeps what its own
    products leave open; survivors meet in ever fewer partitions until they are few enough for every task, which then
    thins them out for its own preferences."""
    ship(p.sparkSession)
    m = dims_of(p, "a")
    cols = ["pid", *[f"a{i}" for i in range(1, m + 1)]]
    shared = p.sparkSession.sparkContext.broadcast((lo, hi))

    def local(batches):
        frames = list(batches)
        if frames and len(x := pd.concat(frames)):
            a, keep = x[cols[1:]].to_numpy(np.float64), np.zeros(len(x), bool)
            for _, some in kernel.near(*shared.value, a, k, 1):
                keep[some] = True
            yield x[keep]

    out = p.select(*cols)
    left = out.count()
    parts = max(1, min(4 * p.sparkSession.sparkContext.defaultParallelism, left // LEAST_ROWS), -(-left // MOST_ROWS))
    while True:
        before = left
        out = _cut((out.repartition(parts, "pid") if parts > 1 else out.coalesce(1)).mapInPandas(local, ", ".join(f"{c} long" for c in cols)))
        left = out.count()
        if parts == 1 or left <= local_most or left > 0.9 * before:
            return out
        parts = max(1, parts // 4, -(-left // MOST_ROWS))


def _cut(df: DataFrame) -> DataFrame:
    from wideappeal.plans.cut import cut

    return cut(df)


def skyband_sql(p: DataFrame, k: int) -> DataFrame:
    """The same by dominance joins with positive weights and strict ties, for products of any number.

    While more than SQL_PRODUCTS are left, all meet the STRONG of largest sum first and those outranked k times go: the
    relation is transitive, so the k that outrank a product are never missed among the rest. If that stops helping, the
    rest meet each other all the same, without a broadcast.
    """
    m = dims_of(p, "a")
    cols = ["pid", *[f"a{i}" for i in range(1, m + 1)]]
    out, strong, left = p.select(*cols), STRONG, None
    while not fits(out, SQL_PRODUCTS):
        n = out.count()
        if left is not None and n > 0.9 * left:
            return _dominated(out, out, k, False)
        best = out.orderBy(F.desc(sum((F.col(c) for c in cols[2:]), F.col("a1"))), "pid").limit(strong)
        kept = _dominated(out, best, k).select("pid")
        out, strong, left = _cut(out.join(kept, "pid", "left_semi")), 4 * strong, n
    return _dominated(out, out, k)


def _dominated(p: DataFrame, others: DataFrame, k: int, small: bool = True) -> DataFrame:
    """(pid, above) of the products that fewer than k of the others outrank, by one join."""
    m = dims_of(p, "a")
    q = others.select(F.col("pid").alias("qid"), *[F.col(f"a{i}").alias(f"b{i}") for i in range(1, m + 1)])
    ge = F.lit(True)
    ne = F.lit(False)
    for i in range(1, m + 1):
        ge, ne = ge & (F.col(f"b{i}") >= F.col(f"a{i}")), ne | (F.col(f"b{i}") != F.col(f"a{i}"))
    dealt = p.repartition(4 * p.sparkSession.sparkContext.defaultParallelism, "pid")
    above = dealt.join(F.broadcast(q) if small else q, ge & (ne | (F.col("qid") < F.col("pid"))), "left").groupBy("pid").agg(F.count("qid").alias("above"))
    return above.filter(F.col("above") < k)
