"""Baselines: most influential, largest cover, attribute-only diversity, random."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.functions.distance import units
from wideappeal.model import dims_of
from wideappeal.operators import dispersion, reverse
from wideappeal.operators.sampling import hash_sample, sample_key
from wideappeal.operators.topk import forward_topk
from wideappeal.plans.cut import cut


def top_influential(p: DataFrame, w: DataFrame, k: int, r: int, ties: str = "strict", pairs: DataFrame | None = None) -> DataFrame:
    """(pid, n) of the r products with the largest audiences, ties by pid. pairs: (pid, wid) of all audiences, if known."""
    return reverse.audience_size(p, w, k, None, ties, pairs=pairs).orderBy(F.desc("n"), "pid").limit(r)


def max_cover(p: DataFrame, w: DataFrame, k: int, r: int, ties: str = "strict", pairs: DataFrame | None = None) -> DataFrame:
    """(pos, pid, n_audience, gain): greedily the product that adds most customers not yet covered. pairs: as above. Each
    customer's products stand together, so the covered ones are left out without a join."""
    pairs = forward_topk(p, w, k, ties).select("pid", "wid") if pairs is None else pairs
    best_of, rows = cut(pairs.groupBy("wid").agg(F.collect_list("pid").alias("pids"))), []
    for _ in range(r):
        chosen = F.array(*[F.lit(x).cast("long") for x, _, _ in rows])
        left = best_of.filter(~F.arrays_overlap("pids", chosen)) if rows else best_of
        best = left.select(F.explode("pids").alias("pid")).groupBy("pid").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "pid").limit(1).collect()
        if not best:
            break
        rows.append((best[0]["pid"], best[0]["n"], float(best[0]["n"])))
    return dispersion.selection(p.sparkSession, rows)


def attribute_diverse(p: DataFrame, r: int, metric: str = "euclid") -> DataFrame:
    """(pos, pid, gain): farthest-sum greedy on min-max scaled attributes, blind to preferences.

    euclid accumulates distances; the seed pair is the farthest pair of the per-dimension extremes and a hash sample,
    so the search stays linear in the products.
    """
    m = dims_of(p, "a")
    lo_hi = p.agg(*[f(f"a{i}").cast("double").alias(f"{n}{i}") for i in range(1, m + 1) for n, f in (("lo", F.min), ("hi", F.max))])
    x = p.crossJoin(F.broadcast(lo_hi)).select("pid", *[F.when(F.col(f"hi{i}") > F.col(f"lo{i}"), (F.col(f"a{i}") - F.col(f"lo{i}")) / (F.col(f"hi{i}") - F.col(f"lo{i}"))).otherwise(F.lit(0.0)).alias(f"x{i}") for i in range(1, m + 1)])
    x = cut(x)
    if metric == "cosine":
        c = units(x.filter(sum((F.col(f"x{i}") for i in range(2, m + 1)), F.col("x1")) > 0), "x").withColumn("n", F.lit(0).cast("long"))
        return dispersion.greedy(c, r, sample=1000).select("pos", "pid", "gain")
    ends = None
    for i in range(1, m + 1):
        for order in (F.asc(f"x{i}"), F.desc(f"x{i}")):
            one = x.orderBy(order, "pid").limit(1)
            ends = one if ends is None else ends.unionByName(one)
    pool = cut(ends.unionByName(hash_sample(x, "pid", 200)).dropDuplicates(["pid"]))  # read twice below
    a, b = pool.select(F.col("pid").alias("p"), *[F.col(f"x{i}").alias(f"p{i}") for i in range(1, m + 1)]), pool.select(F.col("pid").alias("q"), *[F.col(f"x{i}").alias(f"q{i}") for i in range(1, m + 1)])
    gapd = F.sqrt(sum(((F.col(f"p{i}") - F.col(f"q{i}")) ** 2 for i in range(2, m + 1)), (F.col("p1") - F.col("q1")) ** 2))
    top = a.join(b, F.col("p") < F.col("q")).select("p", "q", F.round(gapd, 9).alias("d")).orderBy(F.desc("d"), "p", "q").limit(1).first()
    if top is None:
        return p.sparkSession.createDataFrame([(i + 1, r0["pid"], 0.0) for i, r0 in enumerate(p.limit(1).collect())], "pos int, pid long, gain double")
    chosen, gains = [top["p"], top["q"]], [0.0, top["d"]]
    point = {y["pid"]: [y[f"x{i}"] for i in range(1, m + 1)] for y in x.filter(F.col("pid").isin(chosen)).collect()}
    while len(chosen) < r:
        far = [F.sqrt(sum(((F.col(f"x{i}") - F.lit(point[c][i - 1])) ** 2 for i in range(2, m + 1)), (F.col("x1") - F.lit(point[c][0])) ** 2)) for c in chosen]
        best = x.filter(~F.col("pid").isin(chosen)).select("*", sum(far[1:], far[0]).alias("gain")).orderBy(F.desc(F.round("gain", 9)), "pid").limit(1).collect()
        if not best:
            break
        chosen.append(best[0]["pid"])
        gains.append(best[0]["gain"])
        point[best[0]["pid"]] = [best[0][f"x{i}"] for i in range(1, m + 1)]
    return p.sparkSession.createDataFrame([(i + 1, c, float(g)) for i, (c, g) in enumerate(zip(chosen, gains))], "pos int, pid long, gain double")


def random_pick(c: DataFrame, r: int, seed: int = 0) -> DataFrame:
    """(pid) of r candidates by hash: the floor for quality."""
    return hash_sample(c.select("pid"), "pid", r, seed).select("pid", sample_key("pid", seed).alias("h")).orderBy("h", "pid").select("pid")
