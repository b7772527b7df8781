"""Set measures of audiences instead of centroids: Jaccard, Dice, overlap, set cosine, a user's function, and a sketch."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.functions.distance import SET_DISTANCES
from wideappeal.operators.dispersion import selection
from wideappeal.operators.sampling import hash_sample
from wideappeal.plans.cut import cut
from wideappeal.session import ship


def sizes(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("pid").agg(F.count(F.lit(1)).alias("n"))


def intersections(pairs: DataFrame) -> DataFrame:
    """(p, q, i) for p < q with common customers: a self-join on wid, where each wid has at most k products."""
    x, y = pairs.select(F.col("pid").alias("p"), "wid"), pairs.select(F.col("pid").alias("q"), "wid")
    return x.join(y, "wid").filter("p < q").groupBy("p", "q").agg(F.count(F.lit(1)).alias("i"))


def set_distances(pairs: DataFrame, measure="jaccard") -> DataFrame:
    """(p, q, d) of pairs with common customers; all other pairs are at distance 1 (for the named measures).

    A callable measure gets two arrays of wids and runs in a pandas UDF on such pairs.
    """
    common = intersections(pairs)
    n = sizes(pairs)
    if callable(measure):
        ship(pairs.sparkSession)
        sets = pairs.groupBy("pid").agg(F.sort_array(F.collect_set("wid")).alias("s"))

        @F.pandas_udf("double")
        def apply(a: pd.Series, b: pd.Series) -> pd.Series:
            return pd.Series([float(measure(x, y)) for x, y in zip(a, b)], dtype="float64")

        both = common.join(sets.select(F.col("pid").alias("p"), F.col("s").alias("sp")), "p").join(sets.select(F.col("pid").alias("q"), F.col("s").alias("sq")), "q")
        return both.select("p", "q", apply("sp", "sq").alias("d"))
    both = common.join(n.select(F.col("pid").alias("p"), F.col("n").alias("np")), "p").join(n.select(F.col("pid").alias("q"), F.col("n").alias("nq")), "q")
    return both.select("p", "q", SET_DISTANCES[measure](F.col("i").cast("double"), F.col("np").cast("double"), F.col("nq").cast("double")).alias("d"))


def sketch(pairs: DataFrame, hashes: int = 64, seed: int = 0) -> DataFrame:
    """(pid, n, sketch): minima of `hashes` hash functions of the wids, for audiences too large to join."""
    mins = F.array(*[F.min(F.xxhash64("wid", F.lit(seed * 1000 + i))) for i in range(hashes)])
    return pairs.groupBy("pid").agg(F.count(F.lit(1)).alias("n"), mins.alias("sketch"))


def sketch_distance(a: str = "sketch_a", b: str = "sketch_b"):
    """Estimated Jaccard distance of two sketch columns."""
    same = F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x == y, 1).otherwise(0)), F.lit(0), lambda s, v: s + v)
    return 1 - same / F.size(a)


def greedy_sets(pairs: DataFrame, r: int, measure="jaccard", sample: int | None = None, seed: int = 0, disjoint: float = 1.0) -> DataFrame:
    """(pos, pid, n_audience, gain) of the farthest-sum greedy under a set measure.

    Each candidate's total grows by its distance to the newest member, which needs that member's customers only: one
    equi-join with the pairs per pick. Disjoint audiences are at distance 1, the largest, so the first pair is mostly a
    tie: ids decide. A user's function is called for audiences with common customers; disjoint ones are at `disjoint`,
    which must be the largest distance it gives.
    """
    spark = pairs.sparkSession
    pairs = cut(pairs.select("pid", "wid").distinct())
    n = cut(sizes(pairs))
    some = hash_sample(n, "pid", sample, seed).select("pid")
    few = pairs.join(some, "pid", "left_semi")
    if some.limit(2).count() < 2:
        return selection(spark, [(x["pid"], x["n"], 0.0) for x in n.orderBy("pid").limit(1).collect()])
    near = cut(set_distances(few, measure))
    pair = _first_far(near, some)
    if pair is None:
        top = near.orderBy(F.desc(F.round("d", 9)), "p", "q").limit(1).first()
        pair = (top["p"], top["q"])
    chosen, gains = list(pair), [0.0, None]
    acc = n.withColumn("acc", F.lit(0.0))
    for step in range(r):
        newest = chosen[step] if step < len(chosen) else None
        if newest is None:
            break
        acc = _add(acc, pairs, n, newest, measure, disjoint)
        if step % 4 == 3:
            acc = cut(acc)
        if step == 0:
            x = acc.filter(F.col("pid") == chosen[1]).first()
            gains[1] = x["acc"]
            continue
        if len(chosen) >= r:
            break
        best = acc.filter(~F.col("pid").isin(chosen)).orderBy(F.desc(F.round("acc", 9)), "pid").limit(1).collect()
        if not best:
            break
        chosen.append(best[0]["pid"])
        gains.append(best[0]["acc"])
    count = {x["pid"]: x["n"] for x in n.filter(F.col("pid").isin(chosen)).collect()}
    return selection(spark, [(p, count[p], g) for p, g in zip(chosen, gains)][:r])


def _first_far(near: DataFrame, some: DataFrame, batch: int = 1000):
    """The smallest pair without common customers, or None: the first id with fewer near partners than ids follow it.
    Ids are looked at in order, a batch at a time; mostly the very first one settles it."""
    follow, last = some.count(), None
    while True:
        ids = [x["pid"] for x in (some if last is None else some.filter(F.col("pid") > last)).orderBy("pid").limit(batch).collect()]
        if not ids:
            return None
        few = {x["p"]: x["c"] for x in near.filter(F.col("p").between(ids[0], ids[-1])).groupBy("p").agg(F.count(F.lit(1)).alias("c")).collect()}
        for p in ids:
            follow -= 1
            if few.get(p, 0) < follow:
                close = near.filter(F.col("p") == p).select(F.col("q").alias("pid"))
                return p, some.filter(F.col("pid") > p).join(close, "pid", "left_anti").orderBy("pid").first()["pid"]
        last = ids[-1]


def _add(acc: DataFrame, pairs: DataFrame, n: DataFrame, newest: int, measure, disjoint: float = 1.0) -> DataFrame:
    mine = pairs.filter(F.col("pid") == newest).select("wid")
    if callable(measure):
        own = sorted(x["wid"] for x in mine.collect())  # one audience

        @F.pandas_udf("double")
        def apply(a: pd.Series) -> pd.Series:
            return pd.Series([float(measure(x, own)) for x in a], dtype="float64")

        met = pairs.join(pairs.join(mine, "wid", "left_semi").select("pid").distinct(), "pid", "left_semi")
        d = met.groupBy(F.col("pid").alias("other")).agg(F.sort_array(F.collect_set("wid")).alias("s")).select("other", apply("s").alias("d"))
    else:
        size = n.filter(F.col("pid") == newest).select(F.col("n").alias("nn"))
        i = pairs.join(mine, "wid").groupBy(F.col("pid").alias("other")).agg(F.count(F.lit(1)).alias("i"))
        i = i.join(n.withColumnRenamed("pid", "other"), "other").crossJoin(F.broadcast(size))
        d = i.select("other", SET_DISTANCES[measure](F.col("i").cast("double"), F.col("n").cast("double"), F.col("nn").cast("double")).alias("d"))
    return acc.join(d, acc["pid"] == d["other"], "left").select("pid", "n", (F.col("acc") + F.coalesce("d", F.lit(float(disjoint)))).alias("acc"))
