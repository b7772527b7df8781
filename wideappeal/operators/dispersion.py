"""Choosing r products of large total distance: farthest-sum greedy in several forms, and the exact optimum."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.functions.distance import dot, literal_dot
from wideappeal.model import dims_of
from wideappeal.operators.sampling import hash_sample
from wideappeal.plans.cut import cut
from wideappeal.session import ship

LOCAL_CANDIDATES = 200_000
#: Candidates whose pairs are all compared for the seeds, on the driver; vectors of a block when more of them meet in tasks.
ALL_PAIRS, PAIR_BLOCK = 20_000, 4096
SELECTION = "pos int, pid long, n_audience long, gain double"


def selection(spark: SparkSession, rows) -> DataFrame:
    """(pos, pid, n_audience, gain) of (pid, n, gain) in order of choice."""
    return spark.createDataFrame([(i + 1, int(p), int(n), float(g)) for i, (p, n, g) in enumerate(rows)], SELECTION)


def local(c: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(pid, n, unit vectors) on the driver, in order of pid; callers check the size."""
    m = dims_of(c, "u")
    rows = c.select("pid", "n", *[f"u{i}" for i in range(1, m + 1)]).toPandas().sort_values("pid")
    return rows["pid"].to_numpy(np.int64), rows["n"].to_numpy(np.int64), rows[[f"u{i}" for i in range(1, m + 1)]].to_numpy(np.float64)


def farthest_pair(sample: DataFrame, key: str = "pid", most: int = 20_000) -> tuple[int, int, float] | None:
    """(smaller id, larger id, distance) of the two most distant unit vectors; None if there are fewer than two."""
    m = dims_of(sample, "u")
    rows = sample.select(key, *[f"u{i}" for i in range(1, m + 1)]).limit(most + 1).toPandas()
    if len(rows) <= most:
        rows = rows.sort_values(key)
        if len(rows) < 2:
            return None
        ids = rows[key].to_numpy(np.int64)
        i, j, d = kernel.farthest(rows.drop(columns=key).to_numpy(np.float64), ids)
        return min(int(ids[i]), int(ids[j])), max(int(ids[i]), int(ids[j])), d
    return farthest_pair_blocks(sample, key)


def farthest_pair_blocks(c: DataFrame, key: str = "pid", rows: int = PAIR_BLOCK, most_pairs: float = 1e12) -> tuple[int, int, float] | None:
    """The same for any number of vectors: every two blocks of about `rows` vectors meet in one task, which returns its
    one best pair. Vectors in few directions are condensed first. Refuses more than most_pairs pairs."""
    m = dims_of(c, "u")
    cols = [f"u{i}" for i in range(1, m + 1)]
    spark = ship(c.sparkSession)
    few = cut(c.groupBy(*cols).agg(F.min(key).alias("id")))
    n = few.count()
    if n * (n - 1) / 2 > most_pairs:
        raise ValueError(f"{n} directions: too many pairs; choose the seeds from a sample")
    blocks = max(1, -(-n // rows))
    zero = F.lit(0).cast("long")
    own = few.withColumn("h", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("long")).withColumn("o", F.explode(F.sequence(zero, F.lit(blocks - 1).cast("long"))))
    own = own.withColumn("i", F.least("h", "o")).withColumn("j", F.greatest("h", "o")).drop("o")

    def best(pdf):
        pdf = pdf.sort_values("id")
        ids, h, u = pdf["id"].to_numpy(np.int64), pdf["h"].to_numpy(np.int64), pdf[cols].to_numpy(np.float64)
        one, two = np.flatnonzero(h == pdf["i"].iloc[0]), np.flatnonzero(h == pdf["j"].iloc[0])
        out = []
        for at in range(0, len(one), 512):
            x = one[at : at + 512]
            d = np.round(1 - u[x] @ u[two].T, 9)
            d[ids[x][:, None] == ids[two][None, :]] = -1.0
            if d.size and (top := d.max()) >= 0:
                for a, b in zip(*np.nonzero(d == top)):
                    p, q = sorted((int(ids[x[a]]), int(ids[two[b]])))
                    out.append((-float(top), p, q))
        out = sorted(out)[:1]
        return pd.DataFrame([(p, q, -d) for d, p, q in out], columns=["p", "q", "d"]).astype({"p": "int64", "q": "int64", "d": "float64"})

    top = own.groupBy("i", "j").applyInPandas(best, "p long, q long, d double").orderBy(F.desc("d"), "p", "q").first()
    if top is not None and top["d"] > 0:
        return top["p"], top["q"], top["d"]
    two = [r[key] for r in c.select(key).distinct().orderBy(key).limit(2).collect()]  # all in one direction
    return (two[0], two[1], 0.0) if len(two) == 2 else None


def farthest_pair_sql(sample: DataFrame, key: str = "pid", most: int = ALL_PAIRS) -> DataFrame:
    """(p, q, d): the same as a self-join p < q and a top-1, for samples of a checked size."""
    if sample.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} vectors: use farthest_pair_blocks")
    m = dims_of(sample, "u")
    x = sample.select(F.col(key).alias("p"), *[F.col(f"u{i}").alias(f"x{i}") for i in range(1, m + 1)])
    y = sample.select(F.col(key).alias("q"), *[F.col(f"u{i}").alias(f"y{i}") for i in range(1, m + 1)])
    d = F.round(1 - dot(m, "x", "y"), 9)
    return x.join(F.broadcast(y), F.col("p") < F.col("q")).select("p", "q", d.alias("d")).orderBy(F.desc("d"), "p", "q").limit(1)


def pairwise(c: DataFrame, ids: list[int] | None = None) -> DataFrame:
    """(p, q, d) of all pairs p < q of a small set."""
    m = dims_of(c, "u")
    few = c if ids is None else c.filter(F.col("pid").isin(list(map(int, ids))))
    x = few.select(F.col("pid").alias("p"), *[F.col(f"u{i}").alias(f"x{i}") for i in range(1, m + 1)])
    y = few.select(F.col("pid").alias("q"), *[F.col(f"u{i}").alias(f"y{i}") for i in range(1, m + 1)])
    return x.join(y, F.col("p") < F.col("q")).select("p", "q", (1 - dot(m, "x", "y")).alias("d"))


def greedy(c: DataFrame, r: int, sample: int | None = None, seed: int = 0, mode: str = "dot", where: str = "auto", distance=None) -> DataFrame:
    """(pos, pid, n_audience, gain): the farthest pair of a seed sample, then always the candidate farthest in total.

    mode: 'dot' one dot product with the sum of chosen unit vectors; 'accumulate' keeps each candidate's total and
    adds the newest member; 'plain' recomputes all distances. All agree. where: 'driver' if the candidates fit, else
    one top-1 pass over them per pick ('cluster'). Gains are compared at 9 digits, then by smaller pid.
    """
    if r < 2:
        raise ValueError("r must be at least 2")
    spark = c.sparkSession
    size = c.limit(LOCAL_CANDIDATES + 1).count()
    if where == "auto":
        where = "driver" if size <= LOCAL_CANDIDATES else "cluster"
    if where == "driver" and mode == "dot":
        pid, n, u = local(c)
        if len(pid) == 0:
            return selection(spark, [])
        seeds = None
        if sample is None and len(pid) > ALL_PAIRS:
            pair = farthest_pair_blocks(c)
            seeds = None if pair is None else (int(np.searchsorted(pid, pair[0])), int(np.searchsorted(pid, pair[1])))
        elif sample is not None and len(pid) > 2:
            pair = farthest_pair(hash_sample(c, "pid", sample, seed))
            seeds = None if pair is None else (int(np.searchsorted(pid, pair[0])), int(np.searchsorted(pid, pair[1])))
        return selection(spark, [(pid[i], n[i], g) for i, g in kernel.greedy(u, pid, r, seeds)])
    m = dims_of(c, "u")
    pair = farthest_pair(c if sample is None else hash_sample(c, "pid", sample, seed))
    cols = [f"u{i}" for i in range(1, m + 1)]
    if pair is None:
        return selection(spark, [(x["pid"], x["n"], 0.0) for x in c.select("pid", "n").limit(1).collect()])
    got = {x["pid"]: x for x in c.filter(F.col("pid").isin(pair[0], pair[1])).select("pid", "n", *cols).collect()}
    vec = lambda x: np.array([x[f"u{i}"] for i in range(1, m + 1)])
    chosen = [got[pair[0]], got[pair[1]]]
    gains = [0.0, float(1 - vec(chosen[0]) @ vec(chosen[1]))]
    work = c.select("pid", "n", *cols)
    if mode == "accumulate":
        work = work.withColumn("acc", 1 - literal_dot(m, "u", vec(chosen[0])))
    while len(chosen) < r:
        if mode == "dot":
            gain = len(chosen) - literal_dot(m, "u", sum(map(vec, chosen)))
        elif mode == "plain":
            gain = sum(((1 - literal_dot(m, "u", vec(x))) for x in chosen[1:]), 1 - literal_dot(m, "u", vec(chosen[0])))
        else:
            work = work.withColumn("acc", F.col("acc") + 1 - literal_dot(m, "u", vec(chosen[-1])))
            if len(chosen) % 6 == 0:
                work = cut(work)
            gain = F.col("acc")
        rest = work.filter(~F.col("pid").isin([x["pid"] for x in chosen]))
        best = rest.select("pid", "n", *cols, gain.alias("gain")).orderBy(F.desc(F.round("gain", 9)), "pid").limit(1).collect()
        if not best:
            break
        chosen.append(best[0])
        gains.append(best[0]["gain"])
    return selection(spark, [(x["pid"], x["n"], g) for x, g in zip(chosen, gains)])


def exact(c: DataFrame, r: int, max_subsets: int = 100_000_000, most: int = 400) -> DataFrame:
    """(pos, pid, n_audience, gain, value): the optimum over all r-subsets of the candidates, best mean distance, then smallest ids.

    Combination numbers are ranges of spark.range; a task unranks the first of its range, walks on in lexicographic
    order on blocks, and keeps its best: one row per task reaches the driver. Refuses more than max_subsets.
    """
    spark = ship(c.sparkSession)
    size = c.limit(most + 1).count()
    if size > most or math.comb(size, r) > max_subsets:
        raise ValueError(f"{size} candidates, r={r}: too many subsets for the exact optimum")
    pid, n, u = local(c)
    total = math.comb(size, r)
    if size < r or r < 2:
        raise ValueError("fewer candidates than r, or r < 2")
    d = np.round(1 - u @ u.T, 12)
    shared = spark.sparkContext.broadcast((pid, d))

    def unrank(number: int, size: int, r: int) -> list[int]:
        out, x = [], 0
        for left in range(r, 0, -1):
            while (c_ := math.comb(size - x - 1, left - 1)) <= number:
                number -= c_
                x += 1
            out.append(x)
            x += 1
        return out

    def run(batches):
        ids, dist = shared.value
        size = len(ids)
        best, at = -1.0, None
        for b in batches:
            for lo, hi in zip(b["lo"].tolist(), b["hi"].tolist()):
                combo, done = unrank(lo, size, r), lo
                while done < hi:
                    # all last members for a fixed head, at once
                    head, first = combo[:-1], combo[-1]
                    take = min(hi - done, size - first)
                    base = sum(dist[i, j] for x, i in enumerate(head) for j in head[x + 1 :])
                    value = np.round(base + dist[head][:, first : first + take].sum(0), 9)
                    i = int(value.argmax())
                    if value[i] > best or value[i] == best and [*head, first + i] < at:  # ranges come in any order
                        best, at = float(value[i]), [*head, first + i]
                    done += take
                    if done >= hi:
                        break
                    x = r - 2
                    while x >= 0 and combo[x] == size - r + x:
                        x -= 1
                    combo[x] += 1
                    for y in range(x + 1, r):
                        combo[y] = combo[y - 1] + 1
        if at is not None:
            yield pd.DataFrame({"value": [best], "ids": [[int(ids[i]) for i in at]]})

    tasks = min(total, 64)
    edges = spark.createDataFrame([(i * total // tasks, (i + 1) * total // tasks) for i in range(tasks)], "lo long, hi long")
    top = edges.repartition(min(tasks, max(1, spark.sparkContext.defaultParallelism))).mapInPandas(run, "value double, ids array<long>").orderBy(F.desc("value"), "ids").limit(1).first()
    rows, at = [], {p: i for i, p in enumerate(pid.tolist())}
    for x, p in enumerate(top["ids"]):
        rows.append((p, n[at[p]], sum(float(d[at[p], at[q]]) for q in top["ids"][:x])))
    return selection(spark, rows).withColumn("value", F.lit(2 * top["value"] / (r * (r - 1))))
