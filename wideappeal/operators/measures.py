"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections import OrderedDict
from statistics import mean, pstdev

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.model import dims_of
from wideappeal.operators import centroids, dispersion, prune, reverse, topk
from wideappeal.operators.sets import set_distances
from wideappeal.operators.topk import BlockIndex, forward_topk


def diversity(c: DataFrame, ids: list[int], pairs: DataFrame | None = None, measure: str = "cosine") -> float:
    """Mean distance of unordered pairs of the chosen products. cosine: from the sum of unit vectors, no pairs needed."""
    r = len(ids)
    if r < 2:
        raise ValueError("diversity needs two products")
    if measure != "cosine":
        near = set_distances(pairs.filter(F.col("pid").isin(list(map(int, ids)))), measure).agg(F.sum(1 - F.col("d")).alias("s")).first()["s"] or 0.0
        return 1 - near * 2 / (r * (r - 1))
    m = dims_of(c, "u")
    x = c.filter(F.col("pid").isin(list(map(int, ids)))).agg(F.count(F.lit(1)).alias("n"), *[F.sum(f"u{i}").alias(f"u{i}") for i in range(1, m + 1)]).first()
    if x["n"] != r:
        raise ValueError(f"{r - x['n']} of the products have no audience")
    return (r * r - sum(x[f"u{i}"] ** 2 for i in range(1, m + 1))) / (r * (r - 1))


def diversity_pairs(c: DataFrame, ids: list[int]) -> DataFrame:
    """(diversity, dispersion_sum) by the pair join."""
    return dispersion.pairwise(c, ids).agg(F.avg("d").alias("diversity"), F.sum("d").alias("dispersion_sum"))


def dispersion_sum(c: DataFrame, ids: list[int]) -> float:
    r = len(ids)
    return diversity(c, ids) * r * (r - 1) / 2


def true_centroids(ids: list[int], p: DataFrame, w: DataFrame, k: int, ties: str = "strict") -> DataFrame:
    """Centroids of a few products over ALL preferences."""
    some = prune.skyband(p, k, ties, prune.weights_positive(w))
    pairs = forward_topk(some, w, k, ties).filter(F.col("pid").isin(list(map(int, ids))))
    return centroids.from_pairs(pairs, w)


def true_diversity(ids: list[int], p: DataFrame, w: DataFrame, k: int, ties: str = "strict") -> float:
    """Diversity of the products judged with all preferences, not only with the probes that found them."""
    return diversity(true_centroids(ids, p, w, k, ties), ids)


def gap(best: float, got: float) -> float:
    """Relative loss against a better value."""
    return 0.0 if best == 0 else (best - got) / best


def upper_bound(w: DataFrame, most: int = 20_000) -> float:
    """No two products are further apart than the two most distant weight vectors. Found exactly among vectors on the
    outside: for each cell of directions the pair can only lie in cells whose bounds are not dominated; small sets directly."""
    from wideappeal.functions.distance import units

    u = units(w, "g").select("wid", *[f"u{i}" for i in range(1, dims_of(w, "g") + 1)])
    top = dispersion.farthest_pair(_outer(u, most), "wid", most)
    return 0.0 if top is None else top[2]


def _outer(u: DataFrame, most: int) -> DataFrame:
    """Unit vectors that may end a farthest pair: those at least as far from some other vector as a first good pair.

    With x any vector, the farthest pair (y, z) satisfies angle(y, z) <= angle(x, y) + angle(x, z); vectors whose angle
    to x plus the largest angle to x stays below the best angle found are no ends.
    """
    if u.limit(most + 1).count() <= most:
        return u
    m = dims_of(u, "u")
    from wideappeal.functions.distance import literal_dot

    first = u.orderBy("wid").limit(1).first()
    far = lambda x: u.withColumn("d", literal_dot(m, "u", [x[f"u{i}"] for i in range(1, m + 1)]))
    a = far(first).orderBy("d", "wid").limit(1).first()
    b = far(a).orderBy("d", "wid").limit(1).first()
    best = float(np.arccos(np.clip(b["d"], -1, 1)))
    centre = u.agg(*[F.avg(f"u{i}").alias(f"u{i}") for i in range(1, m + 1)]).first()
    length = sum(centre[f"u{i}"] ** 2 for i in range(1, m + 1)) ** 0.5
    c = {f"u{i}": centre[f"u{i}"] / length for i in range(1, m + 1)}
    angled = far(c).withColumn("angle", F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), F.col("d")))))
    widest = angled.agg(F.max("angle").alias("a")).first()["a"]
    return angled.filter(F.col("angle") + widest >= best - 1e-9).drop("d", "angle")


def coverage(pairs: DataFrame, ids: list[int]) -> DataFrame:
    """(customers) with at least one chosen product among their best."""
    return pairs.filter(F.col("pid").isin(list(map(int, ids)))).agg(F.count_distinct("wid").alias("customers"))


def block_io(index: BlockIndex, queries: list, k: int, mode: str = "logical", buffer: int = 100) -> list[int]:
    """Blocks read for each query: all visits ('logical'), or those a least-recently-used buffer of blocks misses ('lru')."""
    held: OrderedDict[int, None] = OrderedDict()
    out = []
    for g in queries:
        _, read = index.top(g, k)
        if mode == "logical":
            out.append(len(read))
            continue
        miss = 0
        for b in read:
            if b in held:
                held.move_to_end(b)
            else:
                miss += 1
                held[b] = None
                if len(held) > buffer:
                    held.popitem(last=False)
        out.append(miss)
    return out


def block_io_all(p: DataFrame, w: DataFrame, k: int, corners: np.ndarray, buffer: int = 100) -> dict[str, tuple[int, int]]:
    """{'logical' or 'lru': (blocks read in all, by the query that reads most)} of the queries of all preferences by id.
    Tasks follow the reads and the buffer over parts of the sequence; the driver puts together what parts leave open."""
    parts = sorted(topk.buffer_reads(p, w, k, corners, buffer).collect(), key=lambda x: x["wid"])
    lru = kernel.buffered([(x["missed"], x["most_missed"], x["sure"], x["queries"], x["blocks"], x["held"]) for x in parts], buffer)
    return {"logical": (sum(x["reads"] for x in parts), max((x["most_reads"] for x in parts), default=0)), "lru": lru}


def topk_calls(route: str, p: DataFrame, w: DataFrame, k: int, probes: int | None = None) -> int:
    """Top-k evaluations of a route: one per preference (forward), per probe, or counted (per-product scans)."""
    if route == "forward":
        return w.count()
    if route == "probe":
        return int(probes)
    if route == "reverse":
        return reverse.topk_calls(p, w, k).agg(F.sum("calls")).first()[0] or 0
    if route == "influence":
        return centroids.by_influence_scan(p, w, k)[1]["queries"] * w.count()
    raise ValueError(route)


def candidate_counts(p: DataFrame, c: DataFrame) -> DataFrame:
    """(products, candidates, empty_audiences)."""
    return p.agg(F.count(F.lit(1)).alias("products")).crossJoin(c.agg(F.count(F.lit(1)).alias("candidates"))).withColumn("empty_audiences", F.col("products") - F.col("candidates"))


def timed(fn, seeds=range(10)) -> dict:
    """Mean and spread of seconds and of the value fn(seed) returns, over repeated runs with other seeds."""
    seconds, values = [], []
    for s in seeds:
        t = time.perf_counter()
        values.append(fn(s))
        seconds.append(time.perf_counter() - t)
    numbers = [v for v in values if isinstance(v, (int, float))]
    return {"seconds": mean(seconds), "seconds_sd": pstdev(seconds), "value": mean(numbers) if numbers else None, "value_sd": pstdev(numbers) if numbers else None, "runs": len(seconds)}


def greedy_local(u: np.ndarray, ids: np.ndarray, r: int) -> float:
    """Diversity of the local greedy choice, for sweeps."""
    picks = [i for i, _ in kernel.greedy(u, ids, r)]
    s = u[picks].sum(0)
    return float((len(picks) ** 2 - s @ s) / (len(picks) * (len(picks) - 1)))


def with_observation(df: DataFrame, name: str, **metrics: Column):
    """df and an Observation of metrics, filled by whatever action runs next (no extra pass)."""
    from pyspark.sql import Observation

    seen = Observation(name)
    return df.observe(seen, *[c.alias(k) for k, c in metrics.items()]), seen


def metrics_frame(spark: SparkSession, rows: list[dict]) -> DataFrame:
    """Experiment rows: experiment, cell (map), seed, seconds, topk_calls, blocks_logical, blocks_lru, diversity, gap."""
    schema = "experiment string, cell map<string,string>, seed int, seconds double, topk_calls long, blocks_logical long, blocks_lru long, diversity double, gap double"
    names = [x.split(" ")[0] for x in schema.replace("map<string,string>", "map").split(", ")]
    return spark.createDataFrame([tuple(r.get(n) for n in names) for r in rows], schema)
