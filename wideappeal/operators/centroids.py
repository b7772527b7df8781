"""Audience centroids: mean weight vectors (pid, n, s1..sm sums, c1..cm means, u1..um unit). Sums merge across runs."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.functions.distance import norm
from wideappeal.model import dims_of, mult, weights
from wideappeal.operators import prune, reverse, topk
from wideappeal.plans.cut import cut
from wideappeal.session import ship


def _sums(m: int) -> str:
    return "pid long, n long, " + ", ".join(f"s{i} double" for i in range(1, m + 1))


def finish(sums: DataFrame) -> DataFrame:
    """Means and unit vectors from merged sums; products without customers go."""
    m = dims_of(sums, "s")
    agg = sums.groupBy("pid").agg(F.sum("n").cast("long").alias("n"), *[F.sum(f"s{i}").alias(f"s{i}") for i in range(1, m + 1)]).filter("n > 0")
    length = norm([F.col(f"s{i}") for i in range(1, m + 1)])
    return agg.select("*", *[(F.col(f"s{i}") / F.col("n")).alias(f"c{i}") for i in range(1, m + 1)], *[(F.col(f"s{i}") / length).alias(f"u{i}") for i in range(1, m + 1)])


def from_pairs(pairs: DataFrame, w: DataFrame) -> DataFrame:
    """Centroids from (pid, wid) pairs: one join on wid, partial and final aggregation on pid. Spark would judge cut tables by
    the file they come from, and broadcast either side of any size through the driver; so both are sorted."""
    m = dims_of(w, "g")
    rows = w.select("wid", mult(w).alias("mult"), *weights(w)).hint("merge")
    joined = pairs.select("pid", "wid").join(rows, "wid")
    return finish(joined.select("pid", F.col("mult").alias("n"), *[(F.col(f"w{i}") * F.col("mult")).alias(f"s{i}") for i in range(1, m + 1)]))


def merge(one: DataFrame, delta: DataFrame) -> DataFrame:
    """Centroids after adding (or, with negative n, taking away) sums."""
    m = dims_of(one, "s")
    cols = ["pid", "n", *[f"s{i}" for i in range(1, m + 1)]]
    return finish(one.select(*cols).unionByName(delta.select(*cols)))


def by_forward_scan(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", strategy: str = "auto") -> DataFrame:
    """One answer per preference, dropped as soon as it is added to the running sums. The fused form sends at most one
    row per product and task over the network instead of k per preference."""
    if strategy == "auto":
        strategy = "fused" if topk.fits(p) else "blocks"
    if strategy != "fused":
        return from_pairs(topk.forward_topk(p, w, k, ties, strategy), w)
    ship(w.sparkSession)
    m = dims_of(p, "a")
    pid, a = topk.collect_products(p)
    shared = w.sparkSession.sparkContext.broadcast((pid, a))

    def run(batches):
        ids, x = shared.value
        tops = kernel.Tops(x, k, ties)
        n, s = np.zeros(len(ids), np.int64), np.zeros((len(ids), m))
        for b in kernel.gathered(batches, ["mult", *[f"g{i}" for i in range(1, m + 1)]]):
            c, g = b[:, 0], b[:, 1:].astype(np.float64)
            if not len(ids):
                continue
            kernel.exact_or_raise(g.max(initial=0), x.max(initial=0), m)
            unit = g / g.sum(1, keepdims=True)
            for row, col, _, _ in topk._together(tops.parts(g)):
                n += np.bincount(col, c[row], len(ids)).astype(np.int64)
                for i in range(m):
                    s[:, i] += np.bincount(col, unit[row, i] * c[row], len(ids))
        hit = np.flatnonzero(n)
        yield pd.DataFrame({"pid": ids[hit], "n": n[hit], **{f"s{i + 1}": s[hit, i] for i in range(m)}})

    rows = topk.spread(w.select("wid", mult(w).cast("long").alias("mult"), *[f"g{i}" for i in range(1, m + 1)])).drop("wid")
    return finish(rows.mapInPandas(run, _sums(m)))


def by_reverse_counted(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", strategy: str = "scan", pids: list[int] | None = None) -> tuple[DataFrame, int]:
    """(centroids, top-k evaluations carried out) of one reverse query per product."""
    rows = cut(reverse._by_product(p, w, k, pids, ties, strategy))
    calls = rows.filter("wid IS NULL").agg(F.coalesce(F.sum("calls"), F.lit(0)).alias("c")).first()["c"]
    return from_pairs(rows.filter("wid IS NOT NULL").select("pid", "wid"), w), int(calls)


def by_reverse_scan(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", strategy: str = "scan", pids: list[int] | None = None) -> DataFrame:
    """One reverse query per product; 'scan' and 'buffer' share nothing between products, 'cells' tests open cells only."""
    if strategy == "cells" and not topk.fits(reverse.survivors(p, w, k + 1, ties)):
        return by_forward_scan(p, w, k, ties)  # too many products for bounds in every task
    if strategy != "cells":
        return from_pairs(reverse.audiences(p, w, k, pids, ties, strategy), w)
    m = dims_of(p, "a")
    rows = cut(reverse.classify(p, reverse.cells(w), k, ties, pids))
    sums = [f"s{i}" for i in range(1, m + 1)]
    sure = rows.filter("verdict = 'accept'").select("pid", F.col("mult").alias("n"), *sums)
    placed = w.withColumn("cell", reverse.cell_of(w))
    opened = rows.filter("verdict = 'open'").select("pid", "cell")
    some = placed.join(opened.select("cell").distinct(), "cell", "left_semi")
    tested = topk.forward_topk(p, some.drop("cell"), k, ties).select("pid", "wid").join(some.select("wid", "cell"), "wid").join(opened, ["pid", "cell"])
    vec = w.select("wid", mult(w).alias("mult"), *weights(w))
    more = tested.select("pid", "wid").join(vec, "wid").select("pid", F.col("mult").cast("long").alias("n"), *[(F.col(f"w{i}") * F.col("mult")).alias(f"s{i}") for i in range(1, m + 1)])
    return finish(sure.unionByName(more))


def by_influence_scan(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", limit: int | None = None, batch: int = 256) -> tuple[DataFrame, dict]:
    """(centroids with pid, n, ..., info): reverse queries in falling order of an upper bound of the audience size.

    Products of bound 0 are never queried. With a limit, stops once that many products are at least as large as every
    bound still open. info: queries, calls (top-k evaluations carried out), skipped, rounds, order (pids by size, at most `limit`).
    """
    if not topk.fits(reverse.survivors(p, w, k + 1, ties)):  # too many products for bounds in every task: exact sizes
        c = cut(by_forward_scan(p, w, k, ties))
        order = [r["pid"] for r in c.orderBy(F.desc("n"), "pid").select("pid").limit(limit or topk.LOCAL_PRODUCTS).collect()]
        return (c if limit is None else c.filter(F.col("pid").isin(order))), {"queries": 0, "skipped": p.count(), "rounds": 0, "order": order, "calls": w.count()}
    rows = cut(reverse.classify(p, reverse.cells(w), k, ties))
    bounds = cut(rows.groupBy("pid").agg(F.sum("mult").alias("bound")))
    total, possible = p.count(), bounds.count()
    done, found, last, rounds, queried, calls = None, [], None, 0, 0, 0
    while queried < possible:
        todo = bounds if last is None else bounds.filter((F.col("bound") < last[0]) | ((F.col("bound") == last[0]) & (F.col("pid") > last[1])))
        some = todo.orderBy(F.desc("bound"), "pid").limit(batch).collect()
        if not some or limit is not None and sum(n >= some[0]["bound"] for n, _ in found) >= limit:
            break
        got, spent = by_reverse_counted(p, w, k, ties, "scan", [r["pid"] for r in some])
        got, calls = cut(got), calls + spent
        done = got if done is None else done.unionByName(got)
        found += [(r["n"], r["pid"]) for r in got.select("pid", "n").collect()]
        last, rounds, queried = (some[-1]["bound"], some[-1]["pid"]), rounds + 1, queried + len(some)
    found.sort(key=lambda x: (-x[0], x[1]))
    if done is None:
        done = by_forward_scan(p.limit(0), w, k, ties)
    if limit is not None:
        keep = [pid for _, pid in found[:limit]]
        done = done.filter(F.col("pid").isin(keep))
    return done, {"queries": queried, "skipped": total - queried, "rounds": rounds, "calls": calls, "order": [pid for _, pid in found[: limit or len(found)]]}


def candidates(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", route: str = "forward", pruned: bool = True) -> DataFrame:
    """The candidate set by any route; all agree. Forward prunes to the k-skyband first."""
    if route == "forward":
        if pruned:
            p = prune.wanted(p, w, k, ties)
        return by_forward_scan(p, w, k, ties)
    if route == "reverse":
        return by_reverse_scan(p, w, k, ties)
    if route == "cells":
        return by_reverse_scan(p, w, k, ties, "cells")
    if route == "influence":
        return by_influence_scan(p, w, k, ties)[0]
    raise ValueError(route)
