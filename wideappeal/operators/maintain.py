"""Upkeep of a probe-guided choice while products and preferences come and go."""

from __future__ import annotations

import copy

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.functions.distance import literal_dot, units
from wideappeal.model import dims_of
from wideappeal.operators import topk
from wideappeal.operators.probing import ProbeState


def affected(state: ProbeState, new: DataFrame) -> DataFrame:
    """(pid, wid, score, kth): new products that enter a stored answer. The probe log (probes rows) is broadcast; new
    products may be many. Equal scores enter only with a smaller pid than the k-th."""
    spark, m = new.sparkSession, state.m
    rows = []
    for x in state.probes:
        full = len(x["topk"]) >= state.k
        kth = x["topk"][-1] if full else (None, None)
        rows.append((x["wid"], *x["g"], kth[1], kth[0]))
    log = spark.createDataFrame(list(dict.fromkeys(rows)), "wid long, " + ", ".join(f"g{i} long" for i in range(1, m + 1)) + ", kth long, kth_pid long")
    score = sum((F.col(f"a{i}") * F.col(f"g{i}") for i in range(2, m + 1)), F.col("a1") * F.col("g1"))
    pairs = new.crossJoin(F.broadcast(log)).withColumn("score", score)
    enters = F.col("kth").isNull() | (F.col("score") > F.col("kth")) | ((F.col("score") == F.col("kth")) & (F.col("pid") < F.col("kth_pid")))
    return pairs.filter(enters).select("pid", "wid", "score", "kth")


def insert_products(state: ProbeState, new: DataFrame) -> tuple[ProbeState, bool]:
    """State after new products and whether it changed. All products of a batch are merged into each answer jointly.

    Only the best k entrants per probe are collected (k rows per probe); centroids change for entrants and evicted only.
    """
    from pyspark.sql import Window

    best = F.row_number().over(Window.partitionBy("wid").orderBy(F.desc("score"), "pid"))
    got: dict[int, list] = {}
    for x in affected(state, new).withColumn("rk", best).filter(F.col("rk") <= state.k).collect():
        got.setdefault(x["wid"], []).append((x["pid"], x["score"]))
    if not got:
        return state, False
    out = copy.deepcopy(state)
    done = set()
    for x in out.probes:
        extra = got.get(x["wid"])
        if not extra:
            continue
        before = list(x["topk"])
        x["topk"] = sorted({*map(tuple, before), *extra}, key=lambda t: (-t[1], t[0]))[: out.k]
        if x["wid"] in done:
            continue
        done.add(x["wid"])
        w = np.array(x["g"]) / sum(x["g"])
        old, now = {p for p, _ in before}, {p for p, _ in x["topk"]}
        out.add(w, now - old)
        out.add(w, old - now, -1)
    out.choose(out.r)
    return out, True


def delete_products(state: ProbeState, gone: list[int], p: DataFrame) -> tuple[ProbeState, bool]:
    """State after products went: only probes whose answer held one are asked again. p: the products left."""
    lost = set(gone)
    if not any(t[0] in lost for x in state.probes for t in x["topk"]):
        return state, False
    out = copy.deepcopy(state)
    left = p.filter(~F.col("pid").isin(list(map(int, lost))))
    done = set()
    for x in out.probes:
        if not any(t[0] in lost for t in x["topk"]):
            continue
        old = {t[0] for t in x["topk"]}
        x["topk"] = [(r["pid"], r["score"]) for r in topk.topk_one(left, x["g"], out.k).orderBy("rk").collect()]
        if x["wid"] not in done:
            done.add(x["wid"])
            w = np.array(x["g"]) / sum(x["g"])
            now = {t[0] for t in x["topk"]}
            out.add(w, now - old)
            out.add(w, old - now, -1)
    out.choose(out.r)
    return out, True


def passing_preferences(state: ProbeState, new: DataFrame, threshold: str = "full") -> DataFrame:
    """New preferences whose total distance to the choice exceeds the stored minimum: one literal dot product per row.

    threshold: 'paper' the least of all picks (early picks sum over few products, so nearly all pass), 'full' the
    least among picks against r products, 'mean' the least distance per product.
    """
    m, size = state.m, len(state.chosen)
    total = F.lit(float(size)) - literal_dot(m, "u", state.direction())
    least = state.thresholds()[threshold] * (size if threshold == "mean" else 1)
    return units(new, "g").withColumn("total", total).filter(F.round("total", 9) > round(least, 9))


def insert_preferences(state: ProbeState, new: DataFrame, p: DataFrame, threshold: str = "full", most: int = 10_000) -> tuple[ProbeState, int]:
    """State after new preferences and how many were asked. Passing rows are taken by falling distance in rounds of `most`.
    Preferences that the state has asked already are left out, so nobody counts twice."""
    m = dims_of(new, "g")
    known = new.sparkSession.createDataFrame([(x["wid"],) for x in state.probes], "wid long").distinct()
    passing = passing_preferences(state, new.join(F.broadcast(known), "wid", "left_anti"), threshold)  # as many as probes
    out, asked, last = state, 0, None
    while True:
        todo = passing if last is None else passing.filter((F.col("total") < last[0]) | ((F.col("total") == last[0]) & (F.col("wid") > last[1])))
        some = todo.orderBy(F.desc("total"), "wid").limit(most).collect()
        if not some:
            break
        if out is state:
            out = copy.deepcopy(state)
        w = p.sparkSession.createDataFrame([(x["wid"], *[x[f"g{i}"] for i in range(1, m + 1)]) for x in some], "wid long, " + ", ".join(f"g{i} long" for i in range(1, m + 1)))
        answers: dict[int, list] = {}
        for x in topk.forward_topk(p, w, out.k).collect():  # at most k * most rows
            answers.setdefault(x["wid"], []).append((x["rk"], x["pid"], x["score"]))
        for x in some:
            g = [x[f"g{i}"] for i in range(1, m + 1)]
            top = [(pid, score) for _, pid, score in sorted(answers.get(x["wid"], []))]
            out.add(np.array(g) / sum(g), [pid for pid, _ in top])
            out.probes.append({"i": len(out.probes) + 1, "wid": x["wid"], "g": g, "sum_distance": x["total"], "chosen": len(state.chosen), "topk": top})
        asked += len(some)
        last = (some[-1]["total"], some[-1]["wid"])
        if len(some) < most:
            break
    if asked:
        out.choose(out.r)
    return out, asked


def delete_preferences(state: ProbeState, gone: list[int]) -> tuple[ProbeState, bool]:
    """State after preferences went: probed ones leave the centroids, others never counted."""
    lost = set(gone)
    if not any(x["wid"] in lost for x in state.probes):
        return state, False
    out = copy.deepcopy(state)
    done = set()
    for x in out.probes:
        if x["wid"] in lost and x["wid"] not in done:
            done.add(x["wid"])
            out.add(np.array(x["g"]) / sum(x["g"]), [t[0] for t in x["topk"]], -1)
    out.probes = [x for x in out.probes if x["wid"] not in lost]
    out.choose(out.r)
    return out, True


def drift(before: DataFrame, after: DataFrame) -> DataFrame:
    """(mean_cosine, min_cosine, products): likeness of centroids before and after; a product on one side only counts 0."""
    m = dims_of(before, "s")
    x = before.select("pid", *[F.col(f"s{i}").alias(f"x{i}") for i in range(1, m + 1)])
    y = after.select("pid", *[F.col(f"s{i}").alias(f"y{i}") for i in range(1, m + 1)])
    from wideappeal.functions.distance import cosine_distance

    both = x.join(y, "pid", "full")
    c = F.coalesce(1 - cosine_distance(m, "x", "y"), F.lit(0.0))
    return both.agg(F.avg(c).alias("mean_cosine"), F.min(c).alias("min_cosine"), F.count(F.lit(1)).alias("products"))


def should_rerun(likeness: DataFrame, tau: float = 0.95) -> bool:
    """Whether the centroids have moved so far that a full run is due."""
    r = likeness.first()
    return r["mean_cosine"] is not None and r["mean_cosine"] < tau


