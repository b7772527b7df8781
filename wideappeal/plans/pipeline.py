"""The full pipeline: candidates by any route, then the choice, with what it cost."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.operators import centroids, dispersion, probing, sets, topk
from wideappeal.operators.sampling import default_size
from wideappeal.plans import planner
from wideappeal.plans.cut import cut


@dataclass
class Choice:
    """selection (pos, pid, n_audience, gain) and info: requested, returned, candidates, topk_calls, seconds."""

    selection: DataFrame
    info: dict = field(default_factory=dict)


def diverse_products(p: DataFrame, w: DataFrame, k: int = 10, r: int = 10, s: int | None = -1, route: str = "forward", seed: int = 0,
                     ties: str = "strict", distance="cosine", mode: str = "dot", probes: int = 100) -> Choice:
    """The r products whose audiences differ most.

    route: 'forward', 'reverse', 'influence', 'cells', 'probe', or 'auto', which takes what `planner.choose` finds cheaper
    of the forward scan and probing (info['why'] says why).

    s: size of the seed sample of candidates (-1: a hundredth, at most 2,000; None: all). distance: cosine of audience
    centroids, or a set measure ('jaccard', 'dice', 'overlap', 'ochiai', or a function of two arrays) of the audiences.
    """
    t = time.perf_counter()
    why = None
    if route == "auto":
        plan = planner.choose(planner.stats(p, w, k, ties), k, r, probes)
        route, why = plan["route"], plan["why"]
    if route == "probe":
        st = probing.probe_select(p, w, k, r, probes, s, seed, distance=distance)
        chosen = st.selection(p.sparkSession)
        return Choice(chosen, {"requested": r, "returned": len(st.chosen), "candidates": len(st.sums), "topk_calls": len(st.probes), "seconds": time.perf_counter() - t, "seed": seed, "route": route, "why": why})
    if distance != "cosine":
        pairs = topk.forward_topk(p, w, k, ties).select("pid", "wid")
        chosen = sets.greedy_sets(pairs, r, distance, None if s in (-1, None) else s, seed)
        n = pairs.select("pid").distinct().count()
    else:
        c = cut(centroids.candidates(p, w, k, ties, route))
        n = c.count()
        chosen = dispersion.greedy(c, r, default_size(n) if s == -1 else s, seed, mode)
    returned = chosen.count()
    return Choice(chosen, {"requested": r, "returned": returned, "candidates": n, "topk_calls": w.count() if route == "forward" else None, "seconds": time.perf_counter() - t, "seed": seed, "route": route, "why": why})


def candidates_sql_view(spark, p: DataFrame, w: DataFrame, k: int) -> None:
    """Temp views products, preferences, audience and centroids for SQL users."""
    p.createOrReplaceTempView("products")
    w.createOrReplaceTempView("preferences")
    pairs = topk.forward_topk(p, w, k).select("pid", "wid")
    pairs.createOrReplaceTempView("audience")
    centroids.from_pairs(pairs, w).createOrReplaceTempView("centroids")


def report(choice: Choice, products: DataFrame) -> DataFrame:
    """The choice with the attributes of its products."""
    return choice.selection.join(products, "pid").orderBy("pos").select(F.col("pos"), F.col("pid"), "n_audience", "gain", *[c for c in products.columns if c != "pid"])
