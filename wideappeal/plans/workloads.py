"""The experiments on the given tables: small grids of methods and parameters, one row per cell."""

from __future__ import annotations

import time
from itertools import product as cross

import numpy as np
from pyspark.sql import functions as F

from wideappeal.operators import baselines, centroids, dispersion, measures, probing, prune, reverse, topk
from wideappeal.plans import oracle as o
from wideappeal.plans.cut import cut
from wideappeal.plans.registry import P, W
from wideappeal.sources import generate

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def _cell(**x) -> dict[str, str]:
    return {k: str(v) for k, v in x.items()}


def sweep(df, *sizes):
    """The given sizes below that of df, then df's own: the last cell is the whole table."""
    n = df.count()
    return [*[x for x in sizes if x < n], n]


def firsts(df, key, sizes):
    """(size, the first rows by key) of rising sizes, the last that of df, whose rows need no order; smaller ones come from each other."""
    some = cut(df.orderBy(key).limit(sizes[-2])) if len(sizes) > 1 else None
    return [*[(n, some.orderBy(key).limit(n)) for n in sizes[:-1]], (sizes[-1], df)]


def full(p, w, k, r, s=None, seed=0, picks=False):
    """(diversity, seconds, candidates) of the full route."""
    t = time.perf_counter()
    c = cut(centroids.candidates(p, w, k))
    ids = [x["pid"] for x in dispersion.greedy(c, r, s, seed).collect()]
    sec = time.perf_counter() - t
    return (measures.diversity(c, ids), sec, c, ids) if picks else (measures.diversity(c, ids), sec, c)


def probe(p, w, k, r, probes, s=-1, seed=0, c=None):
    """(true diversity, seconds) of the probe route; c: centroids over all preferences, if known."""
    t = time.perf_counter()
    st = probing.probe_select(p, w, k, r, probes, s, seed)
    sec = time.perf_counter() - t
    value = measures.true_diversity(st.chosen, p, w, k) if c is None else measures.diversity(c, st.chosen)
    return value, sec


def quality(spark, cells):
    """Optimum, full and probe for cells (name, p, w, k, r, probes)."""
    rows = []
    for cell, p, w, k, r, probes in cells:
        p, w = cut(p), cut(w)
        best_value = None
        value, sec, c = full(p, w, k, r)
        rows.append({"experiment": "full", "cell": cell, "seed": 0, "seconds": sec, "topk_calls": w.count(), "diversity": value})
        t = time.perf_counter()
        try:
            best_value = dispersion.exact(c, r, 5_000_000).first()["value"]
            rows.append({"experiment": "optimum", "cell": cell, "seed": 0, "seconds": time.perf_counter() - t, "diversity": best_value, "gap": 0.0})
            rows[-2]["gap"] = measures.gap(best_value, value)
        except ValueError:
            pass
        got, sec = probe(p, w, k, r, min(probes, w.count()), c=c)
        rows.append({"experiment": "probe", "cell": cell, "seed": 0, "seconds": sec, "topk_calls": probes, "diversity": got, "gap": None if best_value is None else measures.gap(best_value, got)})
    return measures.metrics_frame(spark, rows)


def workload(fn):
    QUERIES[fn.__name__] = fn
    return fn


@workload
def x0_market(spark, d):
    """The smallest setting, on all customers and products: audiences of best products, and the two most different."""
    c = centroids.candidates(P(spark, d), W(spark, d), 1)
    got = dispersion.greedy(c, 2)
    return got.select(F.col("pos").cast("long").alias("pos"), "pid", "n_audience", F.round("gain", 6).alias("gain"))


ORACLES["x0_market"] = f"WITH {o.base()},\n{o.top(1)},\n{o.cent()},\n{o.greedy(2)}\n{o.selection(2)}"


@workload
def x0b_probing_trace(spark, d):
    """The best three of the first four customers: candidates after each answer, and how many of them back the product
    that the first lists second."""
    first = cut(W(spark, d).orderBy("wid").limit(4))
    g = {x["wid"]: [x["g1"], x["g2"], x["g3"]] for x in first.collect()}
    answers: dict[int, list[int]] = {}
    for x in topk.forward_topk(P(spark, d), first, 3).orderBy("wid", "rk").collect():
        answers.setdefault(x["wid"], []).append(x["pid"])
    state, rows = probing.ProbeState(3, 3, 2, {}), []
    second = next(iter(answers.values()))[1]
    for i, (wid, answer) in enumerate(answers.items(), 1):
        state.add(np.array(g[wid], np.float64) / sum(g[wid]), answer)
        rows.append((i, len(state.sums), state.sums.get(second, (0, []))[0]))
    return spark.createDataFrame(rows, "probes long, candidates long, behind_product_2 long")


ORACLES["x0b_probing_trace"] = f"""WITH {o.base()}, q AS (SELECT *, row_number() OVER (ORDER BY wid) AS i FROM w ORDER BY wid LIMIT 4),
t AS MATERIALIZED (SELECT i, pid, rk FROM (SELECT i, pid, row_number() OVER (PARTITION BY i ORDER BY score DESC, pid) AS rk FROM (SELECT q.i, p.pid, {o.score(3, 'p', 'q')} AS score FROM q CROSS JOIN p)) WHERE rk <= 3)
SELECT x.i::BIGINT AS probes, count(DISTINCT t.pid)::BIGINT AS candidates, (count(*) FILTER (t.pid = (SELECT pid FROM t WHERE i = 1 AND rk = 2)))::BIGINT AS behind_product_2 FROM q x JOIN t ON t.i <= x.i GROUP BY x.i"""


@workload
def x1_quality(spark, d):
    return quality(spark, [(_cell(n=n), P(spark, d).filter(F.col("pid") < n), W(spark, d), 10, 3, 100) for n in (500, 1000, 2000)])


@workload
def x2_prefs(spark, d):
    return quality(spark, [(_cell(q=q), P(spark, d), W(spark, d).filter(F.col("wid") <= q), 10, 3, 100) for q in (500, 1000, 1500)])


@workload
def x3_r(spark, d):
    return quality(spark, [(_cell(r=r), P(spark, d), W(spark, d), 10, r, 100) for r in (3, 4, 5)])


@workload
def x4_k(spark, d):
    return quality(spark, [(_cell(k=k), P(spark, d), W(spark, d), k, 3, 100) for k in (10, 20)])


@workload
def x5_optimum_time(spark, d):
    """The optimum beside greedy on the same candidates: seconds and gap."""
    c = cut(centroids.candidates(P(spark, d, "SUP"), W(spark, d), 5))
    pid, _, u = dispersion.local(c)
    rows = []
    for r in (3, 4):
        t = time.perf_counter()
        best = dispersion.exact(c, r).first()["value"]
        t_best = time.perf_counter() - t
        t = time.perf_counter()
        g = measures.greedy_local(u, pid, r)
        rows += [{"experiment": "optimum", "cell": _cell(r=r), "seconds": t_best, "diversity": best, "gap": 0.0}, {"experiment": "greedy", "cell": _cell(r=r), "seconds": time.perf_counter() - t, "diversity": g, "gap": measures.gap(best, g)}]
    return measures.metrics_frame(spark, rows)


def _routes(spark, cells):
    """Seconds and top-k evaluations of the four routes; those of the reverse routes are counted where they are carried out."""
    rows = []
    for cell, p, w, k, r in cells:
        p, w = cut(p), cut(w)
        q = w.count()
        for route in ("forward", "reverse", "influence"):
            t = time.perf_counter()
            if route == "influence":
                c, info = centroids.by_influence_scan(p, w, k)
                calls = info["calls"]
            elif route == "reverse":
                c, calls = centroids.by_reverse_counted(p, w, k)
            else:
                c, calls = centroids.candidates(p, w, k), q
            c = cut(c)
            ids = [x["pid"] for x in dispersion.greedy(c, r).collect()]
            rows.append({"experiment": route, "cell": cell, "seconds": time.perf_counter() - t, "topk_calls": calls, "diversity": measures.diversity(c, ids)})
        got, sec = probe(p, w, k, r, min(100, q), c=c)
        rows.append({"experiment": "probe", "cell": cell, "seconds": sec, "topk_calls": min(100, q), "diversity": got})
    return measures.metrics_frame(spark, rows)


@workload
def x6_scale_prefs(spark, d):
    w = W(spark, d, "orders")
    return _routes(spark, [(_cell(q=q), P(spark, d), w.orderBy("wid").limit(q), 10, 10) for q in sweep(w, 5000, 10000, 30000)])


@workload
def x7_scale_products(spark, d):
    off = P(spark, d, "OFF")
    return _routes(spark, [(_cell(n=n), off.orderBy("pid").limit(n), W(spark, d), 10, 10) for n in sweep(off, 5000, 10000, 30000)])


@workload
def x8_scale_k(spark, d):
    return _routes(spark, [(_cell(k=k), P(spark, d), W(spark, d, "orders"), k, 10) for k in (5, 10, 30, 50)])


def _two(spark, cells, io=True):
    """Full and probe routes with true diversity, top-k evaluations and block reads of all queries."""
    rows, once = [], {}

    def held(df, make=cut, *key):
        """What is made of a frame, once for all cells that have it."""
        key = (id(df), *key)
        if key not in once:
            once[key] = (make(df), df)  # the frame stays, so its id does
        return once[key][0]

    for cell, p, w, k, r, probes, s in cells:
        p, w = held(p), held(w)
        q = w.count()
        value, sec, c = full(p, w, k, r)
        rows.append({"experiment": "full", "cell": cell, "seed": 0, "seconds": sec, "topk_calls": q, "diversity": value})
        t = time.perf_counter()
        st = probing.probe_select(p, w, k, r, min(probes, q), s, 0)
        sec = time.perf_counter() - t
        got = measures.diversity(c, st.chosen)
        rows.append({"experiment": "probe", "cell": cell, "seed": 0, "seconds": sec, "topk_calls": len(st.probes), "diversity": got, "gap": measures.gap(value, got)})
        if io:
            corners, _ = held(p, topk.block_corners, "corners")
            asked = spark.createDataFrame([(i, x["topk"][-1][1] if len(x["topk"]) == k else -1, *map(int, x["g"])) for i, x in enumerate(st.probes)], "wid long, kth long, " + ", ".join(f"g{i} long" for i in range(1, corners.shape[1] + 1)))
            for row, queries in ((rows[-1], asked), (rows[-2], w)):
                row |= {f"blocks_{mode}": got[0] for mode, got in measures.block_io_all(p, queries, k, corners).items()}
    return measures.metrics_frame(spark, rows)


@workload
def x9_products(spark, d):
    off = P(spark, d, "OFF")
    return _two(spark, [(_cell(n=n), off.orderBy("pid").limit(n), W(spark, d, "orders"), 30, 10, 100, -1) for n in sweep(off, 10000, 20000, 50000, 100000, 200000, 500000)])


@workload
def x10_prefs(spark, d):
    p, w = P(spark, d), W(spark, d, "orders")
    return _two(spark, [(_cell(q=q), p, some, 30, 10, 100, -1) for q, some in firsts(w, "wid", sweep(w, 5000, 10000, 15000, 50000, 100000))])


@workload
def x11_distribution(spark, d):
    return _two(spark, [(_cell(kind=kind), P(spark, d, kind), W(spark, d), 30, 10, 100, -1) for kind in ("UN", "CL", "CO", "AC", "ACplane")])


@workload
def x12_dims(spark, d):
    return _two(spark, [(_cell(m=m), P(spark, d, "UN", m), W(spark, d, m=m), 30, 10, 100, -1) for m in (3, 4, 5, 6)])


@workload
def x13_r(spark, d):
    return _two(spark, [(_cell(r=r), P(spark, d), W(spark, d), 30, r, 100, -1) for r in (5, 10, 30)])


@workload
def x14_k(spark, d):
    return _two(spark, [(_cell(k=k), P(spark, d), W(spark, d), k, 10, 100, -1) for k in (5, 10, 30, 50)])


@workload
def x15_probes(spark, d):
    return _two(spark, [(_cell(probes=n), P(spark, d), W(spark, d), 30, 5, n, -1) for n in (5, 10, 20, 100)], io=False)


@workload
def x16_seed_sample(spark, d):
    w = W(spark, d)
    q = w.count()
    return _two(spark, [(_cell(s=f), P(spark, d), w, 30, 10, 50, max(2, int(f * q))) for f in (0.001, 0.01, 0.1)], io=False)


@workload
def x17_profile_prefs(spark, d):
    w = W(spark, d, "orders", 6)
    return _two(spark, [(_cell(q=q), P(spark, d, "PRT", 6), w.orderBy("wid").limit(q), 30, 10, 100, -1) for q in sweep(w, 5000, 10000, 50000, 100000)])


@workload
def x18_profile_k(spark, d):
    return _two(spark, [(_cell(k=k), P(spark, d, "PRT", 6), W(spark, d, m=6), k, 10, 100, -1) for k in (5, 10, 30, 50)])


@workload
def x19_profile_r(spark, d):
    return _two(spark, [(_cell(r=r), P(spark, d, "PRT", 6), W(spark, d, m=6), 30, r, 100, -1) for r in (5, 10, 30)])


@workload
def x20_embeddings(spark, d):
    return _two(spark, [(_cell(m=m), P(spark, d, "EMB", m), W(spark, d, m=m), 10, 5, 100, -1) for m in (3, 6)])


@workload
def x21_arrivals(spark, d):
    """A tenth of the products, then a tenth of the preferences, arrive: state after upkeep beside a full rerun."""
    from wideappeal.operators import maintain

    p, w = cut(P(spark, d)), cut(W(spark, d))
    st = probing.probe_select(p.filter("pid % 10 <> 9"), w.filter("wid % 10 <> 9"), 10, 5, 60, 100)
    one, changed = maintain.insert_products(st, p.filter("pid % 10 = 9"))
    two, asked = maintain.insert_preferences(one, w.filter("wid % 10 = 9"), p)
    rerun = probing.probe_select(p, w, 10, 5, 60, 100)
    likeness = maintain.drift(st.centroid_frame(spark), two.centroid_frame(spark)).first()["mean_cosine"]
    # each choice is judged by what had arrived: later products may take a whole audience away
    rows = [("before", st, p.filter("pid % 10 <> 9"), w.filter("wid % 10 <> 9")), ("products", one, p, w.filter("wid % 10 <> 9")), ("preferences", two, p, w), ("rerun", rerun, p, w)]
    return spark.createDataFrame([(n, round(measures.true_diversity(x.chosen, a, b, 10), 6), len(x.sums), int(changed), asked, round(likeness, 6)) for n, x, a, b in rows], "step string, diversity double, candidates int, changed int, asked int, likeness double")


@workload
def x22_sets(spark, d):
    from wideappeal.operators import sets

    p, w = P(spark, d), W(spark, d)
    pairs = cut(topk.forward_topk(p, w, 10).select("pid", "wid"))
    c = cut(centroids.from_pairs(pairs, w))
    rows = []
    for name in ("jaccard", "dice", "overlap", "ochiai"):
        ids = [x["pid"] for x in sets.greedy_sets(pairs, 4, name).collect()]
        rows.append((name, round(measures.diversity(c, ids, pairs, name), 6), round(measures.diversity(c, ids), 6)))
    ids = [x["pid"] for x in dispersion.greedy(c, 4).collect()]
    rows.append(("cosine", round(measures.diversity(c, ids, pairs, "jaccard"), 6), round(measures.diversity(c, ids), 6)))
    return spark.createDataFrame(rows, "measure string, own_diversity double, cosine_diversity double")


@workload
def x23_influence_vs_diverse(spark, d):
    """Diversity and covered customers of diverse, influential, covering, attribute-diverse and random choices."""
    rows, w = [], cut(W(spark, d))
    for kind in ("UN", "AC", "ACplane", "CL"):
        p = cut(P(spark, d, kind))
        pairs = cut(topk.forward_topk(p, w, 10).select("pid", "wid"))
        c = cut(centroids.from_pairs(pairs, w))
        ids = lambda df: [x["pid"] for x in df.collect()]
        known = set(ids(c.select("pid")))
        for name, got in (("diverse", ids(dispersion.greedy(c, 5))), ("influential", ids(baselines.top_influential(p, w, 10, 5, pairs=pairs))), ("cover", ids(baselines.max_cover(p, w, 10, 5, pairs=pairs))),
                          ("attributes", ids(baselines.attribute_diverse(p, 5))), ("random", ids(baselines.random_pick(c, 5)))):
            wanted = [x for x in got if x in known]
            value = measures.diversity(c, wanted) if len(wanted) > 1 else 0.0
            rows.append((kind, name, round(value, 6), measures.coverage(pairs, got).first()[0], len(wanted)))
    return spark.createDataFrame(rows, "kind string, choice string, diversity double, customers long, with_audience int")


@workload
def x26_ten_seeds(spark, d):
    """The quality setting on ten instances generated for the keys of all parts and customers: k = 10, r = 5, 100 probes."""
    rows, found = [], {}
    ids = lambda table, key: cut(spark.read.parquet(f"{d}/{table}.parquet").select(F.col(key).cast("long").alias("id")))
    parts, customers = ids("part", "p_partkey"), ids("customer", "c_custkey")

    def one(seed, route):
        if seed not in found:
            p, w = cut(generate.uniform(spark, parts, seed=seed)), cut(generate.uniform_prefs(spark, customers, seed=seed))
            found[seed] = (p, w, cut(centroids.candidates(p, w, 10)))
        p, w, c = found[seed]
        if route == "full":
            return measures.diversity(c, [x["pid"] for x in dispersion.greedy(cut(centroids.candidates(p, w, 10)), 5).collect()])
        return measures.diversity(c, probing.probe_select(p, w, 10, 5, 100, seed=seed).chosen)

    for seed in range(10):  # instances are made before they are timed
        one(seed, "probe")
    for route in ("full", "probe"):
        got = measures.timed(lambda s: one(s, route), range(10))
        rows.append((route, got["runs"], got["seconds"], got["seconds_sd"], got["value"], got["value_sd"]))
    return spark.createDataFrame(rows, "route string, runs int, seconds double, seconds_sd double, diversity double, diversity_sd double")


@workload
def x24_pruning(spark, d):
    """Products the skyband leaves, by distribution and rule: what every later step has to read."""
    rows = []
    for kind, k in cross(("UN", "CO", "AC", "ACplane", "CL", "PRT", "OFF"), (10, 30)):
        p, read = measures.with_observation(P(spark, d, kind), f"read_{kind}_{k}", products=F.count(F.lit(1)))
        kept, left = measures.with_observation(prune.skyband(p, k, "strict", True), f"left_{kind}_{k}", survivors=F.count(F.lit(1)))
        kept.write.format("noop").mode("overwrite").save()
        rows.append((kind, k, read.get["products"], left.get["survivors"]))
    return spark.createDataFrame(rows, "kind string, k int, products long, survivors long")


@workload
def x25_cells(spark, d):
    """How far cell bounds alone decide audiences: accepted, open and rejected (product, cell) pairs."""
    p, w = P(spark, d), W(spark, d)
    cells = cut(reverse.cells(w))
    got = reverse.classify(p, cells, 10).groupBy("verdict").agg(F.count(F.lit(1)).alias("pairs"))
    total = p.count() * cells.count()
    seen = cut(got)
    left = seen.agg(F.sum("pairs")).first()[0] or 0
    return seen.unionByName(spark.createDataFrame([("rejected", total - left)], "verdict string, pairs long"))


