"""Worked examples, exact baselines and invariants of the methods."""

import itertools
import math

import numpy as np
import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from wideappeal import model
from wideappeal.functions import kernel
from wideappeal.operators import baselines, centroids, dispersion, measures, probing, prune, reverse, sets, topk
from wideappeal.operators.sampling import hash_sample
from wideappeal.plans import pipeline, planner
from wideappeal.sources import literals
from wideappeal.sources.fixtures import preferences, products


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def brute_top(p, w, k, ties):
    """(wid, pid) by definition."""
    out = set()
    for wid, *g in w:
        s = {pid: sum(x * y for x, y in zip(a, g)) for pid, *a in p}
        for pid in s:
            above = sum(v > s[pid] or (ties == "strict" and v == s[pid] and q < pid) for q, v in s.items())
            if above < k:
                out.add((wid, pid))
    return out


# --- market example
def test_market_audiences_and_choice(spark):
    p, w = literals.market(spark)
    assert rows(reverse.audiences(p, w, 1), "pid", "wid") == [(1, 1), (1, 2), (2, 3), (3, 4)]
    c = centroids.by_forward_scan(p, w, 1)
    d = {(r["p"], r["q"]): round(r["d"], 6) for r in dispersion.pairwise(c).collect()}
    assert d == {(1, 2): 0.067436, (1, 3): 0.702577, (2, 3): 0.437386}
    assert [r["pid"] for r in dispersion.greedy(c, 2).orderBy("pos").collect()] == [1, 3]
    assert [r["pid"] for r in dispersion.exact(c, 2).orderBy("pos").collect()] == [1, 3]
    got = pipeline.diverse_products(p, w, 1, 2)
    assert got.info["candidates"] == 3 and got.info["returned"] == 2


def test_probing_example_counts():
    """Candidates after each of the listed answers, and the centroid of product 2."""
    state = probing.ProbeState(3, 3, 2, {})
    w = {i: np.eye(4)[i - 1][:3] + 0.1 * i for i in literals.PROBE_LISTS}
    seen = []
    for i, answer in literals.PROBE_LISTS.items():
        state.add(w[i], answer)
        seen.append(len(state.sums))
    assert seen[1:] == [5, 5, 6]
    n, s = state.sums[2]
    assert n == 3 and np.allclose(s, w[1] + w[2] + w[4])
    assert np.allclose(state.sums[5][1], w[2] + w[3])


# --- ties and strategies
@pytest.mark.parametrize("ties", ["strict", "inclusive"])
@pytest.mark.parametrize("k", [1, 2, 3, 7, 9])
def test_strategies_agree_with_definition(spark, ties, k):
    p, w = literals.edges(spark)
    want = brute_top(literals.EDGE_PRODUCTS, literals.EDGE_WEIGHTS, k, ties)
    for strategy in ("window", "arrow"):
        got = topk.forward_topk(p, w, k, ties, strategy)
        assert {(r["wid"], r["pid"]) for r in got.collect()} == want, strategy
    assert {(r["wid"], r["pid"]) for r in topk.by_blocks(p, w, k, ties, 4).collect()} == want
    for strategy in ("cells", "scan", "buffer"):
        assert {(r["wid"], r["pid"]) for r in reverse.audiences(p, w, k, None, ties, strategy).collect()} == want, strategy
    if ties == "strict":
        assert len(want) == len(literals.EDGE_WEIGHTS) * min(k, len(literals.EDGE_PRODUCTS))


@given(st.lists(st.tuples(*[st.integers(0, 6)] * 3), min_size=1, max_size=14), st.lists(st.tuples(*[st.integers(0, 5)] * 3).filter(any), min_size=1, max_size=8), st.integers(1, 5), st.sampled_from(["strict", "inclusive"]))
@settings(max_examples=150, deadline=None, suppress_health_check=list(HealthCheck))
def test_skyband_keeps_every_answer(products_, weights_, k, ties):
    pid = np.arange(len(products_))
    a = np.array(products_, float)
    positive = all(all(x > 0 for x in w) for w in weights_)
    keep = set(kernel.skyband(pid, a, k, ties, positive).tolist())
    p = [(i, *x) for i, x in enumerate(products_)]
    w = [(i, *x) for i, x in enumerate(weights_)]
    assert {q for _, q in brute_top(p, w, k, ties)} <= keep
    assert brute_top([x for x in p if x[0] in keep], w, k, ties) == brute_top(p, w, k, ties)


@given(st.lists(st.tuples(*[st.integers(0, 9)] * 2), min_size=1, max_size=30), st.integers(1, 6), st.sampled_from(["strict", "inclusive"]))
@settings(max_examples=100, deadline=None)
def test_kernel_matches_definition(products_, k, ties):
    a = np.array(products_, float)
    g = np.array([(1, 1), (0, 3), (5, 2)], float)
    row, col, score, rank = kernel.top(g, a, k, ties)
    want = brute_top([(i, *x) for i, x in enumerate(products_)], [(i, *x) for i, x in enumerate(g.astype(int).tolist())], k, ties)
    assert set(zip(row.tolist(), col.tolist())) == want
    assert (score == (g[row] * a[col]).sum(1)).all() and (rank >= 1).all()


def test_skyband_spark_equals_kernel(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    small = prune.skyband(p.repartition(5), 10, "strict", prune.weights_positive(w))
    assert small.count() < p.count()
    full, cut = topk.forward_topk(p, w, 10), topk.forward_topk(small, w, 10)
    assert full.exceptAll(cut).count() == 0 and cut.exceptAll(full).count() == 0
    assert rows(small, "pid") == rows(prune.skyband_sql(p, 10), "pid")


def test_branch_and_bound_reads_few_blocks(spark, sf):
    p = products(spark, sf)
    index = topk.BlockIndex(p, 16)
    for r in preferences(spark, sf).limit(15).collect():
        g = [r["g1"], r["g2"], r["g3"]]
        got, read = index.top(g, 5)
        assert got == [(x["pid"], x["score"]) for x in topk.topk_one(p, g, 5).orderBy("rk").collect()]
        assert len(read) <= len(index.starts)
    assert sum(measures.block_io(index, [g] * 5, 5, "lru")) <= sum(measures.block_io(index, [g] * 5, 5))


# --- routes
def same_centroids(one, two):
    a, b = one.orderBy("pid").collect(), two.orderBy("pid").collect()
    assert [(r["pid"], r["n"]) for r in a] == [(r["pid"], r["n"]) for r in b]
    assert np.allclose([[r["c1"], r["c2"], r["c3"]] for r in a], [[r["c1"], r["c2"], r["c3"]] for r in b])


@pytest.mark.parametrize("ties", ["strict", "inclusive"])
def test_all_routes_give_the_same_candidates(spark, sf, ties):
    p, w = products(spark, sf, "TIE"), preferences(spark, sf)
    base = centroids.from_pairs(topk.by_window(p, w, 5, ties), w)
    for route in ("forward", "reverse", "cells", "influence"):
        same_centroids(base, centroids.candidates(p, w, 5, ties, route))


def test_influence_scan_stops_early_and_in_order(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    got, info = centroids.by_influence_scan(p, w, 5, limit=3, batch=8)
    best = [r["pid"] for r in baselines.top_influential(p, w, 5, 3).orderBy(F.desc("n"), "pid").collect()]
    assert info["order"] == best and info["queries"] < p.count() and got.count() == 3


def test_compressed_preferences_change_nothing(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    coarse = w.select("wid", *[(F.expr(f"g{i} div 2000") + 1).alias(f"g{i}") for i in (1, 2, 3)])
    less = model.compress(coarse)
    assert less.count() < coarse.count()
    same_centroids(centroids.by_forward_scan(p, coarse, 5), centroids.by_forward_scan(p, less, 5))
    assert rows(reverse.audience_size(p, coarse, 5), "pid", "n") == rows(reverse.audience_size(p, less, 5), "pid", "n")


# --- selection
@pytest.fixture(scope="module")
def cand(spark, sf):
    return centroids.candidates(products(spark, sf), preferences(spark, sf), 10).cache()


@pytest.mark.parametrize("r", [2, 3, 6])
def test_greedy_modes_agree(cand, r):
    base = [(x["pid"], round(x["gain"], 9)) for x in dispersion.greedy(cand, r).orderBy("pos").collect()]
    for mode in ("dot", "plain", "accumulate"):
        got = [(x["pid"], round(x["gain"], 9)) for x in dispersion.greedy(cand, r, mode=mode, where="cluster").orderBy("pos").collect()]
        assert got == base, mode
    assert [p for p, _ in base] == [x["pid"] for x in dispersion.greedy(cand, r + 1).orderBy("pos").collect()][:r]


def test_diversity_identity_range_and_trend(cand):
    last = 1.1
    for r in (2, 3, 5, 8):
        picks = dispersion.greedy(cand, r).collect()
        ids = [x["pid"] for x in picks]
        value = measures.diversity(cand, ids)
        pair = measures.diversity_pairs(cand, ids).first()
        assert math.isclose(value, pair["diversity"], abs_tol=1e-12) and 0 <= value <= 1
        assert math.isclose(sum(x["gain"] for x in picks), pair["dispersion_sum"], abs_tol=1e-9)
        assert value <= last + 1e-9
        last = value


def test_optimum_against_enumeration(spark, cand):
    pid, _, u = dispersion.local(cand.orderBy("pid").limit(12))
    few = cand.filter(F.col("pid").isin(pid.tolist()))
    for r in (2, 3, 4):
        d = 1 - u @ u.T
        best = max(sum(d[i, j] for i, j in itertools.combinations(c, 2)) for c in itertools.combinations(range(len(pid)), r))
        got = dispersion.exact(few, r).collect()
        assert math.isclose(got[0]["value"], 2 * best / (r * (r - 1)), abs_tol=1e-8)
        greedy = measures.diversity(few, [x["pid"] for x in dispersion.greedy(few, r).collect()])
        assert greedy <= got[0]["value"] + 1e-9
        assert r > 2 or math.isclose(greedy, got[0]["value"], abs_tol=1e-9)
    with pytest.raises(ValueError):
        dispersion.exact(cand, 4, max_subsets=10)


def test_distance_bound_by_weight_vectors(spark, sf, cand):
    w = preferences(spark, sf)
    bound = measures.upper_bound(w)
    assert measures.upper_bound(w, most=40) == pytest.approx(bound)  # thinned search
    assert dispersion.pairwise(cand).agg(F.max("d")).first()[0] <= bound + 1e-9


def test_scaling_changes_nothing(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    big = p.select("pid", *[(F.col(f"a{i}") * 7).alias(f"a{i}") for i in (1, 2, 3)])
    other = w.select("wid", *[(F.col(f"g{i}") * (1 + F.col("wid") % 5)).alias(f"g{i}") for i in (1, 2, 3)])
    same_centroids(centroids.by_forward_scan(p, w, 7), centroids.by_forward_scan(big, other, 7))


@pytest.mark.parametrize("parts", [1, 4, 17])
def test_partitioning_changes_nothing(spark, sf, parts):
    p, w = products(spark, sf).repartition(parts), preferences(spark, sf).repartition(parts, "g2")
    got = [x["pid"] for x in pipeline.diverse_products(p, w, 10, 5, s=None).selection.orderBy("pos").collect()]
    again = [x["pid"] for x in pipeline.diverse_products(products(spark, sf), preferences(spark, sf), 10, 5, s=None).selection.orderBy("pos").collect()]
    assert got == again


# --- probing
def test_limit_case_equals_full_route(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    st_ = probing.probe_select(p, w, 10, 4, None, None)
    assert len(st_.probes) == w.count()
    full = pipeline.diverse_products(p, w, 10, 4, s=None).selection.orderBy("pos").collect()
    assert st_.chosen == [x["pid"] for x in full]
    same_centroids(st_.centroid_frame(spark), centroids.by_forward_scan(p, w, 10))


def test_probes_do_not_repeat_unless_allowed(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    one = probing.probe_select(p, w, 5, 3, 30, 40)
    assert len({x["wid"] for x in one.probes}) == 30
    two = probing.probe_select(p, w, 5, 3, 30, 40, exclude_used=False)
    assert len({x["wid"] for x in two.probes}) < 30
    assert probing.probe_select(p, w, 5, 3, 20, 40, where="cluster").chosen == probing.probe_select(p, w, 5, 3, 20, 40, where="driver").chosen


def test_growth_and_variants(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    for how in ({"growth": "prose"}, {"next_by": "first"}, {"batch": 4}, {"distance": "jaccard"}, {"pruned": False}):
        st_ = probing.probe_select(p, w, 5, 4, 12, 30, **how)
        assert len(st_.chosen) == 4 and len(st_.probes) == 12
    assert probing.probe_select(p, w, 5, 4, 12, 30, pruned=False).chosen == probing.probe_select(p, w, 5, 4, 12, 30).chosen
    with pytest.raises(ValueError):
        probing.probe_select(p, w, 5, 4, 3)


def test_state_survives_a_round_trip(spark, sf, tmp_path):
    st_ = probing.probe_select(products(spark, sf), preferences(spark, sf), 5, 3, 10, 40)
    st_.save(spark, str(tmp_path / "state"))
    back = probing.ProbeState.load(spark, str(tmp_path / "state"))
    assert back.chosen == st_.chosen and back.thresholds() == st_.thresholds() and back.sums.keys() == st_.sums.keys()


# --- set measures
def test_set_measures_on_nested_and_disjoint_sets(spark):
    pairs = spark.createDataFrame([(1, i) for i in range(4)] + [(2, i) for i in range(8)] + [(3, 100 + i) for i in range(3)], "pid long, wid long")
    d = {(r["p"], r["q"]): r["d"] for r in sets.set_distances(pairs, "jaccard").collect()}
    assert d == {(1, 2): pytest.approx(1 - 4 / 8)}  # subset: similarity is the ratio of sizes
    assert sets.set_distances(pairs, "overlap").first()["d"] == pytest.approx(0)
    got = [x["pid"] for x in sets.greedy_sets(pairs, 3).orderBy("pos").collect()]
    assert got == [1, 3, 2]  # disjoint pairs tie at distance 1: smallest ids


def test_greedy_sets_equals_brute_force(spark, sf):
    pairs = topk.forward_topk(products(spark, sf), preferences(spark, sf), 5).select("pid", "wid").cache()
    members = {}
    for r in pairs.collect():
        members.setdefault(r["pid"], set()).add(r["wid"])
    for name in ("jaccard", "dice", "ochiai", "overlap"):
        want, gains = probing.greedy_members(members, 4, name)
        got = sets.greedy_sets(pairs, 4, name).orderBy("pos").collect()
        assert [x["pid"] for x in got] == want, name
        assert np.allclose([x["gain"] for x in got], gains)
    mine = sets.greedy_sets(pairs, 3, lambda a, b: 1 - len(set(a) & set(b)) / len(set(a) | set(b)))
    assert [x["pid"] for x in mine.orderBy("pos").collect()] == probing.greedy_members(members, 3, "jaccard")[0]


def test_sketch_estimates_jaccard(spark):
    pairs = spark.range(2000).selectExpr("1L AS pid", "id AS wid").unionByName(spark.range(500, 2500).selectExpr("2L AS pid", "id AS wid"))
    s = sets.sketch(pairs, 256).collect()
    x = spark.createDataFrame([(s[0]["sketch"], s[1]["sketch"])], "sketch_a array<long>, sketch_b array<long>")
    assert abs(x.select(sets.sketch_distance()).first()[0] - (1 - 1500 / 2500)) < 0.12


# --- edges
def test_edges(spark, sf):
    p, w = literals.edges(spark)
    with pytest.raises(ValueError):
        dispersion.greedy(centroids.by_forward_scan(p, w, 2), 1)
    with pytest.raises(ValueError):
        topk.forward_topk(p, w, 0)
    few = dispersion.greedy(centroids.by_forward_scan(p, w, 1), 50)
    assert few.count() == centroids.by_forward_scan(p, w, 1).count()
    everybody = centroids.by_forward_scan(p, w, 99)
    assert dispersion.pairwise(everybody).agg(F.max("d")).first()[0] < 1e-9
    empty_p, empty_w = p.limit(0), w.limit(0)
    assert centroids.by_forward_scan(empty_p, w, 3).count() == 0 and centroids.by_forward_scan(p, empty_w, 3).count() == 0
    assert dispersion.greedy(centroids.by_forward_scan(empty_p, w, 3), 3).count() == 0
    one = p.select("pid", "a1"), w.select("wid", F.lit(1).cast("long").alias("g1"))
    assert dispersion.pairwise(centroids.by_forward_scan(*one, 3)).agg(F.max("d")).first()[0] < 1e-9
    assert sorted(r["pid"] for r in reverse.no_audience(p, w, 1).collect()) == [2, 6, 7]


def test_validation(spark):
    ok = literals.frame(spark, [(1, 1, 2), (2, 0, 1)], "g")
    assert model.validate(ok, "g") is ok
    for bad in ([(1, 0, 0)], [(1, 1, -2)], [(1, 1, 1), (1, 2, 2)]):
        with pytest.raises(ValueError):
            model.validate(literals.frame(spark, bad, "g"), "g")
    with pytest.raises(ValueError):
        model.validate(spark.createDataFrame([(1, None, 1)], "wid long, g1 long, g2 long"), "g")
    flipped = model.smaller_is_better(literals.frame(spark, [(1, 3), (2, 10)], "a"), "a1")
    assert rows(flipped, "pid", "a1") == [(1, 7), (2, 0)]


def test_hash_sample_is_stable_and_exact(spark):
    df = spark.range(20000).withColumnRenamed("id", "wid")
    a = rows(hash_sample(df.repartition(7), "wid", 50, 3), "wid")
    assert a == rows(hash_sample(df, "wid", 50, 3, 20000), "wid") and len(a) == 50
    assert a != rows(hash_sample(df, "wid", 50, 4), "wid")


def test_new_point_audience(spark):
    p, w = literals.market(spark)
    assert reverse.audience(p, w, 1, point=(9, 9, 9)).count() == 4
    assert reverse.audience(p, w, 1, point=(0, 0, 0)).count() == 0
    assert rows(reverse.audience(p, w, 1, pid=3), "wid") == [(4,)]


# --- plans
def test_plans(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    got = topk.by_window(p, w, 3)
    plan = planner.explain(got, "simple")
    assert "WindowGroupLimit" in plan and "CartesianProduct" not in plan
    assert plan.count("Exchange hashpartitioning") == 1
    scan = planner.explain(spark.read.parquet(f"{sf}/lineitem.parquet").filter("l_partkey < 5").select("l_partkey", "l_quantity"))
    assert "PushedFilters" in scan and "l_orderkey" not in scan
    how = planner.choose(planner.stats(p, w, 10), 10, 5, 100)
    assert how["strategy"] in ("window", "arrow", "blocks") and how["why"]
    assert planner.choose(planner.Stats(10**9, 10**9, 6, 10**7, True), 10, 5, 500)["route"] == "probe"
    assert planner.choose(planner.Stats(10**9, 10**9, 6, 10**7, True), 10, 5, 500)["strategy"] == "blocks"


def test_experiments_see_the_whole_tables(spark, monkeypatch):
    """The largest cell of every swept experiment holds all products and all preferences."""
    from wideappeal.plans import workloads

    d = "/root/testdata/sf0.001"
    seen = {}
    monkeypatch.setattr(workloads, "_routes", lambda spark, cells: cells)
    monkeypatch.setattr(workloads, "_two", lambda spark, cells: cells)
    for name in ("x6_scale_prefs", "x7_scale_products", "x8_scale_k", "x9_products", "x10_prefs", "x17_profile_prefs"):
        last = workloads.QUERIES[name](spark, d)[-1]
        seen[name] = last[1].count(), last[2].count()
    n, off, parts = (products(spark, d, *a).count() for a in (("UN",), ("OFF",), ("PRT", 6)))
    q, orders = preferences(spark, d).count(), preferences(spark, d, "orders").count()
    assert seen == {"x6_scale_prefs": (n, orders), "x7_scale_products": (off, q), "x8_scale_k": (n, orders), "x9_products": (off, orders), "x10_prefs": (n, orders), "x17_profile_prefs": (parts, orders)}


def test_block_reads_of_every_query(spark):
    from wideappeal.plans import workloads

    d = "/root/testdata/sf0.001"
    p, w = products(spark, d), preferences(spark, d, "orders").limit(1100).localCheckpoint()
    row = next(r for r in workloads._two(spark, [({}, p, w, 3, 2, 3, -1)]).collect() if r["experiment"] == "full")
    index = topk.BlockIndex(p, rows=128)
    every = [[r["g1"], r["g2"], r["g3"]] for r in w.orderBy("wid").collect()]
    assert len(every) == 1100
    assert row["blocks_lru"] == sum(measures.block_io(index, every, 3, "lru")) and row["blocks_logical"] == sum(measures.block_io(index, every, 3))


def test_optimum_with_many_ties_and_ranges_in_any_order(spark, monkeypatch):
    """Candidates in few directions: very many subsets tie, and the smallest ids must win however ranges are dealt."""
    import itertools

    import numpy as np

    from wideappeal.operators import dispersion

    u = np.array([[1.0, 0.0], [0.0, 1.0], [0.6, 0.8], [0.8, 0.6]])
    rows = [(100 - 3 * i if i % 2 else 3 * i, 1, *u[i % 4].tolist()) for i in range(21)]
    c = spark.createDataFrame(rows, "pid long, n long, u1 double, u2 double")
    vec = {r[0]: np.array(r[2:]) for r in rows}
    value = lambda ids: round(sum(round(1 - vec[a] @ vec[b], 12) for a, b in itertools.combinations(ids, 2)), 9)
    want = min(itertools.combinations(sorted(vec), 3), key=lambda ids: (-value(ids), ids))
    for cores in (1, 5, 8):
        got = [r["pid"] for r in dispersion.exact(c.repartition(cores), 3).collect()]
        assert tuple(got) == want


def test_seeds_from_blocks_equal_all_pairs(spark):
    """Blocks of vectors that meet in tasks find the pair that comparing everything finds, ties by smaller ids."""
    import numpy as np

    from wideappeal.operators import dispersion

    r = np.random.default_rng(1)
    v = np.round(r.random((300, 3)), 1) + 0.01
    v = v / np.linalg.norm(v, axis=1, keepdims=True)
    c = spark.createDataFrame([(int(i), *map(float, x)) for i, x in zip(r.permutation(1000)[:300], v)], "pid long, u1 double, u2 double, u3 double")
    assert dispersion.farthest_pair_blocks(c, rows=16) == dispersion.farthest_pair(c)
    alone = spark.createDataFrame([(3, 1.0, 0.0), (2, 1.0, 0.0), (9, 1.0, 0.0)], "pid long, u1 double, u2 double")
    assert dispersion.farthest_pair_blocks(alone) == (2, 3, 0.0) and dispersion.farthest_pair_blocks(alone.limit(1)) is None


def test_set_greedy_with_a_users_function_and_small_batches(spark):
    """A user's Jaccard chooses as the built-in one; the first far pair is found whatever the batch of ids."""
    from wideappeal.operators import sets

    rows = [(p, wid) for p in range(12) for wid in range(40) if (wid * (p + 3)) % 7 < 2 or p % 5 == wid % 5]
    pairs = spark.createDataFrame(rows, "pid long, wid long")
    jaccard = lambda a, b: 1 - len(set(a) & set(b)) / len(set(a) | set(b))
    one = [tuple(r) for r in sets.greedy_sets(pairs, 5, "jaccard").collect()]
    two = [tuple(r) for r in sets.greedy_sets(pairs, 5, jaccard).collect()]
    assert [(a, b, c) for a, b, c, _ in one] == [(a, b, c) for a, b, c, _ in two]
    near = sets.set_distances(pairs, "jaccard")
    some = pairs.select("pid").distinct()
    common = {(r["p"], r["q"]) for r in near.collect()}
    want = next(((p, q) for p in range(12) for q in range(p + 1, 12) if (p, q) not in common), None)
    assert all(sets._first_far(near, some, b) == want for b in (1, 3, 1000))


def test_route_is_chosen(spark, sf):
    from wideappeal.plans.pipeline import diverse_products
    from wideappeal.sources.fixtures import preferences, products

    p, w = products(spark, sf), preferences(spark, sf)
    got = diverse_products(p, w, 10, 5, route="auto", probes=20)
    assert got.info["route"] in ("forward", "probe") and "multiply-adds" in got.info["why"] and got.selection.count() == 5
    assert diverse_products(p, w, 10, 5, route="probe", probes=20).info["topk_calls"] == 20


def test_two_dimensional_picture():
    """In two dimensions a centroid lies between the outermost vectors of its audience, and nearer audiences make narrower angles."""
    import numpy as np

    from wideappeal.functions import kernel

    low, high = np.array([[0.9, 0.1], [0.8, 0.2], [0.7, 0.3]]), np.array([[0.2, 0.8], [0.1, 0.9]])
    angle = lambda v: np.arctan2(v[..., 1], v[..., 0])
    for some in (low, high):
        assert angle(some).min() < angle(some.mean(0)) < angle(some).max()
    between = lambda x, y: float(1 - kernel.unit(x) @ kernel.unit(y))
    assert between(low.mean(0), high.mean(0)) > max(between(low.mean(0), v) for v in low) > 0
    assert between(low.mean(0), high.mean(0)) < max(between(a, b) for a in low for b in high)
