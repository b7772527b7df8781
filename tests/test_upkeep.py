"""Upkeep under inserts and deletes, in batch and in streams; files and sources."""

import numpy as np
from pyspark.sql import functions as F

from wideappeal.operators import maintain, probing
from wideappeal.sources import files, generate, literals
from wideappeal.sources.fixtures import preferences, products
from wideappeal.streaming import upkeep, windows


def state_of(spark, p, w, probes=15):
    return probing.probe_select(p, w, 5, 3, probes, 60)


def sums(state):
    return {p: (n, [round(x, 9) for x in s]) for p, (n, s) in state.sums.items()}


def answers(state, p, spark):
    """Centroid sums recomputed from scratch for the logged probes over products p."""
    fresh = probing.ProbeState(state.m, state.k, state.r, {})
    prods = probing.Products(p, literals.frame(spark, [(x["wid"], *x["g"]) for x in state.probes], "g"), state.k, pruned=False)
    for x in state.probes:
        fresh.add(np.array(x["g"]) / sum(x["g"]), [pid for pid, _ in prods.top(np.array(x["g"]), state.k)])
    return sums(fresh)


def test_product_that_enters_nowhere_changes_nothing(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    state = state_of(spark, p, w)
    zero = literals.frame(spark, [(9999, 0, 0, 0)], "a")
    after, changed = maintain.insert_products(state, zero)
    assert not changed and after is state
    rerun = state_of(spark, p.unionByName(zero), w)
    assert rerun.chosen == state.chosen and [x["wid"] for x in rerun.probes] == [x["wid"] for x in state.probes]
    drift = maintain.drift(state.centroid_frame(spark), after.centroid_frame(spark)).first()
    assert round(drift["mean_cosine"], 9) == 1 and not maintain.should_rerun(maintain.drift(state.centroid_frame(spark), after.centroid_frame(spark)))


def test_arrivals_equal_recomputation(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    state = state_of(spark, p.filter("pid % 10 <> 9"), w)
    after, changed = maintain.insert_products(state, p.filter("pid % 10 = 9"))
    assert changed and sums(after) == answers(state, p, spark)
    boss = literals.frame(spark, [(5000, 10000, 10000, 10000), (5001, 10000, 10000, 10000)], "a")
    both, _ = maintain.insert_products(state, boss)  # two winners in one batch: joint merge
    assert both.sums[5000][0] == both.sums[5001][0] == len(state.probes)
    assert sums(both) == answers(state, p.filter("pid % 10 <> 9").unionByName(boss), spark)
    back, _ = maintain.delete_products(both, [5000, 5001], p.filter("pid % 10 <> 9"))
    assert sums(back) == sums(state)


def test_equal_score_enters_by_smaller_id_only(spark):
    p, w = literals.market(spark)
    state = probing.probe_select(p, w, 1, 2, 4, None)
    twin = literals.frame(spark, [(0, 1, 2, 6), (9, 6, 5, 2)], "a")
    assert {r["pid"] for r in maintain.affected(state, twin).collect()} == {0}


def test_preference_arrivals(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    state = state_of(spark, p, w.filter("wid % 10 <> 9"), 20)
    new = w.filter("wid % 10 = 9")
    n = {t: maintain.insert_preferences(state, new, p, t)[1] for t in ("paper", "full", "mean")}
    assert n["paper"] >= n["full"]
    same, asked = maintain.insert_preferences(state, new.limit(0), p)
    assert asked == 0 and same is state
    after, asked = maintain.insert_preferences(state, new, p, "paper", most=3)
    assert asked == n["paper"] and len(after.probes) == len(state.probes) + asked
    assert sum(k for k, _ in after.sums.values()) == 5 * len(after.probes)
    back, changed = maintain.delete_preferences(after, [x["wid"] for x in after.probes[20:]])
    assert changed and sums(back) == sums(state)


def test_streams_update_once(spark, sf, tmp_path):
    p, w = products(spark, sf), preferences(spark, sf)
    old = p.filter("pid % 10 <> 9")
    state = state_of(spark, old, w)
    p.filter("pid % 10 = 9").repartition(3).write.parquet(str(tmp_path / "new"))
    keep = upkeep.Upkeep(spark, state, old, str(tmp_path / "state"))
    stream = spark.readStream.schema(files.schema("a", 3)).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "new"))
    keep.run_products(stream, str(tmp_path / "cp")).awaitTermination()
    assert sums(keep.state) == answers(state, p, spark)
    before = dict(keep.state.sums)
    keep.on_products(p.filter("pid % 10 = 9"), 0)  # a batch seen already
    assert keep.state.sums == before
    assert probing.ProbeState.load(spark, str(tmp_path / "state")).chosen == keep.state.chosen


def test_upkeep_goes_on_after_a_restart(spark, sf, tmp_path):
    """Batches replayed after a restart count once; products that came before it answer for preferences that come after."""
    p, w = products(spark, sf), preferences(spark, sf)
    old, state = p.filter("pid % 10 <> 9"), state_of(spark, p.filter("pid % 10 <> 9"), w.filter("wid % 10 <> 9"))
    path = str(tmp_path / "kept")
    one = upkeep.Upkeep(spark, state, old, path, threshold="paper")
    one.on_products(p.filter("pid % 10 = 9 AND pid % 20 = 9"), 0)
    one.on_preferences(w.filter("wid % 10 = 9 AND wid % 20 = 9"), 0)
    two = upkeep.Upkeep(spark, state, old, path, threshold="paper")
    assert sums(two.state) == sums(one.state) and two.last == {"products": 0, "preferences": 0}
    two.on_preferences(w.filter("wid % 10 = 9 AND wid % 20 = 9"), 0)  # replayed
    assert sums(two.state) == sums(one.state)
    two.on_preferences(w.filter("wid % 20 = 9"), 1)  # the same customers under another number
    assert sums(two.state) == sums(one.state)
    two.on_products(p.filter("pid % 10 = 9 AND pid % 20 <> 9"), 1)
    two.on_preferences(w.filter("wid % 10 = 9 AND wid % 20 <> 9"), 2)
    assert two.products.count() == p.count() and sums(two.state) == answers(two.state, p, spark)
    three = upkeep.Upkeep(spark, state, old, path, threshold="paper")
    assert sums(three.state) == sums(two.state) and three.products.count() == p.count()
    assert len(probing.versions(spark, path)) == 5 and upkeep.Upkeep(spark, state, old, path, resume=False).last["products"] == -1


def test_upkeep_without_a_folder_keeps_arrived_products(spark, sf):
    p, w = products(spark, sf), preferences(spark, sf)
    old, state = p.filter("pid % 10 <> 9"), state_of(spark, p.filter("pid % 10 <> 9"), w.filter("wid % 10 <> 9"))
    keep = upkeep.Upkeep(spark, state, old, threshold="paper")
    keep.on_products(p.filter("pid % 10 = 9"), 0)
    keep.on_preferences(w.filter("wid % 10 = 9"), 0)
    assert sums(keep.state) == answers(keep.state, p, spark)


def test_keyed_state_keeps_the_best(spark, sf, tmp_path):
    p, w = products(spark, sf), preferences(spark, sf).limit(4)
    p.repartition(2).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(files.schema("a", 3)).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = upkeep.keep_best(stream, w, 3).writeStream.format("memory").queryName("best").outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    from wideappeal.operators import topk

    want = {(r["wid"], r["pid"], r["score"], r["rk"]) for r in topk.forward_topk(p, w, 3).collect()}
    assert want <= {tuple(r) for r in spark.table("best").collect()}


def test_stream_windows_equal_batch(spark, sf):
    for f, name in ((windows.tumbling, "t"), (windows.sliding, "s"), (windows.session, "e")):
        got = windows.drain(f(windows.events_stream(spark, sf)), f"w_{name}")
        want = f(windows.events_batch(spark, sf))
        assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_late_rows_are_dropped_after_the_watermark(spark, tmp_path):
    # late rows are judged by the watermark of the batch before
    day = lambda n: f"2024-01-{n:02d} 00:00:00"
    for i, days in enumerate(((1, 2), (20,), (21,), (3,))):
        spark.createDataFrame([(i * 10 + n, day(n), 1, "view", 1.0, "{}") for n in days], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(tmp_path / "ev"))
    raw = spark.readStream.schema(windows.SCHEMA).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "ev")).withColumn("ts", F.col("ts").cast("timestamp"))
    q = windows.tumbling(raw, "1 day", "1 day").writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    dropped = sum(o["numRowsDroppedByWatermark"] for x in q.recentProgress for o in x["stateOperators"])
    assert dropped == 1


def test_as_of(spark):
    left = spark.createDataFrame([(1, 5, "a"), (1, 1, "b"), (2, 9, "c")], "k int, t int, x string")
    right = spark.createDataFrame([(1, 2, 10), (1, 5, 20), (2, 10, 30)], "k int, t int, v int")
    got = {r["x"]: r["v"] for r in windows.as_of(left, right, "k", "t", ["v"]).collect()}
    assert got == {"a": 20, "b": None, "c": None}


def test_files_round_trip(spark, tmp_path):
    p, _ = literals.market(spark)
    for kind in ("parquet", "orc", "csv", "json"):
        w = p.write.mode("overwrite")
        (w.option("header", "true") if kind == "csv" else w).format(kind).save(str(tmp_path / kind))
        assert sorted(map(tuple, files.load(spark, str(tmp_path / kind), "a", 3, kind).collect())) == sorted(map(tuple, p.collect()))
    for _ in range(2):
        files.save(p, str(tmp_path / "runs"), "r1")
    assert spark.read.parquet(str(tmp_path / "runs")).count() == 3
    files.discard(p)


def test_generators(spark):
    corr = {k: g(spark, 3000).agg(F.corr("a1", "a2")).first()[0] for k, g in generate.GENERATORS.items()}
    assert corr["CO"] > 0.9 and corr["AC"] < -0.2 and abs(corr["UN"]) < 0.1
    for simplex in (False, True):
        w = generate.uniform_prefs(spark, 500, 4, simplex=simplex)
        assert w.filter("g1 <= 0 OR g4 <= 0").count() == 0
    assert generate.uniform(spark, 50, hashed=False).filter("a1 < 0 OR a1 >= 10000").count() == 0


def test_bucketed_table_joins_without_a_shuffle(spark):
    from wideappeal.plans import planner

    w = generate.uniform_prefs(spark, 200)
    files.save_bucketed(w, "prefs_bucketed", "wid", 4)
    try:
        t = spark.table("prefs_bucketed")
        plan = planner.explain(t.hint("merge").join(t.select("wid", F.col("g1").alias("h")).hint("merge"), "wid"), "simple")
        assert "Exchange hashpartitioning" not in plan and t.count() == 200
    finally:
        spark.sql("DROP TABLE prefs_bucketed")


def test_timing_over_seeds():
    from wideappeal.operators import measures

    got = measures.timed(lambda seed: float(seed), range(4))
    assert got["value"] == 1.5 and got["runs"] == 4 and got["seconds"] >= 0
