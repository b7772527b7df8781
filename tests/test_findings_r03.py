"""What the findings of round 3 were about, on small tables."""

from __future__ import annotations

from collections import OrderedDict

import numpy as np
import pytest
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.operators import baselines, centroids, measures, probing, topk
from wideappeal.plans.cut import cut
from wideappeal.sources import generate


@pytest.mark.parametrize("size, wide", [(1, 3), (4, 6), (7, 40), (30, 20)])
def test_a_buffer_followed_in_parts_misses_what_one_buffer_misses(size, wide):
    rng = np.random.default_rng(size)
    queries = [rng.choice(np.arange(wide) + i // 60, rng.integers(0, min(wide, 9)), replace=False) for i in range(400)]
    held, want = OrderedDict(), []
    for q in queries:
        want.append(0)
        for b in q.tolist():
            want[-1] += b not in held
            held[b] = held.pop(b, None)
            if len(held) > size:
                held.popitem(last=False)
    for edges in ([0, 400], [0, 3, 5, 200, 201, 400], list(range(401))):
        parts = []
        for lo, hi in zip(edges, edges[1:]):
            buffer = kernel.Buffer(size)
            for at in range(lo, hi, 150):
                some = queries[at : min(hi, at + 150)]
                buffer.follow(np.repeat(np.arange(len(some)), [len(x) for x in some]), np.concatenate(some).astype(np.int64), len(some))
            asked, blocks = zip(*buffer.first) if buffer.first else ((), ())
            parts.append((buffer.missed, buffer.most_missed, buffer.sure, asked, blocks, list(buffer.held)))
        assert kernel.buffered(parts, size) == (sum(want), max(want))


def test_block_reads_are_counted_where_they_are_found(spark, monkeypatch):
    """Neither answers nor reads leave the tasks: only one row a part of the preferences reaches the driver."""
    p, w = generate.uniform(spark, 5000), generate.uniform_prefs(spark, 300)
    index, (corners, _) = topk.BlockIndex(p, 32), topk.block_corners(p, 32)
    queries = [[r["g1"], r["g2"], r["g3"]] for r in w.orderBy("wid").collect()]
    monkeypatch.setattr(topk, "forward_topk", lambda *a, **b: pytest.fail("answers leave the tasks"))
    monkeypatch.setattr(DataFrame, "toLocalIterator", lambda *a, **b: pytest.fail("reads reach the driver"))
    monkeypatch.setattr(topk, "PART_ROWS", 40)
    got = measures.block_io_all(p, w, 5, corners, 5)
    for mode in ("logical", "lru"):
        v = measures.block_io(index, queries, 5, mode, 5)
        assert got[mode] == (sum(v), max(v))


@pytest.mark.parametrize("far, batch, exclude", [(60, 1, True), (60, 3, True), (60, 1, False), (2, 1, True)])
def test_probes_are_picked_among_vectors_that_earlier_passes_brought(spark, monkeypatch, far, batch, exclude):
    p, w = generate.uniform(spark, 800).cache(), generate.uniform_prefs(spark, 3000).cache()
    run = lambda: [(x["wid"], x["sum_distance"] and round(x["sum_distance"], 9)) for x in probing.probe_select(p, w, 5, 4, 25, 50, batch=batch, exclude_used=exclude).probes]
    want, looks = run(), []
    monkeypatch.setattr(probing, "LOCAL_PREFS", 100)
    monkeypatch.setattr(probing, "FAR", far)
    inner = probing.Prefs._look
    monkeypatch.setattr(probing.Prefs, "_look", lambda self, d: looks.append(1) or inner(self, d))
    assert run() == want
    if far > 2 and exclude:
        assert len(looks) < (len(want) - 2) / batch


def test_first_rows_of_every_size(spark):
    from wideappeal.plans import workloads

    w = generate.uniform_prefs(spark, 50)
    got = workloads.firsts(w, "wid", [5, 20, 50])
    ids = sorted(r["wid"] for r in w.collect())
    assert [(n, sorted(r["wid"] for r in x.collect())) for n, x in got] == [(n, ids[:n]) for n in (5, 20, 50)]
    assert got[-1][1] is w


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_centroids_send_no_table_through_the_driver(spark):
    """Spark takes a cut table for as large as the file it comes from, and broadcast 9,000,000 pairs."""
    p, w = cut(generate.uniform(spark, 500)), cut(generate.uniform_prefs(spark, 400))
    pairs = cut(topk.forward_topk(p, w, 5).select("pid", "wid"))
    assert "Broadcast" not in plan(centroids.from_pairs(pairs, w))
    counted = w.withColumn("mult", F.lit(2).cast("long"))
    assert "Broadcast" not in plan(baselines.top_influential(p, counted, 5, 5, pairs=pairs))
    assert centroids.from_pairs(pairs, w).agg(F.sum("n")).first()[0] == 2000


def test_cover_joins_nothing(spark, monkeypatch):
    p, w = cut(generate.uniform(spark, 500)), cut(generate.uniform_prefs(spark, 400))
    pairs = cut(topk.forward_topk(p, w, 5).select("pid", "wid"))
    left: dict[int, set[int]] = {}
    for x in pairs.collect():
        left.setdefault(x["pid"], set()).add(x["wid"])
    want = []
    for _ in range(4):
        pid, n = min(((a, len(b)) for a, b in left.items() if b), key=lambda t: (-t[1], t[0]), default=(None, 0))
        if pid is None:
            break
        want.append((pid, n))
        gone = set(left[pid])
        left = {a: b - gone for a, b in left.items()}
    monkeypatch.setattr(DataFrame, "join", lambda *a, **b: pytest.fail("a join"))
    assert [(x["pid"], x["n_audience"]) for x in baselines.max_cover(p, w, 5, 4, pairs=pairs).orderBy("pos").collect()] == want


def test_cells_of_a_family_prune_for_all_preferences_once(spark, sf, monkeypatch):
    from wideappeal.operators import prune
    from wideappeal.plans import values

    cells = [values.Cell(f"q={q}", prefs="orders", m=2, q=q, k=3, r=3) for q in (40, 300, None)]
    apart = [c.row(spark, sf) for c in cells]
    made, inner, asked = [], prune.wanted, values.preferences
    monkeypatch.setattr(prune, "wanted", lambda *a, **b: made.append("wanted") or inner(*a, **b))
    monkeypatch.setattr(values, "preferences", lambda *a, **b: made.append("preferences") or asked(*a, **b))
    done: dict = {}
    assert [c.row(spark, sf, done) for c in cells] == apart
    assert sorted(made) == ["preferences", "wanted"]
    assert [x[2] for x in apart][:2] == [40, 300] and apart[2][2] == asked(spark, sf, "orders").count()
