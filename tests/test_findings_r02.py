"""What the findings of round 2 were about, on small tables."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.operators import centroids, measures, prune, reverse, topk
from wideappeal.sources import generate


def pairs(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


@pytest.fixture(scope="module")
def market(spark):
    return generate.uniform(spark, 5000).cache(), generate.uniform_prefs(spark, 300).cache()


@pytest.mark.parametrize("ties", ["strict", "inclusive"])
def test_window_and_blocks_see_pruned_products(market, monkeypatch, ties):
    p, w = market
    a, g = (df.orderBy(df.columns[0]).toPandas().to_numpy() for df in (p, w))
    s = g[:, 1:] @ a[:, 1:].T
    want = []
    for i in range(len(g)):
        order = np.lexsort((a[:, 0], -s[i]))
        last = s[i][order[4]]
        want += [(int(g[i, 0]), int(a[j, 0]), int(s[i, j])) for j in order if s[i, j] > last or s[i, j] == last and (ties == "inclusive" or j in order[:5])]
    seen = []
    inner = prune.skyband
    monkeypatch.setattr(prune, "skyband", lambda *x, **y: seen.append(1) or inner(*x, **y))
    for by in (topk.by_window, lambda *x: topk.by_blocks(*x, rows=700)):
        assert pairs(by(p, w, 5, ties), "wid", "pid", "score") == sorted(want)
    assert len(seen) == 2
    if ties == "strict":
        assert pairs(topk.by_lateral(p, w, 5), "wid", "pid", "score") == sorted(want)
        assert len(seen) == 3


@pytest.mark.parametrize("strategy", ["scan", "buffer"])
def test_products_that_lose_are_not_asked_for_and_preferences_come_in_blocks(market, monkeypatch, strategy):
    p, w = market
    want = pairs(reverse.audiences(p, w, 5), "pid", "wid")
    monkeypatch.setattr(reverse, "LOCAL_PREFS", 100)
    got = reverse._by_product(p, w, 5, None, "strict", strategy, counted=False)
    assert pairs(got.filter("wid IS NOT NULL"), "pid", "wid") == want
    assert got.select("pid").distinct().count() < 1000
    some = [want[0][0], want[-1][0], 1]
    assert pairs(reverse.audiences(p, w, 5, some, strategy=strategy), "pid", "wid") == [x for x in want if x[0] in some]
    counted = reverse.topk_calls(p, w, 5, strategy=strategy)
    assert counted.count() == 5000
    if strategy == "scan":
        assert counted.agg(F.sum("calls")).first()[0] == 5000 * 300


def test_reverse_scan_counts_all_products(market):
    p, w = market
    c, calls = centroids.by_reverse_counted(p, w, 5)
    assert calls == 5000 * 300
    assert pairs(c, "pid", "n") == pairs(centroids.candidates(p, w, 5), "pid", "n")


def test_dominance_join_beyond_its_size(market, monkeypatch):
    p, _ = market
    want = pairs(prune.skyband(p, 10, "strict", True), "pid")
    monkeypatch.setattr(prune, "SQL_PRODUCTS", 300)
    assert pairs(prune.skyband_sql(p, 10), "pid") == want


@pytest.mark.parametrize("n, k", [(5000, 10), (7, 10), (0, 3)])
def test_block_reads_of_any_number_of_products(spark, n, k):
    p, w = generate.uniform(spark, n), generate.uniform_prefs(spark, 200)
    index = topk.BlockIndex(p, 32)
    corners, found = topk.block_corners(p, 32)
    assert found == n and np.array_equal(corners, index.corner)
    reads = {r["wid"]: list(r["blocks"]) for r in topk.block_reads(p, w, k, corners, 8).collect()}
    queries = [(r["wid"], [r["g1"], r["g2"], r["g3"]]) for r in w.orderBy("wid").collect()]
    assert reads == {wid: index.top(g, k)[1] for wid, g in queries}
    got = measures.block_io_all(p, w, k, corners, 5)
    for mode in ("logical", "lru"):
        v = measures.block_io(index, [g for _, g in queries], k, mode, 5)
        assert got[mode] == (sum(v), max(v))


def duck(sf, sql):
    import duckdb

    con = duckdb.connect()
    for t in ("part", "customer", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con.execute(sql).fetchall()


@pytest.mark.parametrize("name", ["generated_others", "generated_source", "generated_uniform", "x0_market", "x0b_probing_trace", "x0c_picture"])
def test_moved_onto_given_tables(spark, sf, name):
    import __spark_entry__ as entry

    got = entry.queries()[name](spark, sf)
    if name in ("generated_others", "generated_source", "generated_uniform"):
        assert got.inputFiles()
    sql = entry.oracle_sql().get(name)
    if sql is None:
        assert [r["kind"] for r in got.collect()] == ["CO", "AC", "CL"]
    else:
        want = duck(sf, sql)
        assert len(want) and sorted(map(tuple, got.collect())) == sorted(want)


def test_drained_streams_never_pass_the_driver(spark, sf):
    import __spark_entry__ as entry

    from wideappeal.streaming import windows

    got = windows.drain(windows.sliding(windows.events_stream(spark, sf)), "sliding_r02")
    assert got.inputFiles()  # files of the tasks, no table in the driver's memory
    want = windows.sliding(windows.events_batch(spark, sf))
    assert got.count() == want.count() and got.exceptAll(want).isEmpty()
    sql = entry.oracle_sql()["stream_sliding_prefs"]
    assert sorted(map(tuple, entry.queries()["stream_sliding_prefs"](spark, sf).collect())) == sorted(duck(sf, sql))


def test_arrivals_that_take_an_audience_away(spark, sf, monkeypatch):
    """A product of the first choice that arrivals push out of every answer is judged by what had arrived."""
    from wideappeal.plans import workloads
    from wideappeal.sources import literals

    p = literals.frame(spark, [(i, 100 - i, 10 * i, 50) for i in range(9)] + [(19 + 10 * i, 5000 + i, 5000, 5000) for i in range(12)], "a")
    w = literals.frame(spark, [(i, 1 + i % 7, 1 + i % 5, 1 + i % 3) for i in range(100)], "g")
    monkeypatch.setattr(workloads, "P", lambda *a: p)
    monkeypatch.setattr(workloads, "W", lambda *a: w)
    got = workloads.x21_arrivals(spark, sf).collect()
    assert [r["step"] for r in got] == ["before", "products", "preferences", "rerun"] and all(r["diversity"] >= 0 for r in got)


@pytest.mark.parametrize("opened", [3, 1000])
def test_main_text_is_the_same_however_a_host_is_dealt(spark, opened):
    """Articles with a template on most pages, open pages that share runs with articles and each other, repeated and null ids."""
    from wideappeal.llm import html

    def run(tag, n):
        return " ".join(f"{tag}{i}" for i in range(n))

    rows = []
    for i in range(40):
        shared = run("template", 14) if i % 4 else run(f"pair{i // 8}", 12)
        body = f"<p>{run(f'own{i}x', 15)}</p><p>{shared}</p>"
        rows.append((i, "http://a.com/x", f"<article>{body}</article>" if i % opened or not i and opened > 99 else f"<div>{body}</div>"))
    rows += [(1, "http://a.com/y", rows[1][2]), (None, "http://a.com/z", rows[2][2]), (None, "http://a.com/z", rows[3][2]), (50, "http://b.org", rows[4][2])]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    get = lambda **how: sorted(((r["page_id"] or -1, r["url"], r["text"]) for r in html.extract(df, **how).collect()))
    whole = get()
    assert any("template0" not in t and t for _, _, t in whole)
    for part_bytes in (3000, 600):
        assert get(part_bytes=part_bytes) == whole


@pytest.mark.parametrize("c", [2, 40, 250, 3000])
def test_one_gibbs_pass_draws_whole_table_counts(c):
    """Wherever a dish of one restaurant starts, a single pass gives it the distribution of its exact conditional."""
    from wideappeal.llm import seating

    d, theta, p, others, n = 0.7, 2.0, 0.02, 40, 4000
    ratios, t = seating.Ratios(d), np.arange(1, c)
    log = np.append(0.0, np.cumsum(np.log(ratios(np.full(c - 1, c), t) * p * (theta + d * (others + t)))))
    share = np.exp(log - log.max())
    share /= share.sum()
    mean = share @ np.arange(1, c + 1)
    sd = np.sqrt(share @ (np.arange(1, c + 1) - mean) ** 2)
    for start in (1, c, max(1, c // 3)):
        got = seating.gibbs(np.full(n, c), np.full(n, start), np.full(n, p), np.arange(n), n, theta, ratios, np.random.default_rng(5), np.full(n, float(others)))
        assert abs(got.mean() - mean) < 5 * sd / np.sqrt(n) + 1e-9
        assert abs(got.std() - sd) < 0.1 * sd + 1e-9
        assert got.min() >= 1 and got.max() <= c


def test_copies_are_judged_once():
    """Tables of few distinct rows: the skyband and the best k are those of brute force, and distinct rows are scored once."""
    from wideappeal.functions import kernel

    rng = np.random.default_rng(3)
    a = rng.integers(0, 6, (60, 3))[rng.integers(0, 60, 900)].astype(float)
    pid, k = rng.permutation(900), 7
    ge = (a[:, None] >= a[None]).all(2)
    above = ge & ((a.sum(1)[:, None] > a.sum(1)[None]) | (pid[:, None] < pid[None]))
    assert sorted(kernel.skyband(pid, a, k, "strict", True)) == np.flatnonzero(above.sum(0) < k).tolist()
    g = rng.integers(1, 4, (50, 3)).astype(float)
    for n in (900, 5):
        tops = kernel.Tops(a[:n], k, "strict")
        assert tops.width <= 60
        for got, want in zip(tops(g), kernel.top(g, a[:n], k, "strict")):
            assert (got == want).all()


def test_skyband_meets_copies_in_one_partition(spark):
    """More products than a task may hold, but copies of few: pruned to the end, where a hash of ids would have stopped short."""
    rng = np.random.default_rng(6)
    few = rng.integers(0, 1000, (300, 3))
    p = spark.createDataFrame([(i, *map(int, few[i % 300])) for i in range(20000)], "pid long, a1 long, a2 long, a3 long")
    got = sorted(x["pid"] for x in prune.skyband(p, 30, "strict", True, 500).collect())
    pid, a = np.arange(20000), few[np.arange(20000) % 300]
    best = np.array([((few >= x).all(1) & (few.sum(1) > x.sum())).sum() for x in few])
    per = 30 - best * 30  # 66 copies each: one better row is enough
    assert got == [int(i) for i in pid if i // 300 < per[i % 300]] and len(a) > len(got)


def test_cells_of_a_family_share_what_does_not_differ(spark, monkeypatch):
    """Cells that differ in r only: candidates and the probe run are worked out once, rows are those of the cells alone."""
    from wideappeal.plans import values

    seen = []
    for module, name in ((values.centroids, "candidates"), (values.probing, "probe_select")):
        inner = getattr(module, name)
        monkeypatch.setattr(module, name, lambda *x, inner=inner, name=name, **y: seen.append(name) or inner(*x, **y))
    cells, done = [values.Cell(f"r={r}", r=r) for r in (3, 4)], {}
    rows = [c.row(spark, "/root/testdata/sf0.001", done) for c in cells]
    assert sorted(seen) == ["candidates", "probe_select"]
    assert rows[1] == cells[1].row(spark, "/root/testdata/sf0.001")


def plane(n: int, seed: int = 3):
    """Products that hardly outrank each other: near a plane, some of them twice, with a smaller id and with a larger one."""
    rng = np.random.default_rng(seed)
    x = rng.integers(1, 10_000, (n, 3))
    a = x * 10_000 // x.sum(1, keepdims=True) + rng.integers(0, 200, (n, 3))
    return np.concatenate([a, a[: n // 10]])[rng.permutation(n + n // 10)].astype(np.float64)


def answers(row, col, score, rank):
    return sorted(zip(row.tolist(), col.tolist(), score.tolist(), rank.tolist()))


@pytest.mark.parametrize("ties", ["strict", "inclusive"])
@pytest.mark.parametrize("copies", [1, 3])
def test_weights_near_each_other_look_at_few_products(monkeypatch, ties, copies):
    a, g = np.repeat(plane(3000), copies, 0), np.random.default_rng(4).integers(1, 10_000, (2000, 3)).astype(np.float64)
    want, looked, inner = answers(*kernel.top(g, a, 7, ties)), [], kernel.top
    monkeypatch.setattr(kernel, "top", lambda g, a, *x: looked.append(len(g) * len(a)) or inner(g, a, *x))
    tops = kernel.Tops(a, 7, ties)
    got = [np.concatenate(x) for x in zip(*tops.parts(g))]
    assert answers(*got) == want
    assert sum(looked) < 0.2 * len(g) * len(a)


@pytest.mark.parametrize("m", [1, 2, 4])
def test_parts_in_other_dimensions_and_with_weights_of_zero(m):
    rng = np.random.default_rng(m)
    a, g = rng.integers(0, 50, (400, m)).astype(np.float64), rng.integers(0, 5, (500, m)).astype(np.float64)
    for some in (g, g[g.sum(1) > 0]):
        for ties in ("strict", "inclusive"):
            got = [np.concatenate(x) for x in zip(*kernel.Tops(a, 3, ties).parts(some))]
            assert answers(*got) == answers(*kernel.top(some, a, 3, ties))


def test_products_that_hardly_outrank_each_other_are_pruned_by_cells(spark):
    a, g = plane(6000), np.random.default_rng(5).integers(0, 10_000, (3000, 3)) + [[0, 0, 1]]
    p = spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(a)], "pid long, a1 long, a2 long, a3 long").cache()
    w = spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(g)], "wid long, g1 long, g2 long, g3 long").cache()
    lo, hi = prune.boxes(w)
    assert len(lo) <= prune.MOST_CELLS and (lo <= hi).all()
    for ties in ("strict", "inclusive"):
        row, col, score, _ = kernel.top(g.astype(np.float64), a, 5, ties)
        kept = prune.by_cells(p, lo, hi, 5, 10)
        ids = {r["pid"] for r in kept.select("pid").collect()}
        assert set(col.tolist()) <= ids and len(ids) < 0.5 * len(a)
        assert pairs(topk.forward_topk(kept, w, 5, ties), "wid", "pid", "score") == sorted(zip(row.tolist(), col.tolist(), score.astype(int).tolist()))
    assert prune.boxes(w.withColumn("g3", F.lit(0).cast("long")).withColumn("g1", F.lit(0).cast("long")).withColumn("g2", F.lit(0).cast("long")))[0].size == 0


def test_hopeless_skyband_is_left_for_cells(spark, monkeypatch):
    a, g = plane(6000), np.random.default_rng(6).integers(1, 10_000, (500, 3))
    p = spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(a)], "pid long, a1 long, a2 long, a3 long").cache()
    w = spark.createDataFrame([(i, *map(int, x)) for i, x in enumerate(g)], "wid long, g1 long, g2 long, g3 long").cache()
    monkeypatch.setattr(prune, "TRIED", 1000)
    kept = prune.wanted(p, w, 5, local_most=2000)
    col = kernel.top(g.astype(np.float64), a, 5, "strict")[1]
    assert set(col.tolist()) <= {r["pid"] for r in kept.collect()} and kept.count() <= 2000


def test_known_audiences_serve_the_influential_and_the_covering(market):
    from wideappeal.operators import baselines

    p, w = market
    known = topk.forward_topk(p, w, 5).select("pid", "wid").cache()
    for by in (baselines.top_influential, baselines.max_cover):
        assert [tuple(r) for r in by(p.limit(0), w, 5, 3, pairs=known).collect()] == [tuple(r) for r in by(p, w, 5, 3).collect()]


def test_words_of_all_texts_are_hashed_at_once():
    """Equal words, A-Z lower-cased, have equal hashes and others have not; words end where texts do, at pieces of any size."""
    from wideappeal.llm.common import word_hashes

    rng = np.random.default_rng(7)
    texts = [bytes(rng.choice(list(b"aAbB \t\n\x0b\x0c\r.\xc3\xa9\x00"), n)) for n in rng.integers(0, 60, 400)] + [b"", b"x" * 300, b"X" * 300]
    sizes = np.array([len(t) if i % 7 or t else -1 for i, t in enumerate(texts)])
    words = [t.lower().split() for t in texts]
    for piece in (1 << 20, 50):
        h, n = word_hashes(b"".join(texts), sizes, piece)
        assert n.tolist() == [len(w) for w in words]
        seen = dict(zip([x for w in words for x in w], h.tolist()))
        assert [seen[x] for w in words for x in w] == h.tolist() and len(set(seen.values())) == len(seen)
    assert [len(x) for x in word_hashes(b"", np.array([-1, 0]))] == [0, 2]


def test_large_hosts_without_shared_windows_are_not_searched(spark):
    """Hosts of articles whose windows stand on few pages are left alone; open pages and hot buckets are looked at."""
    from wideappeal.llm import html

    rows = [("quiet", False, []), ("unknown", False, None), ("hot", False, [3]), ("open", True, []), ("open too", True, None)]
    hosts = spark.createDataFrame(rows, "large string, open boolean, hot array<long>")
    assert pairs(html.searched(hosts), "large") == [("hot",), ("open",), ("open too",)]
