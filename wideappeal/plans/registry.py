"""Registered queries of the methods: Spark callables and, where SQL can say it, DuckDB text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wideappeal.functions.distance import cosine_distance
from wideappeal.model import compress, dims_of
from wideappeal.operators import baselines, centroids, dispersion, maintain, measures, probing, prune, reverse, sets, topk
from wideappeal.operators.sampling import hash_sample
from wideappeal.plans import oracle as o
from wideappeal.plans.cut import cut
from wideappeal.plans.pipeline import diverse_products
from wideappeal.sources.fixtures import Duck, preference_sql, preferences, product_sql, products

K, R = 10, 5
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(fn):
        QUERIES[name or fn.__name__] = fn
        if sql is not None:
            ORACLES[name or fn.__name__] = sql
        return fn

    return add


def P(spark, d, kind="UN", m=3):
    return products(spark, d, kind, m)


def W(spark, d, kind="customers", m=3):
    return preferences(spark, d, kind, m)


def out_selection(df: DataFrame) -> DataFrame:
    return df.select(F.col("pos").cast("long").alias("pos"), "pid", "n_audience", F.round("gain", 6).alias("gain"))


def out_centroids(c: DataFrame) -> DataFrame:
    m = dims_of(c, "c")
    return c.select("pid", "n", *[F.round(f"c{i}", 6).alias(f"c{i}") for i in range(1, m + 1)])


def ans(df: DataFrame) -> DataFrame:
    return df.select("wid", "pid", "score", F.col("rk").cast("long").alias("rk"))


T_SQL = "WITH {b},\n{t}\nSELECT wid, pid, score::BIGINT AS score, rk::BIGINT AS rk FROM t"
BASE = o.base()
TOP = f"WITH {BASE},\n{o.top(K)}"
CENT = f"{TOP},\n{o.cent()}"
C_OUT = "SELECT pid, n::BIGINT AS n, round(c1, 6) AS c1, round(c2, 6) AS c2, round(c3, 6) AS c3 FROM c"
ONE = "(SELECT * FROM w ORDER BY wid LIMIT 1)"


# --- forward -------------------------------------------------------------------------------------------------
def _first_weights(spark, d):
    x = W(spark, d).orderBy("wid").limit(1).first()
    return [x["g1"], x["g2"], x["g3"]]


@query(f"WITH {BASE} SELECT pid, score::BIGINT AS score, rk::BIGINT AS rk FROM (SELECT p.pid, {o.score(3)} AS score, row_number() OVER (ORDER BY {o.score(3)} DESC, p.pid) AS rk FROM p, {ONE} w) WHERE rk <= {K}")
def topk_one(spark, d):
    return topk.topk_one(P(spark, d), _first_weights(spark, d), K).withColumn("rk", F.col("rk").cast("long"))


@query(T_SQL.format(b=BASE, t=o.top(K)))
def topk_all_strict(spark, d):
    return ans(topk.by_window(P(spark, d), W(spark, d), K, "strict"))


@query(T_SQL.format(b=o.base("TIE"), t=o.top(K, 3, "inclusive")))
def topk_all_inclusive(spark, d):
    return ans(topk.by_window(P(spark, d, "TIE"), W(spark, d), K, "inclusive"))


@query(T_SQL.format(b=o.base("TIE"), t=o.top(K)))
def topk_arrow(spark, d):
    return ans(topk.by_arrow(P(spark, d, "TIE"), W(spark, d), K))


@query(T_SQL.format(b=o.base("TIE"), t=o.top(K, 3, "inclusive")))
def topk_arrow_inclusive(spark, d):
    return ans(topk.by_arrow(P(spark, d, "TIE"), W(spark, d), K, "inclusive"))


@query(T_SQL.format(b=BASE, t=o.top(K)))
def topk_blocks(spark, d):
    return ans(topk.by_blocks(P(spark, d), W(spark, d), K, "strict", 700))


@query(TOP + " SELECT wid, pid, score::BIGINT AS score FROM t")
def topk_lateral_sql(spark, d):
    return topk.by_lateral(P(spark, d), W(spark, d), K)


@query(f"{TOP} SELECT wid, min(score)::BIGINT AS kth FROM t GROUP BY wid")
def topk_kth_score(spark, d):
    return topk.kth_scores(topk.forward_topk(P(spark, d), W(spark, d), K))


@query(f"WITH {BASE} SELECT pid, score::BIGINT AS score FROM (SELECT p.pid, {o.score(3)} AS score FROM p, {ONE} w ORDER BY score DESC, p.pid LIMIT {K})")
def topk_branch_and_bound(spark, d):
    got, _ = topk.BlockIndex(P(spark, d)).top(_first_weights(spark, d), K)
    return spark.createDataFrame(got, "pid long, score long")


# --- pruning -------------------------------------------------------------------------------------------------
_ABOVE = " AND ".join(f"q.a{i} >= p.a{i}" for i in (1, 2, 3))
_DIFF = " OR ".join(f"q.a{i} <> p.a{i}" for i in (1, 2, 3))


@query(f"WITH {BASE} SELECT p.pid FROM p WHERE (SELECT count(*) FROM p q WHERE {_ABOVE} AND ({_DIFF} OR q.pid < p.pid)) < {K}")
def skyband_k(spark, d):
    return prune.skyband(P(spark, d), K, "strict", True).select("pid")


@query(f"WITH {BASE} SELECT p.pid FROM p WHERE (SELECT count(*) FROM p q WHERE {_ABOVE} AND ({_DIFF} OR q.pid < p.pid)) < {K}")
def skyband_join(spark, d):
    return prune.skyband_sql(P(spark, d), K).select("pid")


@query(f"WITH {BASE} SELECT (pid // 128)::BIGINT AS block, count(*)::BIGINT AS n, max(a1) AS hi1, max(a2) AS hi2, max(a3) AS hi3 FROM p GROUP BY 1")
def block_bounds(spark, d):
    return topk.block_bounds(P(spark, d))


@query(f"WITH {o.base('UN', 'events', 2)} SELECT min(wid) AS wid, g1 // 1000 AS g1, g2 // 1000 AS g2, count(*)::BIGINT AS mult FROM w GROUP BY 2, 3")
def dedup_prefs(spark, d):
    w = W(spark, d, "events", 2).select("wid", F.expr("g1 div 1000").alias("g1"), F.expr("g2 div 1000").alias("g2"))
    return compress(w)


# --- audiences -----------------------------------------------------------------------------------------------
_BEST = "(SELECT pid FROM t GROUP BY pid ORDER BY count(*) DESC, pid LIMIT 1)"


def _best(spark, d):
    return baselines.top_influential(P(spark, d), W(spark, d), K, 1).first()["pid"]


@query(f"{TOP}, q AS (SELECT * FROM p WHERE pid = {_BEST}) SELECT w.wid FROM w, q WHERE (SELECT count(*) FROM p WHERE {o.score(3)} > {o.score(3, 'q')}) < {K}")
def audience_one(spark, d):
    return reverse.audience(P(spark, d), W(spark, d), K, _best(spark, d))


@query(f"WITH {BASE} SELECT w.wid FROM w WHERE (SELECT count(*) FROM p WHERE {o.score(3)} > 9000 * w.g1 + 9000 * w.g2 + 7000 * w.g3) < {K}")
def audience_new_point(spark, d):
    return reverse.audience(P(spark, d), W(spark, d), K, point=(9000, 9000, 7000))


@query(f"{TOP} SELECT pid, wid FROM t")
def audience_batch(spark, d):
    return reverse.audiences(P(spark, d), W(spark, d), K)


@query(f"{TOP} SELECT pid, wid FROM t")
def audience_cells(spark, d):
    return reverse.audiences(P(spark, d), W(spark, d), K, strategy="cells")


@query(f"{TOP} SELECT pid, wid FROM t")
def audience_scan(spark, d):
    return reverse.audiences(P(spark, d), W(spark, d), K, strategy="scan")


@query(f"{TOP} SELECT pid, wid FROM t")
def audience_buffer(spark, d):
    return reverse.audiences(P(spark, d), W(spark, d), K, strategy="buffer")


@query(f"{TOP} SELECT pid, count(*)::BIGINT AS n FROM t GROUP BY pid")
def influence_scores(spark, d):
    return reverse.audience_size(P(spark, d), W(spark, d), K)


@query(f"{TOP} SELECT pid, count(*)::BIGINT AS n FROM t GROUP BY pid ORDER BY n DESC, pid LIMIT {R}")
def influence_topr(spark, d):
    return baselines.top_influential(P(spark, d), W(spark, d), K, R)


@query(f"{TOP} SELECT pid FROM p WHERE pid NOT IN (SELECT pid FROM t)")
def no_audience_products(spark, d):
    return reverse.no_audience(P(spark, d), W(spark, d), K)


# --- centroids: one oracle, all routes -----------------------------------------------------------------------
@query(f"{CENT} {C_OUT}")
def centroid_forward(spark, d):
    return out_centroids(centroids.candidates(P(spark, d), W(spark, d), K))


@query(f"{CENT} {C_OUT}")
def centroid_window(spark, d):
    return out_centroids(centroids.by_forward_scan(P(spark, d), W(spark, d), K, strategy="window"))


@query(f"{CENT} {C_OUT}")
def centroid_arrow(spark, d):
    return out_centroids(centroids.by_forward_scan(P(spark, d), W(spark, d), K, strategy="fused"))


@query(f"{CENT} {C_OUT}")
def centroid_reverse(spark, d):
    return out_centroids(centroids.by_reverse_scan(P(spark, d), W(spark, d), K))


@query(f"{CENT} {C_OUT}")
def centroid_cells(spark, d):
    return out_centroids(centroids.by_reverse_scan(P(spark, d), W(spark, d), K, strategy="cells"))


@query(f"{CENT} {C_OUT}")
def centroid_influence(spark, d):
    return out_centroids(centroids.by_influence_scan(P(spark, d), W(spark, d), K)[0])


@query(f"WITH {o.base('PRT', 'customers', 6)},\n{o.top(30, 6)},\n{o.cent(6)} SELECT pid, n::BIGINT AS n, {', '.join(f'round(c{i}, 6) AS c{i}' for i in range(1, 7))} FROM c")
def centroid_profile_m6(spark, d):
    return out_centroids(centroids.candidates(P(spark, d, "PRT", 6), W(spark, d, m=6), 30))


# --- distances -----------------------------------------------------------------------------------------------
_CD = "1 - (a.c1*b.c1 + a.c2*b.c2 + a.c3*b.c3) / (sqrt(a.c1*a.c1 + a.c2*a.c2 + a.c3*a.c3) * sqrt(b.c1*b.c1 + b.c2*b.c2 + b.c3*b.c3))"


@query(f"{CENT} SELECT a.pid AS p, b.pid AS q, round({_CD}, 6) AS d FROM c a JOIN c b ON a.pid < b.pid ORDER BY round({_CD}, 9) DESC, p, q LIMIT 20", "cosine_pairs_topN")
def cosine_pairs_topn(spark, d):
    c = centroids.candidates(P(spark, d), W(spark, d), K)
    got = dispersion.pairwise(c)
    return got.orderBy(F.desc(F.round("d", 9)), "p", "q").limit(20).select("p", "q", F.round("d", 6).alias("d"))


@query(f"{CENT} SELECT pid, round(u1, 6) AS u1, round(u2, 6) AS u2, round(u3, 6) AS u3 FROM c")
def unit_centroids(spark, d):
    c = centroids.candidates(P(spark, d), W(spark, d), K)
    return c.select("pid", *[F.round(f"u{i}", 6).alias(f"u{i}") for i in (1, 2, 3)])


_INTER = f"{TOP}, n AS (SELECT pid, count(*) AS n FROM t GROUP BY pid), i AS (SELECT a.pid AS p, b.pid AS q, count(*) AS i FROM t a JOIN t b ON a.wid = b.wid AND a.pid < b.pid GROUP BY 1, 2)"
_SETS = {"jaccard": "1 - i::DOUBLE/(x.n + y.n - i)", "dice": "1 - 2.0*i/(x.n + y.n)", "overlap": "1 - i::DOUBLE/least(x.n, y.n)", "ochiai": "1 - i/sqrt(x.n::DOUBLE*y.n)"}


def _pairs(spark, d):
    return topk.forward_topk(P(spark, d), W(spark, d), K).select("pid", "wid")


def _set_query(measure):
    def run(spark, d):
        return sets.set_distances(_pairs(spark, d), measure).select("p", "q", F.round("d", 6).alias("d"))

    sql = f"{_INTER} SELECT p, q, round({_SETS[measure]}, 6) AS d FROM i JOIN n x ON x.pid = p JOIN n y ON y.pid = q"
    query(sql, f"{measure}_pairs")(run)


for _m in _SETS:
    _set_query(_m)


@query(f"{_INTER} SELECT p, q, round({_SETS['jaccard']}, 6) AS d FROM i JOIN n x ON x.pid = p JOIN n y ON y.pid = q")
def user_measure_pairs(spark, d):
    def mine(a, b):
        x, y = set(a), set(b)
        return 1 - len(x & y) / len(x | y)

    return sets.set_distances(_pairs(spark, d), mine).select("p", "q", F.round("d", 6).alias("d"))


@query()
def jaccard_sketch(spark, d):
    """Sketch estimates beside exact Jaccard distances (rows only: hash functions differ between engines)."""
    pairs = _pairs(spark, d)
    sk = sets.sketch(pairs, 128).select("pid", "sketch")
    near = sets.set_distances(pairs, "jaccard")
    both = near.join(sk.select(F.col("pid").alias("p"), F.col("sketch").alias("sketch_a")), "p").join(sk.select(F.col("pid").alias("q"), F.col("sketch").alias("sketch_b")), "q")
    return both.select("p", "q", F.round("d", 6).alias("d"), sets.sketch_distance().alias("estimate"))


@query(f"WITH {BASE}, x AS (SELECT wid, g1, g2, g3, sqrt((g1*g1 + g2*g2 + g3*g3)::DOUBLE) AS l FROM w) SELECT round(max(1 - (a.g1*b.g1 + a.g2*b.g2 + a.g3*b.g3)/(a.l*b.l)), 6) AS bound FROM x a JOIN x b ON a.wid < b.wid")
def weight_distance_bound(spark, d):
    return spark.createDataFrame([(round(measures.upper_bound(W(spark, d)), 6),)], "bound double")


# --- selection -----------------------------------------------------------------------------------------------
@query(f"{CENT} SELECT a.pid AS p, b.pid AS q, round(1 - {o.dot('a', 'b', 3)}, 6) AS d FROM c a JOIN c b ON a.pid < b.pid ORDER BY round(1 - {o.dot('a', 'b', 3)}, 9) DESC, p, q LIMIT 1")
def seed_pair_centroids(spark, d):
    return dispersion.farthest_pair_sql(centroids.candidates(P(spark, d), W(spark, d), K)).select("p", "q", F.round("d", 6).alias("d"))


def _greedy(name, r, kind="UN", prefs="customers", m=3, k=K, **how):
    def run(spark, d):
        return out_selection(dispersion.greedy(centroids.candidates(P(spark, d, kind, m), W(spark, d, prefs, m), k), r, **how))

    query(f"WITH {o.base(kind, prefs, m)},\n{o.top(k, m)},\n{o.cent(m)},\n{o.greedy(r, m)}\n{o.selection(r)}", name)(run)


_greedy("greedy_r5", 5)
_greedy("greedy_r10", 10)
_greedy("greedy_plain_mode", 4, mode="plain", where="cluster")
_greedy("greedy_accumulate_mode", 5, mode="accumulate", where="cluster")
_greedy("greedy_dot_cluster", 5, mode="dot", where="cluster")
for _kind in ("CO", "AC", "ACplane", "CL", "PRT", "TIE", "EMB", "OFF"):
    _greedy(f"greedy_{_kind.lower()}_r5", 5, _kind)
for _mm in (4, 5, 6):
    _greedy(f"greedy_m{_mm}_r5", 5, "UN", "customers", _mm)
_greedy("greedy_observed_r5", 5, "PRT", "observed")
_greedy("greedy_events_r5", 5, "PRT", "events", 5)
_greedy("greedy_supplier_k5_r4", 4, "SUP", k=5)


@query(f"{CENT},\n{o.greedy(R)}\n{o.selection(R)}")
def pipeline_full(spark, d):
    return out_selection(diverse_products(P(spark, d), W(spark, d), K, R, s=None).selection)


def _sampled_sql():
    key = "('0x' || substr(md5('s:7:' || CAST(pid AS VARCHAR)), 1, 7))::BIGINT"
    chain = o.greedy(R).replace("FROM c a JOIN c b", "FROM cs a JOIN cs b", 1)
    return f"{CENT},\ncs AS (SELECT c.* FROM c JOIN (SELECT pid FROM c ORDER BY {key}, pid LIMIT 30) USING (pid)),\n{chain}\n{o.selection(R)}"


@query(_sampled_sql())
def greedy_seed_sample(spark, d):
    return out_selection(dispersion.greedy(centroids.candidates(P(spark, d), W(spark, d), K), R, sample=30, seed=7))


def _exact_sql(kind, k, r):
    tables = ", ".join(f"c x{i}" for i in range(r))
    order = " AND ".join(f"x{i}.pid < x{i + 1}.pid" for i in range(r - 1))
    value = " + ".join(f"round(1 - {o.dot(f'x{i}', f'x{j}', 3)}, 12)" for i in range(r) for j in range(i + 1, r))
    ids = ", ".join(f"x{i}.pid" for i in range(r))
    best = f"SELECT {', '.join(f'x{i}.pid AS p{i}' for i in range(r))}, {value} AS v FROM {tables} WHERE {order} ORDER BY round({value}, 9) DESC, {ids} LIMIT 1"
    rows = " UNION ALL ".join(f"SELECT {i + 1} AS pos, p{i} AS pid, v FROM best" for i in range(r))
    return f"WITH {o.base(kind)},\n{o.top(k)},\n{o.cent()},\nbest AS MATERIALIZED ({best})\nSELECT pos::BIGINT AS pos, pid, round(v * 2 / {r * (r - 1)}, 6) AS value FROM ({rows})"


def _exact(name, kind, k, r):
    def run(spark, d):
        got = dispersion.exact(centroids.candidates(P(spark, d, kind), W(spark, d), k), r)
        return got.select(F.col("pos").cast("long").alias("pos"), "pid", F.round("value", 6).alias("value"))

    query(_exact_sql(kind, k, r), name)(run)


_exact("exact_r3", "UN", K, 3)
_exact("exact_r4_supplier", "SUP", 5, 4)


def _sets_sql(measure):
    return f"{_INTER},\n{o.greedy_sets(4, _SETS[measure].replace('i::', 'i.i::').replace('*i/', '*i.i/').replace('- i)', '- i.i)').replace('- i/', '- i.i/'))}\n{o.selection(4, 'n', 'sj')}"


@query(_sets_sql("jaccard"))
def greedy_jaccard_r4(spark, d):
    return out_selection(sets.greedy_sets(_pairs(spark, d), 4, "jaccard"))


@query(_sets_sql("dice"))
def greedy_dice_r4(spark, d):
    return out_selection(sets.greedy_sets(_pairs(spark, d), 4, "dice"))


# --- probing -------------------------------------------------------------------------------------------------
def _probe_sql(probes, r, s, tail, growth="listing"):
    return f"{TOP},\n{o.probing(probes, r, K, s, 3, 0, growth)}\n{tail}"


def _state(spark, d, probes, r, s, **how):
    return probing.probe_select(P(spark, d), W(spark, d), K, r, probes, s, **how)


@query(_probe_sql(2, 2, 100, "SELECT i::BIGINT AS i, wid FROM probe2"))
def probe_seed_pair(spark, d):
    return _state(spark, d, 2, 2, 100).log(spark).select(F.col("i").cast("long").alias("i"), "wid")


@query(_probe_sql(6, 3, 100, "SELECT i::BIGINT AS i, wid, round(total, 6) AS sum_distance FROM probe6"))
def probe_next(spark, d):
    return _state(spark, d, 6, 3, 100).log(spark).select(F.col("i").cast("long").alias("i"), "wid", F.round("sum_distance", 6).alias("sum_distance"))


@query(_probe_sql(6, 3, 100, "SELECT i::BIGINT AS i, wid, round(total, 6) AS sum_distance FROM probe6"))
def probe_next_cluster(spark, d):
    return _state(spark, d, 6, 3, 100, where="cluster").log(spark).select(F.col("i").cast("long").alias("i"), "wid", F.round("sum_distance", 6).alias("sum_distance"))


@query(_probe_sql(6, 3, 100, o.selection(3, "pc6", "sel6_")))
def probe_select_r3_p6(spark, d):
    return out_selection(_state(spark, d, 6, 3, 100).selection(spark))


@query(_probe_sql(6, 4, 100, o.selection(4, "pc6", "sel6_"), "prose"))
def probe_select_prose_r4_p6(spark, d):
    return out_selection(_state(spark, d, 6, 4, 100, growth="prose").selection(spark))


@query(_probe_sql(6, 3, 100, "SELECT pid, n::BIGINT AS n, round(c1, 6) AS c1, round(c2, 6) AS c2, round(c3, 6) AS c3 FROM pc6"))
def probe_centroids_p6(spark, d):
    return out_centroids(_state(spark, d, 6, 3, 100).centroid_frame(spark))


@query(_probe_sql(6, 3, 100, "SELECT round(avg(1 - (a.u1*b.u1 + a.u2*b.u2 + a.u3*b.u3)), 6) AS diversity FROM (SELECT c.* FROM c JOIN sel6_3 USING (pid)) a JOIN (SELECT c.* FROM c JOIN sel6_3 USING (pid)) b ON a.pid < b.pid").replace("\nSELECT", f",\n{o.cent()}\nSELECT", 1))
def probe_true_diversity(spark, d):
    st = _state(spark, d, 6, 3, 100)
    return spark.createDataFrame([(round(measures.true_diversity(st.chosen, P(spark, d), W(spark, d), K), 6),)], "diversity double")


@query()
def probe_listing_vs_prose(spark, d):
    rows = [(g, i + 1, p) for g in ("listing", "prose") for i, p in enumerate(_state(spark, d, 20, 5, 100, growth=g).chosen)]
    return spark.createDataFrame(rows, "growth string, pos int, pid long")


@query()
def probe_variants(spark, d):
    """True diversity of the variants of a run of 30 probes."""
    p, w, rows = P(spark, d), W(spark, d), []
    for name, how in (("default", {}), ("repeats_allowed", {"exclude_used": False}), ("next_by_id", {"next_by": "first"}), ("batch_5", {"batch": 5}), ("no_seed_sample", {"s": None})):
        st = probing.probe_select(p, w, K, R, 30, **({"s": 100} | how))
        rows.append((name, len({x["wid"] for x in st.probes}), round(measures.true_diversity(st.chosen, p, w, K), 6)))
    return spark.createDataFrame(rows, "variant string, distinct_probes int, diversity double")


@query()
def probe_jaccard(spark, d):
    st = _state(spark, d, 20, 4, 100, distance="jaccard")
    return out_selection(st.selection(spark))


# --- measures ------------------------------------------------------------------------------------------------
_PAIRS_SEL = f"(SELECT c.* FROM c JOIN sel{R} USING (pid))"


@query(f"{CENT},\n{o.greedy(R)}\nSELECT round(avg(1 - {o.dot('a', 'b', 3)}), 6) AS diversity FROM {_PAIRS_SEL} a JOIN {_PAIRS_SEL} b ON a.pid < b.pid")
def diversity_value(spark, d):
    c = centroids.candidates(P(spark, d), W(spark, d), K)
    ids = [x["pid"] for x in dispersion.greedy(c, R).collect()]
    return spark.createDataFrame([(round(measures.diversity(c, ids), 6),)], "diversity double")


@query(f"{CENT},\n{o.greedy(R)}\nSELECT round(sum(gain), 6) AS dispersion_sum FROM sel{R}")
def dispersion_sum(spark, d):
    c = centroids.candidates(P(spark, d), W(spark, d), K)
    ids = [x["pid"] for x in dispersion.greedy(c, R).collect()]
    return spark.createDataFrame([(round(measures.dispersion_sum(c, ids), 6),)], "dispersion_sum double")


@query()
def gap_table(spark, d):
    """Greedy against the optimum for r = 3, and probing against both."""
    p, w = P(spark, d), W(spark, d)
    c = centroids.candidates(p, w, K)
    best = dispersion.exact(c, 3).first()["value"]
    g = measures.diversity(c, [x["pid"] for x in dispersion.greedy(c, 3).collect()])
    t = measures.true_diversity(probing.probe_select(p, w, K, 3, 30, 100).chosen, p, w, K)
    rows = [("optimum", best, 0.0), ("full", g, measures.gap(best, g)), ("probe", t, measures.gap(best, t))]
    return spark.createDataFrame([(a, round(b, 6), round(x, 6)) for a, b, x in rows], "method string, diversity double, gap double")


@query(f"{CENT},\n{o.greedy(R)}\nSELECT count(DISTINCT wid)::BIGINT AS customers FROM t WHERE pid IN (SELECT pid FROM sel{R})")
def coverage(spark, d):
    p, w = P(spark, d), W(spark, d)
    ids = [x["pid"] for x in dispersion.greedy(centroids.candidates(p, w, K), R).collect()]
    return measures.coverage(topk.forward_topk(p, w, K).select("pid", "wid"), ids)


@query(f"{TOP} SELECT (SELECT count(*) FROM p)::BIGINT AS products, count(DISTINCT pid)::BIGINT AS candidates, ((SELECT count(*) FROM p) - count(DISTINCT pid))::BIGINT AS empty_audiences FROM t")
def candidate_counts(spark, d):
    p = P(spark, d)
    return measures.candidate_counts(p, centroids.candidates(p, W(spark, d), K))


@query()
def block_io(spark, d):
    """Block reads of the queries of all customers on the offers: all visits, and what a buffer of 100 blocks misses."""
    p = cut(P(spark, d, "OFF"))
    corners, _ = topk.block_corners(p)
    got = measures.block_io_all(p, W(spark, d), K, corners, 100)
    rows = [(mode, *got[mode], len(corners)) for mode in ("logical", "lru")]
    return spark.createDataFrame([(a, int(b), int(c), int(e)) for a, b, c, e in rows], "mode string, reads long, most long, blocks long")


@query(f"{TOP} SELECT 'forward' AS route, count(DISTINCT wid)::BIGINT AS calls FROM t UNION ALL SELECT 'probe', 30 UNION ALL SELECT 'reverse', (SELECT count(*) FROM p) * (SELECT count(*) FROM w)")
def topk_calls(spark, d):
    p, w = P(spark, d), W(spark, d)
    n = [("forward", measures.topk_calls("forward", p, w, K)), ("probe", measures.topk_calls("probe", p, w, K, 30)), ("reverse", measures.topk_calls("reverse", p, w, K))]
    return spark.createDataFrame([(a, int(b)) for a, b in n], "route string, calls long")


# --- baselines -----------------------------------------------------------------------------------------------
@query()
def attribute_diverse_r5(spark, d):
    return baselines.attribute_diverse(P(spark, d), R).withColumn("gain", F.round("gain", 6))


@query()
def attribute_cosine_r5(spark, d):
    return baselines.attribute_diverse(P(spark, d), R, "cosine").withColumn("gain", F.round("gain", 6))


@query(f"{TOP} SELECT pid FROM (SELECT DISTINCT pid FROM t) ORDER BY ('0x' || substr(md5('s:0:' || CAST(pid AS VARCHAR)), 1, 7))::BIGINT, pid LIMIT {R}")
def random_pick_r5(spark, d):
    return baselines.random_pick(centroids.candidates(P(spark, d), W(spark, d), K), R)


def _cover_sql(r):
    out = ["cov0 AS (SELECT NULL::BIGINT AS pos, NULL::BIGINT AS pid, NULL::BIGINT AS n WHERE false)"]
    for i in range(1, r + 1):
        out.append(f"cov{i} AS MATERIALIZED (SELECT * FROM cov{i - 1} UNION ALL (SELECT {i}, pid, count(*) FROM t WHERE wid NOT IN (SELECT wid FROM t WHERE pid IN (SELECT pid FROM cov{i - 1})) GROUP BY pid ORDER BY count(*) DESC, pid LIMIT 1))")
    return f"{TOP},\n" + ",\n".join(out) + f"\nSELECT pos::BIGINT AS pos, pid, n::BIGINT AS n_audience, n::DOUBLE AS gain FROM cov{r}"


@query(_cover_sql(R))
def max_cover_r5(spark, d):
    return out_selection(baselines.max_cover(P(spark, d), W(spark, d), K, R))


# --- upkeep --------------------------------------------------------------------------------------------------
_OLD, _NEW = "WHERE pid % 10 <> 9", "WHERE pid % 10 = 9"


def _base_state(spark, d, probes=6, r=3):
    p = P(spark, d)
    return probing.probe_select(p.filter("pid % 10 <> 9"), W(spark, d), K, r, probes, 100), p.filter("pid % 10 = 9"), p


_UP = f"WITH {o.base(where_p=_OLD)},\n{o.top(K)},\n{o.probing(6, 3, K, 100)},\nnp AS MATERIALIZED (SELECT * FROM ({product_sql('UN', 3, Duck)}) {_NEW}),\nallp AS (SELECT * FROM p UNION ALL SELECT * FROM np)"
_AFTER = f"ta AS MATERIALIZED (SELECT wid, pid FROM (SELECT w.wid, p.pid, row_number() OVER (PARTITION BY w.wid ORDER BY {o.score(3)} DESC, p.pid) AS rk FROM probe6 JOIN w USING (wid) CROSS JOIN allp p) WHERE rk <= {K})"


@query(f"{_UP} SELECT n.pid, w.wid FROM np n, probe6 JOIN w USING (wid) JOIN (SELECT wid, min(score) AS kth FROM t GROUP BY wid) k USING (wid), LATERAL (SELECT max(pid) AS kp FROM t WHERE t.wid = w.wid AND t.rk = {K}) z WHERE {o.score(3, 'n')} > kth OR ({o.score(3, 'n')} = kth AND n.pid < kp)")
def insert_products_affected(spark, d):
    st, new, _ = _base_state(spark, d)
    return maintain.affected(st, new).select("pid", "wid")


@query(f"{_UP},\n{_AFTER},\n{o.cent(3, 'ta', 'ca')} SELECT pid, n::BIGINT AS n, round(c1, 6) AS c1, round(c2, 6) AS c2, round(c3, 6) AS c3 FROM ca")
def insert_products_centroids(spark, d):
    st, new, _ = _base_state(spark, d)
    return out_centroids(maintain.insert_products(st, new)[0].centroid_frame(spark))


_GREEDY_AFTER = o.greedy(3, 3, "ca", "sela")


@query(f"{_UP},\n{_AFTER},\n{o.cent(3, 'ta', 'ca')},\n{_GREEDY_AFTER}\n{o.selection(3, 'ca', 'sela')}")
def insert_products_selection(spark, d):
    st, new, _ = _base_state(spark, d)
    return out_selection(maintain.insert_products(st, new)[0].selection(spark))


_PREF_BASE = f"WITH {o.base(where_w='WHERE wid % 10 <> 9')},\n{o.top(K)},\n{o.probing(6, 3, K, 100)},\nnw AS (SELECT * FROM ({preference_sql('customers', 3, Duck)}) WHERE wid % 10 = 9)"


@query(_PREF_BASE + f", nu AS (SELECT wid, {', '.join(f'g{i}/sqrt((g1*g1 + g2*g2 + g3*g3)::DOUBLE) AS u{i}' for i in (1, 2, 3))} FROM nw), s AS (SELECT x.wid, sum(1 - {o.dot('x', 'y', 3)}) AS total FROM nu x, (SELECT pc6.* FROM sel6_3 JOIN pc6 USING (pid)) y GROUP BY x.wid) SELECT wid, round(total, 6) AS total FROM s WHERE round(total, 9) > (SELECT round(min(total), 9) FROM probe6 WHERE i > 3)")
def insert_prefs_filter(spark, d):
    w = W(spark, d)
    st = probing.probe_select(P(spark, d), w.filter("wid % 10 <> 9"), K, 3, 6, 100)
    return maintain.passing_preferences(st, w.filter("wid % 10 = 9"), "full").select("wid", F.round("total", 6).alias("total"))


@query()
def insert_prefs_state(spark, d):
    w, rows = W(spark, d), []
    st = probing.probe_select(P(spark, d), w.filter("wid % 10 <> 9"), K, R, 40, 100)
    for t in ("paper", "full", "mean"):
        after, asked = maintain.insert_preferences(st, w.filter("wid % 10 = 9"), P(spark, d), t)
        rows.append((t, asked, len(after.sums), round(sum(after.gains), 6)))
    return spark.createDataFrame(rows, "threshold string, asked long, candidates long, dispersion double")


@query(f"{_UP},\n{_AFTER},\n{o.cent(3, 'ta', 'ca')} SELECT round(avg(v), 6) AS mean_cosine, round(min(v), 6) AS min_cosine, count(*)::BIGINT AS products FROM (SELECT coalesce({o.dot('x', 'y', 3)}, 0) AS v FROM pc6 x FULL JOIN ca y ON x.pid = y.pid)")
def drift(spark, d):
    st, new, _ = _base_state(spark, d)
    got = maintain.drift(st.centroid_frame(spark), maintain.insert_products(st, new)[0].centroid_frame(spark))
    return got.select(F.round("mean_cosine", 6).alias("mean_cosine"), F.round("min_cosine", 6).alias("min_cosine"), "products")


_LEFT = f"td AS MATERIALIZED (SELECT wid, pid FROM (SELECT w.wid, p.pid, row_number() OVER (PARTITION BY w.wid ORDER BY {o.score(3)} DESC, p.pid) AS rk FROM probe6 JOIN w USING (wid) CROSS JOIN (SELECT * FROM p WHERE pid NOT IN (SELECT pid FROM sel6_3 WHERE pos = 1)) p) WHERE rk <= {K})"


@query(_probe_sql(6, 3, 100, "SELECT 1").replace("\nSELECT 1", f",\n{_LEFT},\n{o.cent(3, 'td', 'cd')} SELECT pid, n::BIGINT AS n, round(c1, 6) AS c1, round(c2, 6) AS c2, round(c3, 6) AS c3 FROM cd"))
def delete_products_state(spark, d):
    p = P(spark, d)
    st = probing.probe_select(p, W(spark, d), K, 3, 6, 100)
    return out_centroids(maintain.delete_products(st, [st.chosen[0]], p)[0].centroid_frame(spark))


@query(_probe_sql(8, 3, 100, "SELECT 1").replace("\nSELECT 1", f",\ntg AS MATERIALIZED (SELECT wid, pid FROM pt8 WHERE wid NOT IN (SELECT wid FROM probe8 WHERE i = 4)),\n{o.cent(3, 'tg', 'cg')} SELECT pid, n::BIGINT AS n, round(c1, 6) AS c1, round(c2, 6) AS c2, round(c3, 6) AS c3 FROM cg"))
def delete_preferences_state(spark, d):
    st = _state(spark, d, 8, 3, 100)
    return out_centroids(maintain.delete_preferences(st, [st.probes[3]["wid"]])[0].centroid_frame(spark))


@query(f"WITH {BASE}, a AS (SELECT * FROM w ORDER BY wid LIMIT 3) SELECT a.wid AS v, w.wid, round(1 - (a.g1*w.g1 + a.g2*w.g2 + a.g3*w.g3)/(sqrt((a.g1*a.g1 + a.g2*a.g2 + a.g3*a.g3)::DOUBLE)*sqrt((w.g1*w.g1 + w.g2*w.g2 + w.g3*w.g3)::DOUBLE)), 6) AS d FROM a, w")
def weight_distances(spark, d):
    w = W(spark, d)
    a = F.broadcast(w.orderBy("wid").limit(3).select(F.col("wid").alias("v"), *[F.col(f"g{i}").alias(f"h{i}") for i in (1, 2, 3)]))
    return w.crossJoin(a).select("v", "wid", F.round(cosine_distance(3, "h", "g"), 6).alias("d"))


def entry(spark: SparkSession, d: str) -> DataFrame:
    return diverse_products(P(spark, d), W(spark, d), K, R, s=None).selection
