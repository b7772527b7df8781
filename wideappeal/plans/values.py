"""What the experiments find, without what they cost: for every cell of a family the candidates, the diversity of the full
route and that of a short probe-guided run, each beside DuckDB text that reaches them by dominance joins and window ranks."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from wideappeal.operators import baselines, centroids, dispersion, measures, probing, prune, sets, topk
from wideappeal.plans import oracle as o
from wideappeal.plans.cut import cut
from wideappeal.sources.fixtures import Duck, preference_sql, preferences, product_sql, products

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


@dataclass
class Cell:
    """One cell: products of a kind (its first n by id, if given) and preferences (their first q)."""

    label: str
    kind: str = "UN"
    prefs: str = "customers"
    m: int = 3
    n: int | None = None
    q: int | None = None
    k: int = 10
    r: int = 5
    probes: int = 30
    probe_r: int = 5
    s: int = 40

    def products(self, spark, d):
        p = products(spark, d, self.kind, self.m)
        return cut(p if self.n is None else p.orderBy("pid").limit(self.n))

    def preferences(self, spark, d):
        return cut(preferences(spark, d, self.prefs, self.m))

    def row(self, spark, d, done=None):
        """done: what earlier cells of the family worked out; what does not depend on their difference is not done again."""
        done = {} if done is None else done

        def once(make, *key):
            if key not in done:
                done[key] = make()
            return done[key]

        some, where = (self.kind, self.prefs, self.m, self.n), (self.kind, self.prefs, self.m, self.n, self.q)
        p, n_p = once(lambda: (x := self.products(spark, d), x.count()), "products", self.kind, self.m, self.n)
        whole, n_w = once(lambda: (x := self.preferences(spark, d), x.count()), "preferences", self.prefs, self.m)
        w = whole
        if self.q is not None and self.q < n_w:
            w, n_w = once(lambda: (x := cut(whole.orderBy("wid").limit(self.q)), x.count()), "preferences", self.prefs, self.m, self.q)
        few = once(lambda: prune.wanted(p, whole, self.k), "wanted", self.k, *some)  # what some of all may want holds what some of a few may
        c, n_c = once(lambda: (x := cut(centroids.candidates(few, w, self.k, pruned=False)), x.count()), "candidates", self.k, *where)
        full = measures.diversity(c, [x["pid"] for x in dispersion.greedy(c, self.r).collect()])
        probed = (self.k, self.probe_r, self.probes, self.s)
        chosen = once(lambda: probing.probe_select(few, w, *probed[:3], self.s, 0, pruned=False).chosen, "probe", *probed, *where)
        return (self.label, n_p, n_w, n_c, round(full, 6), round(measures.diversity(c, chosen), 6))

    def sql(self) -> str:
        mean = lambda name: f"(SELECT round(avg(1 - {o.dot('a', 'b', self.m)}), 6) FROM (SELECT c.* FROM c JOIN {name} USING (pid)) a JOIN (SELECT c.* FROM c JOIN {name} USING (pid)) b ON a.pid < b.pid)"
        run = f"sel{self.probes}_{o.last_size(self.probes, self.probe_r)}"
        return f"""SELECT * FROM (WITH {o.pruned(self.kind, self.prefs, self.m, self.n, self.q, self.k)},
{o.top(self.k, self.m)},
{o.cent(self.m)},
{o.greedy(self.r, self.m)},
{o.probing(self.probes, self.probe_r, self.k, self.s, self.m)}
SELECT '{self.label}' AS cell, (SELECT count(*) FROM pall) AS products, (SELECT count(*) FROM w) AS preferences, (SELECT count(*) FROM c) AS candidates, {mean(f'sel{self.r}')} AS full_diversity, {mean(run)} AS probe_diversity)"""


def family(name: str, *cells: Cell) -> None:
    def run(spark, d):
        done: dict = {}
        return spark.createDataFrame([c.row(spark, d, done) for c in cells], "cell string, products long, preferences long, candidates long, full_diversity double, probe_diversity double")

    run.__name__ = name
    QUERIES[name] = run
    ORACLES[name] = "\nUNION ALL ".join(c.sql() for c in cells)


family("x1_values", *[Cell(f"n={n}", n=n) for n in (500, 1000, 2000)])
family("x2_values", *[Cell(f"q={q}", q=q) for q in (500, 1000, 1500)])
family("x3_values", *[Cell(f"r={r}", r=r) for r in (3, 4, 5)])
family("x4_values", *[Cell(f"k={k}", k=k) for k in (10, 20)])
family("x6_values", *[Cell(f"q={q}", prefs="orders", q=q, r=10) for q in (5000, 10000, None)])
family("x7_values", *[Cell(f"n={n}", "OFF", n=n, r=10) for n in (5000, 10000, 30000, None)])
family("x8_values", *[Cell(f"k={k}", prefs="orders", k=k, r=10) for k in (5, 10, 30, 50)])
family("x9_values", *[Cell(f"n={n}", "OFF", "orders", n=n, k=30, r=10) for n in (10000, 20000, None)])
family("x10_values", *[Cell(f"q={q}", prefs="orders", q=q, k=30, r=10) for q in (5000, 10000, None)])
family("x11_values", *[Cell(f"kind={x}", x, k=30, r=10) for x in ("UN", "CL", "CO", "AC", "ACplane")])
family("x12_values", *[Cell(f"m={m}", m=m, k=30, r=10) for m in (3, 4, 5, 6)])
family("x13_values", *[Cell(f"r={r}", k=30, r=r) for r in (5, 10, 30)])
family("x14_values", *[Cell(f"k={k}", k=k, r=10) for k in (5, 10, 30, 50)])
family("x15_values", *[Cell(f"probes={n}", k=30, probes=n) for n in (5, 10, 50, 100)])
family("x16_values", *[Cell(f"s={s}", k=30, r=10, s=s) for s in (2, 15, 150)])
family("x17_values", *[Cell(f"q={q}", "PRT", "orders", 6, q=q, k=30, r=10) for q in (5000, 10000, None)])
family("x18_values", *[Cell(f"k={k}", "PRT", m=6, k=k, r=10) for k in (5, 10, 30, 50)])
family("x19_values", *[Cell(f"r={r}", "PRT", m=6, k=30, r=r) for r in (5, 10, 30)])
family("x20_values", *[Cell(f"m={m}", "EMB", m=m) for m in (3, 6)])


def x5_values(spark, d):
    """Optimum and greedy on the few candidates of the suppliers."""
    c = cut(centroids.candidates(products(spark, d, "SUP"), preferences(spark, d), 5))
    rows = []
    for r in (3, 4):
        best, got = dispersion.exact(c, r).first()["value"], measures.diversity(c, [x["pid"] for x in dispersion.greedy(c, r).collect()])
        rows.append((r, round(best, 6), round(got, 6), round(measures.gap(best, got), 6)))
    return spark.createDataFrame(rows, "r int, optimum double, greedy double, gap double")


def _optimum_sql(r: int) -> str:
    names = "abcdefgh"[:r]
    pairs = " + ".join(f"(1 - {o.dot(x, y, 3)})" for i, x in enumerate(names) for y in names[i + 1 :])
    joins = "c a" + "".join(f" JOIN c {y} ON {x}.pid < {y}.pid" for x, y in zip(names, names[1:]))
    mean = f"(SELECT avg(1 - {o.dot('a', 'b', 3)}) FROM (SELECT c.* FROM c JOIN sel{r} USING (pid)) a JOIN (SELECT c.* FROM c JOIN sel{r} USING (pid)) b ON a.pid < b.pid)"
    return f"""SELECT * FROM (WITH {o.base('SUP')},
{o.top(5)},
{o.cent()},
{o.greedy(r)},
v AS (SELECT (SELECT max({pairs}) * 2 / {r * (r - 1)} FROM {joins}) AS best, {mean} AS got)
SELECT {r}::INT AS r, round(best, 6) AS optimum, round(got, 6) AS greedy, round((best - got) / best, 6) AS gap FROM v)"""


QUERIES["x5_values"] = x5_values
ORACLES["x5_values"] = "\nUNION ALL ".join(_optimum_sql(r) for r in (3, 4))


def x24_values(spark, d):
    """Products that the skyband leaves, by distribution."""
    rows = []
    for kind in ("UN", "CO", "AC", "ACplane", "CL", "PRT", "OFF"):
        p = products(spark, d, kind)
        rows.append((kind, p.count(), prune.skyband(p, 10, "strict", True).count()))
    return spark.createDataFrame(rows, "kind string, products long, survivors long")


QUERIES["x24_values"] = x24_values
ORACLES["x24_values"] = "\nUNION ALL ".join(f"SELECT * FROM (WITH {o.pruned(kind, 'customers', 3, None, None, 10)} SELECT '{kind}' AS kind, (SELECT count(*) FROM pall) AS products, (SELECT count(*) FROM p) AS survivors)" for kind in ("UN", "CO", "AC", "ACplane", "CL", "PRT", "OFF"))


def generated_moments(spark, d):
    """Exact sums of the generated distributions' hash forms: products and preferences of every kind."""
    rows = []
    for kind in ("UN", "CO", "AC", "ACplane", "CL"):
        x = products(spark, d, kind).agg(F.count(F.lit(1)).alias("n"), *[F.sum(f"a{i}").alias(f"s{i}") for i in (1, 2, 3)], F.sum(F.col("a1") * F.col("a2")).alias("s12")).first()
        rows.append((kind, x["n"], x["s1"], x["s2"], x["s3"], x["s12"]))
    for kind in ("customers", "orders"):
        x = preferences(spark, d, kind).agg(F.count(F.lit(1)).alias("n"), *[F.sum(f"g{i}").alias(f"s{i}") for i in (1, 2, 3)], F.sum(F.col("g1") * F.col("g2")).alias("s12")).first()
        rows.append((kind, x["n"], x["s1"], x["s2"], x["s3"], x["s12"]))
    return spark.createDataFrame(rows, "kind string, n long, s1 long, s2 long, s3 long, s12 long")


QUERIES["generated_moments"] = generated_moments
ORACLES["generated_moments"] = "\nUNION ALL ".join(
    [f"SELECT '{k}' AS kind, count(*) AS n, sum(a1)::BIGINT AS s1, sum(a2)::BIGINT AS s2, sum(a3)::BIGINT AS s3, sum(a1 * a2)::BIGINT AS s12 FROM ({product_sql(k, 3, Duck)})" for k in ("UN", "CO", "AC", "ACplane", "CL")]
    + [f"SELECT '{k}' AS kind, count(*) AS n, sum(g1)::BIGINT AS s1, sum(g2)::BIGINT AS s2, sum(g3)::BIGINT AS s3, sum(g1 * g2)::BIGINT AS s12 FROM ({preference_sql(k, 3, Duck)})" for k in ("customers", "orders")])


# --- text for registered queries whose chains are long -----------------------------------------------------------------
def _mean(name: str, c: str = "c", m: int = 3) -> str:
    return f"(SELECT avg(1 - {o.dot('a', 'b', m)}) FROM (SELECT {c}.* FROM {c} JOIN {name} USING (pid)) a JOIN (SELECT {c}.* FROM {c} JOIN {name} USING (pid)) b ON a.pid < b.pid)"


def _gap_sql(k: int = 10, probes: int = 30, s: int = 100) -> str:
    best = f"(SELECT max(3 - {o.dot('x', 'y', 3)} - {o.dot('x', 'z', 3)} - {o.dot('y', 'z', 3)}) / 3 FROM c x JOIN c y ON x.pid < y.pid JOIN c z ON y.pid < z.pid)"
    return f"""WITH {o.base()},\n{o.top(k)},\n{o.cent()},\n{o.greedy(3)},\n{o.probing(probes, 3, k, s)},
v AS (SELECT {best} AS best, {_mean('sel3')} AS got, {_mean(f'sel{probes}_3')} AS asked)
SELECT 'optimum' AS method, round(best, 6) AS diversity, 0.0::DOUBLE AS gap FROM v UNION ALL SELECT 'full', round(got, 6), round((best - got) / best, 6) FROM v
UNION ALL SELECT 'probe', round(asked, 6), round((best - asked) / best, 6) FROM v"""


def _growth_sql(k: int = 10, r: int = 5, probes: int = 20, s: int = 100) -> str:
    return "\nUNION ALL ".join(
        f"SELECT * FROM (WITH {o.base()},\n{o.top(k)},\n{o.probing(probes, r, k, s, 3, 0, growth)}\nSELECT '{growth}' AS growth, pos::INT AS pos, pid FROM sel{probes}_{o.last_size(probes, r, growth)})" for growth in ("listing", "prose"))


ORACLES["gap_table"] = _gap_sql()
ORACLES["probe_listing_vs_prose"] = _growth_sql()


def _scaled(m: int = 3) -> str:
    bounds = ", ".join(f"min(a{i}) AS lo{i}, max(a{i}) AS hi{i}" for i in range(1, m + 1))
    own = ", ".join(f"CASE WHEN hi{i} > lo{i} THEN (a{i} - lo{i})::DOUBLE / (hi{i} - lo{i}) ELSE 0.0 END AS x{i}" for i in range(1, m + 1))
    return f"p AS MATERIALIZED ({product_sql('UN', m, Duck)}),\nx AS MATERIALIZED (SELECT pid, {own} FROM p, (SELECT {bounds} FROM p))"


def _hashed(limit: int, name: str) -> str:
    return f"(SELECT pid FROM {name} ORDER BY ('0x' || substr(md5('s:0:' || CAST(pid AS VARCHAR)), 1, 7))::BIGINT, pid LIMIT {limit})"


def _attribute_sql(r: int = 5, m: int = 3) -> str:
    far = lambda a, b: "sqrt(" + " + ".join(f"({a}.x{i} - {b}.x{i}) * ({a}.x{i} - {b}.x{i})" for i in range(1, m + 1)) + ")"
    ends = " UNION ".join(f"SELECT * FROM (SELECT pid FROM x ORDER BY x{i} {way}, pid LIMIT 1)" for i in range(1, m + 1) for way in ("ASC", "DESC"))
    out = [_scaled(m), f"pool AS MATERIALIZED (SELECT x.* FROM x JOIN ({ends} UNION SELECT pid FROM {_hashed(200, 'x')}) USING (pid))",
           f"first AS MATERIALIZED (SELECT a.pid AS p, b.pid AS q, {far('a', 'b')} AS d FROM pool a JOIN pool b ON a.pid < b.pid ORDER BY round({far('a', 'b')}, 9) DESC, a.pid, b.pid LIMIT 1)",
           "s2 AS MATERIALIZED (SELECT 1 AS pos, p AS pid, 0.0::DOUBLE AS gain FROM first UNION ALL SELECT 2, q, d FROM first)"]
    for i in range(3, r + 1):
        out.append(f"s{i} AS MATERIALIZED (SELECT * FROM s{i - 1} UNION ALL (SELECT * FROM (SELECT {i} AS pos, x.pid, sum({far('x', 'y')}) AS gain FROM x, (SELECT x.* FROM x JOIN s{i - 1} USING (pid)) y WHERE x.pid NOT IN (SELECT pid FROM s{i - 1}) GROUP BY x.pid ORDER BY round(sum({far('x', 'y')}), 9) DESC, x.pid LIMIT 1)))")
    return "WITH " + ",\n".join(out) + f"\nSELECT pos::INT AS pos, pid, round(gain, 6) AS gain FROM s{r}"


def _attribute_cosine_sql(r: int = 5, m: int = 3) -> str:
    norm = "sqrt(" + " + ".join(f"x{i}*x{i}" for i in range(1, m + 1)) + ")"
    unit = ", ".join(f"x{i}/{norm} AS u{i}" for i in range(1, m + 1))
    some = " + ".join(f"x{i}" for i in range(1, m + 1))
    chain = o.greedy(r, m).replace("FROM c a JOIN c b", "FROM cs a JOIN cs b", 1)
    return f"WITH {_scaled(m)},\nc AS MATERIALIZED (SELECT pid, {unit} FROM x WHERE {some} > 0),\ncs AS MATERIALIZED (SELECT c.* FROM c JOIN {_hashed(1000, 'c')} USING (pid)),\n{chain}\nSELECT pos::INT AS pos, pid, round(gain, 6) AS gain FROM sel{r}"


ORACLES["attribute_diverse_r5"] = _attribute_sql()
ORACLES["attribute_cosine_r5"] = _attribute_cosine_sql()


def x23_values(spark, d):
    """Diversity and covered customers of the diverse and of the most influential choice."""
    rows = []
    for kind in ("UN", "AC", "ACplane", "CL"):
        p, w = cut(products(spark, d, kind)), cut(preferences(spark, d))
        pairs = cut(topk.forward_topk(p, w, 10).select("pid", "wid"))
        c = cut(centroids.from_pairs(pairs, w))
        for name, got in (("diverse", dispersion.greedy(c, 5)), ("influential", baselines.top_influential(p, w, 10, 5, pairs=pairs))):
            ids = [x["pid"] for x in got.collect()]
            rows.append((kind, name, round(measures.diversity(c, ids), 6), measures.coverage(pairs, ids).first()[0]))
    return spark.createDataFrame(rows, "kind string, choice string, diversity double, customers long")


def _influence_sql(kind: str) -> str:
    cover = lambda name: f"(SELECT count(DISTINCT wid) FROM t WHERE pid IN (SELECT pid FROM {name}))"
    return f"""SELECT * FROM (WITH {o.base(kind)},\n{o.top(10)},\n{o.cent()},\n{o.greedy(5)},
inf AS MATERIALIZED (SELECT pid FROM t GROUP BY pid ORDER BY count(*) DESC, pid LIMIT 5)
SELECT '{kind}' AS kind, 'diverse' AS choice, round({_mean('sel5')}, 6) AS diversity, {cover('sel5')} AS customers UNION ALL SELECT '{kind}', 'influential', round({_mean('inf')}, 6), {cover('inf')})"""


QUERIES["x23_values"] = x23_values
ORACLES["x23_values"] = "\nUNION ALL ".join(_influence_sql(k) for k in ("UN", "AC", "ACplane", "CL"))


def x22_values(spark, d):
    """Own and cosine diversity of the choices under set measures."""
    p, w = products(spark, d), preferences(spark, d)
    pairs = cut(topk.forward_topk(p, w, 10).select("pid", "wid"))
    c = cut(centroids.from_pairs(pairs, w))
    rows = []
    for name in SETS:
        ids = [x["pid"] for x in sets.greedy_sets(pairs, 4, name).collect()]
        rows.append((name, round(measures.diversity(c, ids, pairs, name), 6), round(measures.diversity(c, ids), 6)))
    return spark.createDataFrame(rows, "measure string, own_diversity double, cosine_diversity double")


SETS = {"jaccard": "1 - i.i::DOUBLE/(x.n + y.n - i.i)", "dice": "1 - 2.0*i.i/(x.n + y.n)", "overlap": "1 - i.i::DOUBLE/least(x.n, y.n)", "ochiai": "1 - i.i/sqrt(x.n::DOUBLE*y.n)"}


def _set_sql(name: str) -> str:
    own = "(SELECT avg(e.d) FROM sjd e WHERE e.p < e.q AND e.p IN (SELECT pid FROM sj4) AND e.q IN (SELECT pid FROM sj4))"
    return f"""SELECT * FROM (WITH {o.base()},\n{o.top(10)},\n{o.cent()},
n AS (SELECT pid, count(*) AS n FROM t GROUP BY pid), i AS (SELECT a.pid AS p, b.pid AS q, count(*) AS i FROM t a JOIN t b ON a.wid = b.wid AND a.pid < b.pid GROUP BY 1, 2),
{o.greedy_sets(4, SETS[name])}
SELECT '{name}' AS measure, round({own}, 6) AS own_diversity, round({_mean('sj4')}, 6) AS cosine_diversity)"""


QUERIES["x22_values"] = x22_values
ORACLES["x22_values"] = "\nUNION ALL ".join(_set_sql(k) for k in SETS)


def x0c_picture(spark, d):
    """The two largest audiences in two dimensions: their centroids, and the distance of the two."""
    c = cut(centroids.candidates(products(spark, d, m=2), preferences(spark, d, m=2), 10).orderBy(F.desc("n"), "pid").limit(2))
    other = c.select(F.col("pid").alias("o"), F.col("u1").alias("v1"), F.col("u2").alias("v2"))
    both = c.join(other, F.col("o") != F.col("pid"))
    return both.select("pid", "n", F.round("c1", 6).alias("c1"), F.round("c2", 6).alias("c2"), F.round(1 - F.col("u1") * F.col("v1") - F.col("u2") * F.col("v2"), 6).alias("distance"))


QUERIES["x0c_picture"] = x0c_picture
ORACLES["x0c_picture"] = f"""WITH {o.base(m=2)},\n{o.top(10, 2)},\n{o.cent(2)},\ntwo AS MATERIALIZED (SELECT * FROM c ORDER BY n DESC, pid LIMIT 2)
SELECT x.pid, x.n::BIGINT AS n, round(x.c1, 6) AS c1, round(x.c2, 6) AS c2, round(1 - {o.dot('x', 'y', 2)}, 6) AS distance FROM two x JOIN two y ON x.pid <> y.pid"""


_VARIANTS = {"default": {}, "repeats_allowed": {"exclude": False}, "next_by_id": {"next_by": "first"}, "batch_5": {"batch": 5}, "no_seed_sample": {"s": None}}


def _variants_sql(k: int = 10, r: int = 5, probes: int = 30) -> str:
    out = []
    for name, how in _VARIANTS.items():
        how = {"s": 100} | how
        chain = o.probing(probes, r, k, how.pop("s"), **how)
        out.append(f"SELECT * FROM (WITH {o.base()},\n{o.top(k)},\n{o.cent()},\n{chain}\nSELECT '{name}' AS variant, (SELECT count(DISTINCT wid) FROM probe{probes})::INT AS distinct_probes, round({_mean(f'sel{probes}_{r}')}, 6) AS diversity)")
    return "\nUNION ALL ".join(out)


def _arrivals_sql(k: int = 10, r: int = 5, probes: int = 40, s: int = 100) -> str:
    """Thresholds from the log of a run without the arrivals; the arrivals beyond each; candidates and choice with them."""
    chain = o.probing(probes, r, k, s)
    least = {"paper": "min(total)", "full": f"min(total) FILTER (chosen >= {r})", "mean": f"min(total / chosen) * {r}"}
    wn = "sqrt((g1*g1)::DOUBLE + (g2*g2)::DOUBLE + (g3*g3)::DOUBLE)"
    out = []
    for name, bound in least.items():
        out.append(f"""SELECT * FROM (WITH {o.base()},
{o.top(k)},
{chain.replace("FROM w)", "FROM w WHERE wid % 10 <> 9)", 1).replace("(SELECT wid FROM w ORDER BY", "(SELECT wid FROM wu ORDER BY", 1)},
bound AS (SELECT {bound} AS least FROM probe{probes} WHERE total IS NOT NULL),
fresh AS (SELECT wid, g1/{wn} AS u1, g2/{wn} AS u2, g3/{wn} AS u3 FROM w WHERE wid % 10 = 9),
pass AS MATERIALIZED (SELECT x.wid FROM fresh x, (SELECT pc{probes}.* FROM sel{probes}_{r} JOIN pc{probes} USING (pid)) y, bound GROUP BY x.wid, least HAVING round(sum(1 - {o.dot('x', 'y', 3)}), 9) > round(least, 9)),
ta AS MATERIALIZED (SELECT t.wid, t.pid FROM t JOIN (SELECT DISTINCT wid FROM probe{probes} UNION SELECT wid FROM pass) USING (wid)),
{o.cent(3, 'ta', 'ca')},
{o.greedy(r, 3, 'ca', 'sa')}
SELECT '{name}' AS threshold, (SELECT count(*) FROM pass) AS asked, (SELECT count(*) FROM ca) AS candidates, (SELECT round(sum(gain), 6) FROM sa{r}) AS dispersion)""")
    return "\nUNION ALL ".join(out)


ORACLES["probe_variants"] = _variants_sql()
ORACLES["insert_prefs_state"] = _arrivals_sql()
ORACLES["probe_jaccard"] = f"WITH {o.base()},\n{o.top(10)},\n{o.probing(20, 4, 10, 100, sets=SETS['jaccard'])}\n{o.selection(4, 'n20', 'sel20_')}"
