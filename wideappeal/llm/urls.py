"""URL filter: explicit rules, else an empirical-Bayes reputation of the host. DataFrame functions only.

Labelled pages give bad/good outcomes. Rates shrink through beta-binomial priors from the host to its registered
domain, from that to its suffix, and from that to the whole table; each level's prior weight is estimated from the
data. A host is blocked when the lower posterior bound of its bad rate exceeds `worse` times the rate of all pages.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wideappeal.llm.common import ascii_lower, cut, small
from wideappeal.llm.shrink import bound, mean, strength, strength_sql, too_bad, too_bad_sql

#: Fixed rules of the contract: (verdict, host and path prefix).
RULES = (("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/"))
#: Public suffixes of two labels where no list of suffixes is given; others count as one label.
TWO_LABELS = ("co.uk", "org.uk", "ac.uk", "com.au", "co.jp", "com.br", "co.nz", "co.za", "com.cn", "co.in")
MOST_HOSTS = 200_000
MOST_SUFFIXES = 50_000


def split_url(url: Column) -> tuple[Column, Column]:
    """Host and path: null or no '://' gives empty strings."""
    url = F.coalesce(url, F.lit(""))
    at = F.locate("://", url)
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    return ascii_lower(host), path


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule and its verdict; a rule fits its host and all subdomains by path prefix."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for v, r in sorted(rules, key=lambda x: (len(x[1]), x[1])):
        h, p = r.split("/", 1)
        fits = ((host == F.lit(h)) | F.endswith(host, F.lit("." + h))) & F.startswith(path, F.lit("/" + p))
        name, verdict = F.when(fits, F.lit(r)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def with_levels(hosts: DataFrame, suffixes: DataFrame | None = None) -> DataFrame:
    """hosts (host, ...) with domain (registered domain) and suffix.

    suffixes: public suffixes (suffix) of two and three labels, as published lists have them; the longest that a host
    ends with counts, else its last label. Without a list TWO_LABELS stands in.
    """
    bare = F.regexp_replace(F.col("host"), r":\d*$", "")
    tail = lambda n: F.substring_index(bare, ".", -n)
    if suffixes is None:
        labels = F.when(tail(2).isin(*TWO_LABELS), 2).otherwise(1)
        out = hosts.withColumn("__labels", labels)
    else:
        known = suffixes.select(F.lower(F.col("suffix")).alias("__known")).filter("__known IS NOT NULL").distinct()
        out = hosts
        for n in (2, 3):
            mine = small(known.select(F.col("__known").alias(f"__known{n}")), MOST_SUFFIXES)
            out = out.withColumn("__tail", tail(n)).join(mine, F.col("__tail") == F.col(f"__known{n}"), "left")
        out = out.withColumn("__labels", F.when(F.col("__known3").isNotNull(), 3).when(F.col("__known2").isNotNull(), 2).otherwise(1)).drop("__tail", "__known2", "__known3")
    pick = lambda more: F.when(F.col("__labels") == 3, tail(3 + more)).when(F.col("__labels") == 2, tail(2 + more)).otherwise(tail(1 + more))
    return out.withColumn("domain", pick(1)).withColumn("suffix", pick(0)).drop("__labels")


def reputation(outcomes: DataFrame, hosts: DataFrame, z: float = 1.645, suffixes: DataFrame | None = None) -> DataFrame:
    """(host, n, bad, post_mean, post_low, pooled) for all hosts from outcomes (host, n, x) of some."""
    got = cut(with_levels(outcomes.select("host", "n", "x"), suffixes))
    by_domain = got.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("x").alias("x"))
    by_suffix = got.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("x").alias("x"))
    ks = strength(by_suffix).select(F.col("p").alias("p0"), F.col("kappa").alias("k_suffix"))
    kd = strength(by_domain).select(F.col("kappa").alias("k_domain"))
    kh = strength(got).select(F.col("kappa").alias("k_host"))
    prior = F.broadcast(ks.crossJoin(kd).crossJoin(kh))  # one row
    zero = F.lit(0).cast("long")
    all_hosts = with_levels(hosts.select("host"), suffixes).join(got.select("host", "n", "x"), "host", "left")
    all_hosts = all_hosts.join(by_domain.select("domain", F.col("n").alias("nd"), F.col("x").alias("xd")), "domain", "left")
    all_hosts = all_hosts.join(by_suffix.select("suffix", F.col("n").alias("ns"), F.col("x").alias("xs")), "suffix", "left")
    c = {k: F.coalesce(F.col(k), zero).cast("double") for k in ("n", "x", "nd", "xd", "ns", "xs")}
    joined = all_hosts.join(prior)
    m_suffix = mean(c["ns"], c["xs"], F.col("p0"), F.col("k_suffix"))
    m_domain = mean(c["nd"], c["xd"], m_suffix, F.col("k_domain"))
    return joined.select("host", F.coalesce("n", zero).alias("n"), F.coalesce("x", zero).alias("bad"),
                         mean(c["n"], c["x"], m_domain, F.col("k_host")).alias("post_mean"),
                         bound(c["n"], c["x"], m_domain, F.col("k_host"), z).alias("post_low"), F.col("p0").alias("pooled"))


def page_outcomes(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """(host, n, x): labelled pages and bad ones. A page is labelled through the document number in its path
    (/<language>/<number>); bad: quality 0 or toxic 1. Repeated labels of one document count once, bad if any is."""
    doc = F.regexp_extract("path", r"^/[^/]*/(\d{1,18})", 1)
    bad = F.max(F.when((F.col("quality") == 0) | (F.col("toxic") == 1), 1).otherwise(0)).alias("bad")
    known = labels.groupBy("doc_id").agg(bad)
    seen = pages.select("host", F.when(doc != "", doc).cast("long").alias("doc_id")).filter("doc_id IS NOT NULL")
    return seen.join(known, "doc_id").groupBy("host").agg(F.count(F.lit(1)).alias("n"), F.sum("bad").cast("long").alias("x"))


def judge(pages: DataFrame, labels: DataFrame, rules=RULES, worse: float = 1.25, z: float = 1.645, suffixes: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages.

    Null or malformed urls have empty host and path and share one (empty) host; they are judged by the prior. Repeated
    pages are judged alike; an empty table gives no rows; other columns of pages are ignored.
    """
    host, path = split_url(F.col("url"))
    p = pages.select("page_id", host.alias("host"), path.alias("path"))
    hosts = p.groupBy("host").agg(F.lit(1).alias("one"))
    rep = reputation(page_outcomes(p, labels), hosts, z, suffixes)
    blocked = cut(rep.filter(F.col("post_low") > too_bad(F.col("pooled"), worse)).select(F.col("host").alias("bad_host")))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    out = p.join(small(blocked, MOST_HOSTS), F.col("host") == F.col("bad_host"), "left")
    own = F.when(F.col("bad_host").isNull(), F.lit("allow")).otherwise(F.lit("block"))
    return out.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(verdict, own).alias("verdict"))


def judge_sql(worse: float = 1.25, z: float = 1.645) -> str:
    """DuckDB: the same judgement by another route (rule table joined and ranked)."""
    two = ", ".join(f"'{x}'" for x in TWO_LABELS)
    rules = ", ".join(f"('{v}', '{r}', '{r.split('/', 1)[0]}', '/{r.split('/', 1)[1]}')" for v, r in RULES)
    tail = lambda n: f"array_to_string(list_slice(string_split(bare, '.'), -{n}, -1), '.')"
    return f"""
WITH u AS (SELECT page_id, CASE WHEN strpos(coalesce(url,''), '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
p AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
             regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
lab AS (SELECT doc_id, max(CASE WHEN quality = 0 OR toxic = 1 THEN 1 ELSE 0 END) AS bad FROM labels GROUP BY doc_id),
g AS (SELECT host, count(*) AS n, sum(bad)::BIGINT AS x FROM p JOIN lab ON lab.doc_id = try_cast(nullif(regexp_extract(path, '^/[^/]*/([0-9]{{1,18}})', 1), '') AS BIGINT) GROUP BY host),
hh AS (SELECT DISTINCT host, regexp_replace(host, ':[0-9]*$', '') AS bare FROM p),
h AS (SELECT host, CASE WHEN {tail(2)} IN ({two}) THEN {tail(3)} ELSE {tail(2)} END AS domain, CASE WHEN {tail(2)} IN ({two}) THEN {tail(2)} ELSE {tail(1)} END AS suffix FROM hh),
gh AS (SELECT h.*, coalesce(n,0) AS n, coalesce(x,0) AS x FROM h LEFT JOIN g USING (host)),
gd AS (SELECT domain, sum(n) AS n, sum(x) AS x FROM gh GROUP BY domain),
gs AS (SELECT suffix, sum(n) AS n, sum(x) AS x FROM gh GROUP BY suffix),
kh AS ({strength_sql('gh')}), kd AS ({strength_sql('gd')}), ks AS ({strength_sql('gs')}),
m1 AS (SELECT gh.host, gh.n, gh.x, kh.kappa AS k, ks.p, gd.n AS nd, gd.x AS xd, kd.kappa AS kd, (gs.x + ks.kappa*ks.p)/(gs.n + ks.kappa) AS ms
       FROM gh JOIN gd USING (domain) JOIN gs USING (suffix), kh, kd, ks),
m2 AS (SELECT host, n, k, p, (x + k*(xd + kd*ms)/(nd + kd))/(n + k) AS m FROM m1),
bad AS (SELECT host FROM m2 WHERE m - {z}*sqrt(m*(1-m)/(n+k+1)) > {too_bad_sql('p', worse)}),
r(v, rule, rh, rp) AS (VALUES {rules}),
f AS (SELECT page_id, v, rule, row_number() OVER (PARTITION BY page_id ORDER BY length(rule) DESC, rule DESC) AS k FROM p JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp))
SELECT p.page_id, p.host, p.path, f.rule, coalesce(f.v, CASE WHEN bad.host IS NULL THEN 'allow' ELSE 'block' END) AS verdict
FROM p LEFT JOIN f ON f.page_id = p.page_id AND f.k = 1 LEFT JOIN bad ON bad.host = p.host"""
