"""The relational surface a user of the methods needs: joins, windows, grouping sets, adapters, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from wideappeal.functions.distance import cosine_distance
from wideappeal.model import from_array, from_long
from wideappeal.operators import topk
from wideappeal.plans import oracle as o
from wideappeal.plans.registry import BASE, CENT, K, TOP, P, W
from wideappeal.sources import generate
from wideappeal.sources.fixtures import TYPES, Duck, preference_sql
from wideappeal.streaming import windows

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql is not None:
            ORACLES[fn.__name__] = sql
        return fn

    return add


def T(spark, d, name):
    return spark.read.parquet(f"{d}/{name}.parquet")


@query(preference_sql("observed", 3, Duck))
def pref_from_orders(spark, d):
    return W(spark, d, "observed")


@query(preference_sql("events", 5, Duck))
def pref_from_events_pivot(spark, d):
    e = windows.events_batch(spark, d)
    wide = e.groupBy(F.col("user_id").alias("wid")).pivot("event_type", list(TYPES)).agg(F.sum(F.round(F.col("value") * 100).cast("long")))
    return wide.select("wid", *[(F.coalesce(t, F.lit(0)) + 1).cast("long").alias(f"g{i}") for i, t in enumerate(TYPES, 1)])


_GEO = "SELECT r_name, c_mktsegment, t.pid, t.wid FROM t JOIN customer ON c_custkey = t.wid JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"


def _geo(spark, d):
    t = topk.forward_topk(P(spark, d), W(spark, d), K)
    c = T(spark, d, "customer").select(F.col("c_custkey").alias("wid"), "c_nationkey", "c_mktsegment")
    n = F.broadcast(T(spark, d, "nation").select("n_nationkey", "n_regionkey"))
    r = F.broadcast(T(spark, d, "region").select("r_regionkey", "r_name"))
    return t.join(c, "wid").join(n, F.col("n_nationkey") == F.col("c_nationkey")).join(r, F.col("r_regionkey") == F.col("n_regionkey"))


@query(f"{TOP}, x AS ({_GEO}) SELECT r_name, c_mktsegment, count(DISTINCT pid)::BIGINT AS products, count(*)::BIGINT AS n FROM x GROUP BY CUBE (r_name, c_mktsegment)")
def region_cube(spark, d):
    return _geo(spark, d).cube("r_name", "c_mktsegment").agg(F.count_distinct("pid").alias("products"), F.count(F.lit(1)).alias("n"))


@query(f"{TOP}, x AS ({_GEO}) SELECT r_name, c_mktsegment, count(DISTINCT wid)::BIGINT AS customers FROM x GROUP BY ROLLUP (r_name, c_mktsegment)")
def segment_rollup(spark, d):
    return _geo(spark, d).rollup("r_name", "c_mktsegment").agg(F.count_distinct("wid").alias("customers"))


@query(f"{TOP}, x AS ({_GEO}) SELECT r_name, c_mktsegment, grouping(r_name)::BIGINT AS no_region, count(*)::BIGINT AS n FROM x GROUP BY GROUPING SETS ((r_name), (c_mktsegment))")
def grouping_sets(spark, d):
    return spark.sql("SELECT r_name, c_mktsegment, CAST(grouping(r_name) AS BIGINT) AS no_region, count(*) AS n FROM {x} GROUP BY GROUPING SETS ((r_name), (c_mktsegment))", x=_geo(spark, d))


@query(f"{TOP} SELECT pid, a1, a2, a3 FROM p WHERE pid IN (SELECT pid FROM t)")
def semi_wanted(spark, d):
    p = P(spark, d)
    return p.join(topk.forward_topk(p, W(spark, d), K), "pid", "left_semi")


@query(f"{TOP} SELECT p_partkey, p_brand, p_type FROM part WHERE p_partkey NOT IN (SELECT pid FROM t) AND p_size BETWEEN 10 AND 20 AND p_type IN (SELECT DISTINCT p_type FROM part WHERE p_type LIKE '%A%' OR p_type LIKE '%E%')")
def anti_unwanted(spark, d):
    t = topk.forward_topk(P(spark, d), W(spark, d), K).select(F.col("pid").alias("p_partkey"))
    part = T(spark, d, "part").filter(F.col("p_size").between(10, 20) & (F.col("p_type").like("%A%") | F.col("p_type").like("%E%")))
    return part.join(t, "p_partkey", "left_anti").select("p_partkey", "p_brand", "p_type")


_BUY = "SELECT user_id AS wid, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY 1, 2"


@query(f"WITH l AS (SELECT event_id, user_id AS wid, ts FROM events WHERE event_type = 'click'), r AS ({_BUY}) SELECT l.event_id, l.wid, round(r.value, 6) AS last_purchase FROM l ASOF LEFT JOIN r ON l.wid = r.wid AND l.ts >= r.ts")
def asof_pref(spark, d):
    e = windows.events_batch(spark, d)
    left = e.filter("event_type = 'click'").select("event_id", F.col("user_id").alias("wid"), "ts")
    right = e.filter("event_type = 'purchase'").groupBy(F.col("user_id").alias("wid"), "ts").agg(F.max("value").alias("value"))
    return windows.as_of(left, right, "wid", "ts", ["value"]).select("event_id", "wid", F.round("value", 6).alias("last_purchase"))


@query("SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def interval_join(spark, d):
    """Purchases within six hours of a click: user and six-hour bucket as equi-key, then the exact condition."""
    e = windows.events_batch(spark, d)
    bucket = F.floor(F.unix_timestamp("ts") / 21600)
    a = e.filter("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("t1"), F.explode(F.array(bucket, bucket + 1)).alias("b"))
    b = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("t2"), bucket.alias("b"))
    return a.join(b, ["user_id", "b"]).filter((F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr("INTERVAL 6 HOURS"))).select("click", "purchase")


@query(f"WITH {BASE}, b AS (SELECT unnest(range(0, 10)) AS b) SELECT b.b::BIGINT AS band, count(*)::BIGINT AS n FROM p JOIN b ON p.a1 >= b.b * 1000 AND p.a1 < (b.b + 1) * 1000 GROUP BY 1")
def range_cells(spark, d):
    """Range join of products with bands, turned into an equi-join on the band number."""
    bands = spark.range(10).select(F.col("id").alias("band"), (F.col("id") * 1000).alias("lo"))
    p = P(spark, d).withColumn("band", F.floor(F.col("a1") / 1000))
    return p.join(F.broadcast(bands), "band").filter((F.col("a1") >= F.col("lo")) & (F.col("a1") < F.col("lo") + 1000)).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {BASE}, x AS (SELECT wid FROM w WHERE g1 > 5000), y AS (SELECT wid FROM w WHERE g2 > 5000) SELECT 'and' AS op, count(*)::BIGINT AS n FROM (SELECT * FROM x INTERSECT SELECT * FROM y) UNION ALL SELECT 'or', count(*) FROM (SELECT * FROM x UNION SELECT * FROM y) UNION ALL SELECT 'less', count(*) FROM (SELECT * FROM x EXCEPT SELECT * FROM y) UNION ALL SELECT 'all', count(*) FROM (SELECT * FROM x UNION ALL SELECT * FROM y)")
def set_ops(spark, d):
    w = W(spark, d)
    x, y = w.filter("g1 > 5000").select("wid"), w.filter("g2 > 5000").select("wid")
    named = (("and", x.intersect(y)), ("or", x.union(y).distinct()), ("less", x.exceptAll(y)), ("all", x.unionByName(y)))
    out = None
    for op, df in named:
        one = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(op).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"{CENT},\n{o.greedy(5)}\nSELECT pos::BIGINT AS pos, pid, round(sum(gain) OVER (ORDER BY pos), 6) AS so_far, round(gain - coalesce(lag(gain) OVER (ORDER BY pos), 0), 6) AS step, (ntile(2) OVER (ORDER BY pos))::BIGINT AS half FROM sel5")
def running_gain_window(spark, d):
    from wideappeal.plans.pipeline import diverse_products

    s = diverse_products(P(spark, d), W(spark, d), K, 5, s=None).selection  # five rows
    by = Window.orderBy("pos")
    return s.select(F.col("pos").cast("long").alias("pos"), "pid", F.round(F.sum("gain").over(by), 6).alias("so_far"), F.round(F.col("gain") - F.coalesce(F.lag("gain").over(by), F.lit(0.0)), 6).alias("step"), F.ntile(2).over(by).cast("long").alias("half"))


@query("SELECT user_id AS wid, sum(json_extract(props, '$.k')::BIGINT)::BIGINT AS k FROM events GROUP BY 1")
def json_attr(spark, d):
    e = T(spark, d, "events").select("user_id", F.from_json("props", "k long").alias("j"))
    return e.groupBy(F.col("user_id").alias("wid")).agg(F.sum("j.k").alias("k"))


@query("SELECT o_custkey AS wid, date_diff('day', max(o_orderdate)::DATE, DATE '1999-01-01')::BIGINT AS recency, date_trunc('month', max(o_orderdate))::DATE AS last_month, count(*)::BIGINT AS orders FROM orders WHERE o_orderdate >= TIMESTAMP '1993-01-01' GROUP BY 1")
def date_recency(spark, d):
    x = T(spark, d, "orders").filter(F.col("o_orderdate") >= F.lit("1993-01-01").cast("timestamp_ntz"))
    last = F.max("o_orderdate")
    return x.groupBy(F.col("o_custkey").alias("wid")).agg(F.datediff(F.lit("1999-01-01").cast("date"), last.cast("date")).cast("long").alias("recency"), F.date_trunc("month", last).cast("date").alias("last_month"), F.count(F.lit(1)).alias("orders"))


@query("SELECT vec_id AS pid, greatest(0, round((embedding[1]::DOUBLE + 1) * 5000))::BIGINT AS a1, greatest(0, round((embedding[2]::DOUBLE + 1) * 5000))::BIGINT AS a2, greatest(0, round((embedding[3]::DOUBLE + 1) * 5000))::BIGINT AS a3 FROM embeddings")
def array_adapters(spark, d):
    e = T(spark, d, "embeddings").withColumn("v", F.transform("embedding", lambda x: F.greatest(F.lit(0.0), F.round((x.cast("double") + 1) * 5000))))
    return from_array(e, "vec_id", "v", 3, "a")


@query("WITH x AS (SELECT user_id AS wid, event_type, count(*) AS n FROM events GROUP BY 1, 2) SELECT wid, max(CASE WHEN event_type = 'view' THEN n ELSE 0 END)::BIGINT AS views, count(*)::BIGINT AS kinds FROM x GROUP BY 1")
def map_mix(spark, d):
    n = T(spark, d, "events").groupBy(F.col("user_id").alias("wid"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    mix = n.groupBy("wid").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("mix"))  # five types at most
    return mix.select("wid", F.coalesce(F.element_at("mix", "view"), F.lit(0)).alias("views"), F.size(F.map_keys("mix")).cast("long").alias("kinds"))


@query("WITH x AS (SELECT user_id AS wid, CASE event_type WHEN 'view' THEN 1 WHEN 'click' THEN 2 ELSE 3 END AS dim, count(*) AS n FROM events GROUP BY 1, 2) SELECT wid, coalesce(sum(n) FILTER (dim = 1), 0)::BIGINT AS g1, coalesce(sum(n) FILTER (dim = 2), 0)::BIGINT AS g2, coalesce(sum(n) FILTER (dim = 3), 0)::BIGINT AS g3 FROM x GROUP BY 1")
def long_adapters(spark, d):
    e = T(spark, d, "events").select("user_id", F.when(F.col("event_type") == "view", 1).when(F.col("event_type") == "click", 2).otherwise(3).alias("dim"), F.lit(1).alias("one"))
    return from_long(e, "user_id", "dim", "one", 3, "g")


@query(f"{TOP}, j AS (SELECT p.pid, count(t.wid) AS n FROM p LEFT JOIN t USING (pid) GROUP BY 1) SELECT n::BIGINT AS n, count(*)::BIGINT AS products FROM j GROUP BY 1")
def left_join_sizes(spark, d):
    p = P(spark, d).select("pid")
    return p.join(topk.forward_topk(p.join(P(spark, d), "pid"), W(spark, d), K), "pid", "left").groupBy("pid").agg(F.count("wid").alias("n")).groupBy("n").agg(F.count(F.lit(1)).alias("products"))


@query("SELECT l_partkey AS pid, stddev_samp(l_quantity) IS NOT NULL AS varies, round(corr(l_quantity, l_discount), 4) AS c, count(*) FILTER (l_discount > 0.05)::BIGINT AS cheap, bool_or(l_returnflag = 'R') AS returned FROM lineitem GROUP BY 1")
def part_statistics(spark, d):
    x = T(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("pid"))
    return x.agg(F.stddev_samp("l_quantity").isNotNull().alias("varies"), F.round(F.corr("l_quantity", "l_discount"), 4).alias("c"), F.count_if(F.col("l_discount") > 0.05).alias("cheap"), F.bool_or(F.col("l_returnflag") == "R").alias("returned"))


@query("SELECT brand, count(*)::BIGINT AS n, max(regexp_extract(p_name, '^([a-z]+)', 1)) AS first_word, min(upper(substr(p_type, 1, 3))) AS kind FROM (SELECT lower(p_brand) AS brand, p_name, p_type FROM part) GROUP BY 1")
def string_attrs(spark, d):
    return T(spark, d, "part").groupBy(F.lower("p_brand").alias("brand")).agg(F.count(F.lit(1)).alias("n"), F.max(F.regexp_extract("p_name", "^([a-z]+)", 1)).alias("first_word"), F.min(F.upper(F.substring("p_type", 1, 3))).alias("kind"))


@query()
def approx_distinct(spark, d):
    t = topk.forward_topk(P(spark, d), W(spark, d), K)
    return t.agg(F.approx_count_distinct("pid").alias("products"), F.percentile_approx("score", [0.25, 0.5, 0.75]).alias("quartiles"))


@query(f"{CENT} SELECT a.pid, round(1 - (a.c1*0.2 + a.c2*0.3 + a.c3*0.5)/(sqrt(a.c1*a.c1 + a.c2*a.c2 + a.c3*a.c3)*sqrt(0.04 + 0.09 + 0.25)), 6) AS d FROM c a")
def sql_function_distance(spark, d):
    from wideappeal.operators import centroids
    from wideappeal.plans.sqlapi import register

    register(spark)
    c = centroids.candidates(P(spark, d), W(spark, d), K)
    return spark.sql("SELECT pid, round(cosine_distance(array(c1, c2, c3), array(0.2D, 0.3D, 0.5D)), 6) AS d FROM {c}", c=c)


@query(f"{CENT},\n{o.greedy(4)}\nSELECT pos::BIGINT AS pos, pid, round(gain, 6) AS gain FROM sel4")
def table_function_greedy(spark, d):
    from wideappeal.operators import centroids
    from wideappeal.plans.cut import cut
    from wideappeal.plans.sqlapi import register

    register(spark)
    c = cut(centroids.candidates(P(spark, d), W(spark, d), K).select("pid", F.array("u1", "u2", "u3").alias("unit")))
    name = f"cand_{uuid.uuid4().hex[:8]}"
    c.createOrReplaceTempView(name)
    got = spark.sql(f"SELECT pos, pid, gain FROM greedy_pick(TABLE(SELECT pid, unit FROM {name}) WITH SINGLE PARTITION, 4)")
    return got.select(F.col("pos").cast("long").alias("pos"), "pid", F.round("gain", 6).alias("gain"))


@query(f"WITH {BASE}, x AS (SELECT a.wid, b.wid AS v, 1 - (a.g1*b.g1 + a.g2*b.g2 + a.g3*b.g3)/(sqrt((a.g1*a.g1 + a.g2*a.g2 + a.g3*a.g3)::DOUBLE)*sqrt((b.g1*b.g1 + b.g2*b.g2 + b.g3*b.g3)::DOUBLE)) AS d FROM w a JOIN w b ON b.wid = a.wid + 1) SELECT wid, round(acos(1 - d), 5) AS angle FROM x")
def neighbour_angles(spark, d):
    from wideappeal.functions.distance import angle

    w = W(spark, d)
    b = w.select((F.col("wid") - 1).alias("wid"), *[F.col(f"g{i}").alias(f"h{i}") for i in (1, 2, 3)])
    return w.join(b, "wid").select("wid", F.round(angle(cosine_distance(3, "g", "h")), 5).alias("angle"))


def _part_ids(spark, d):
    return T(spark, d, "part").select(F.col("p_partkey").cast("long").alias("id"))


_H = "(('0x' || substr(md5('u0:{i}:' || CAST(id AS VARCHAR)), 1, 7))::BIGINT % 10000)"


@query(f"SELECT id AS pid, {', '.join(_H.format(i=i) + f' AS a{i}' for i in (1, 2, 3))} FROM (SELECT p_partkey AS id FROM part)")
def generated_uniform(spark, d):
    return generate.uniform(spark, _part_ids(spark, d))


@query()
def generated_others(spark, d):
    out = None
    for kind in ("CO", "AC", "CL"):
        one = generate.GENERATORS[kind](spark, _part_ids(spark, d)).agg(F.corr("a1", "a2").alias("corr")).select(F.lit(kind).alias("kind"), "corr")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"SELECT id AS pid, {', '.join(_H.format(i=i) + f' AS a{i}' for i in (1, 2, 3))} FROM (SELECT p_partkey AS id FROM part)")
def generated_source(spark, d):
    """The rows that the data source makes for all parts: it is asked for the blocks of ids that parts have."""
    spark.dataSource.register(generate.data_source())
    ids = _part_ids(spark, d)
    blocks = [str(r["b"]) for r in ids.select(F.floor(F.col("id") / generate.BLOCK).alias("b")).distinct().orderBy("b").collect()]
    made = spark.read.format("wideappeal_market").option("blocks", ",".join(blocks)).load()
    return made.join(ids.withColumnRenamed("id", "pid"), "pid", "left_semi")


# --- streams: availableNow in complete mode equals the batch query -------------------------------------------
_MIX = ", ".join(f"(1 + sum(CASE WHEN event_type = '{t}' THEN CAST(round(value * 100) AS bigint) ELSE 0 END))::BIGINT AS g{i}" for i, t in enumerate(TYPES, 1))


@query(f"SELECT time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS start, user_id AS wid, {_MIX} FROM events GROUP BY 1, 2")
def stream_tumbling_prefs(spark, d):
    s = windows.tumbling(windows.events_stream(spark, d))
    return windows.drain(s, f"tumbling_{uuid.uuid4().hex[:8]}").withColumn("start", F.col("start").cast("timestamp_ntz"))


@query(f"WITH e AS (SELECT *, unnest(range(0, 7)) AS back FROM events) SELECT date_trunc('day', ts) - back * INTERVAL 1 DAY AS start, user_id AS wid, {_MIX} FROM e GROUP BY 1, 2")
def stream_sliding_prefs(spark, d):
    s = windows.sliding(windows.events_stream(spark, d))
    return windows.drain(s, f"sliding_{uuid.uuid4().hex[:8]}").withColumn("start", F.col("start").cast("timestamp_ntz"))


@query(f"WITH a AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 1 DAY OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS new FROM events), b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT min(ts) AS start, user_id AS wid, {_MIX} FROM b GROUP BY user_id, s")
def stream_session_prefs(spark, d):
    s = windows.session(windows.events_stream(spark, d))
    return windows.drain(s, f"session_{uuid.uuid4().hex[:8]}").withColumn("start", F.col("start").cast("timestamp_ntz"))
