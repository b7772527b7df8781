"""Products and preferences made from the given tables, as SQL text for Spark and for DuckDB.

One definition per fixture; the two dialects differ in hashing and integer division only. All columns are integers.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TYPES = ("view", "click", "purchase", "signup", "error")


class Spark:
    name = "spark"

    @staticmethod
    def h(tag: str, i: int, key: str) -> str:
        return f"(cast(conv(substr(md5(concat('{tag}:{i}:', cast({key} AS string))), 1, 7), 16, 10) AS bigint) % 10000)"

    @staticmethod
    def div(a: str, b: str) -> str:
        return f"(({a}) div ({b}))"

    @staticmethod
    def days(ts: str) -> str:
        return f"datediff(cast({ts} AS date), date'1995-01-01')"

    @staticmethod
    def item(array: str, i: int) -> str:
        return f"cast({array}[{i}] AS double)"


class Duck(Spark):
    name = "duck"

    @staticmethod
    def h(tag: str, i: int, key: str) -> str:
        return f"((('0x' || substr(md5('{tag}:{i}:' || CAST({key} AS VARCHAR)), 1, 7))::BIGINT) % 10000)"

    @staticmethod
    def div(a: str, b: str) -> str:
        return f"(({a}) // ({b}))"

    @staticmethod
    def days(ts: str) -> str:
        return f"date_diff('day', DATE '1995-01-01', CAST({ts} AS DATE))"

    @staticmethod
    def item(array: str, i: int) -> str:
        return f"{array}[{i + 1}]::DOUBLE"


def _clamp(x: str) -> str:
    return f"least(10000, greatest(0, {x}))"


def _cents(x: str) -> str:
    return f"CAST(round({x} * 100) AS bigint)"


def _scaled(d, inner: str, key: str, cols: list[str], letter: str, low: int = 0, high: int = 10000) -> str:
    """(key, letter1..) with raw columns brought to low..high."""
    out = ", ".join(f"CAST({low} + {d.div(f'(x{i} - min(x{i}) OVER ()) * {high - low}', f'greatest(1, max(x{i}) OVER () - min(x{i}) OVER ())')} AS bigint) AS {letter}{i}" for i in range(1, len(cols) + 1))
    raw = ", ".join(f"CAST({c} AS bigint) AS x{i}" for i, c in enumerate(cols, 1))
    name = "pid" if letter == "a" else "wid"
    return f"SELECT {name}, {out} FROM (SELECT {key} AS {name}, {raw} FROM {inner})"


def product_sql(kind: str, m: int = 3, d=Spark) -> str:
    """SQL of (pid, a1..am) for a product fixture: UN, CO, AC, ACplane, CL, PRT, SUP, TIE, OFF, EMB, DOC."""
    h = lambda i, key="p_partkey", tag="p": d.h(tag, i, key)
    cols = lambda f: ", ".join(f"CAST({f(i)} AS bigint) AS a{i}" for i in range(1, m + 1))
    if kind == "UN":
        return f"SELECT p_partkey AS pid, {cols(lambda i: h(i - 1))} FROM part"
    if kind == "CO":
        return f"SELECT p_partkey AS pid, {cols(lambda i: _clamp(f'{h(8)} + {d.div(h(i - 1), 10)} - 500'))} FROM part"
    if kind == "AC":
        level = f"(5000 + {d.div(f'{h(9)} + {h(10)} + {h(11)} + {h(12)}', 8)} - 2500)"
        mean = d.div(" + ".join(h(i) for i in range(m)) + f" + {m // 2}", m)
        return f"SELECT p_partkey AS pid, {cols(lambda i: _clamp(f'{level} + {h(i - 1)} - {mean}'))} FROM part"
    if kind == "ACplane":
        s = " + ".join(f"1 + {h(i)}" for i in range(m))
        return f"SELECT p_partkey AS pid, {cols(lambda i: d.div(f'10000 * (1 + {h(i - 1)})', s) + ' + ' + d.div(h(i + 2), 50))} FROM part"
    if kind == "CL":
        return f"SELECT p_partkey AS pid, {cols(lambda i: d.div(d.h('c', i - 1, 'p_partkey % 5'), 2) + ' + ' + d.div(f'{h(i - 1)} + {h(m + i - 1)}', 4))} FROM part"
    if kind == "PRT":
        lines = f"(SELECT l_partkey, count(*) AS n, sum(CAST(l_quantity AS bigint)) AS q, sum({_cents('l_discount')}) AS dc, sum({_cents('l_tax')}) AS tx FROM lineitem GROUP BY l_partkey)"
        raw = ["p_size", "round((1000 - p_retailprice) * 10)", d.div("q * 100", "n"), d.div("dc * 1000", "n"), "n", d.div("(8 * n - tx) * 1000", "n")]
        return _scaled(d, f"part JOIN {lines} l ON p_partkey = l_partkey", "p_partkey", raw[:m], "a")
    if kind == "TIE":
        lines = "(SELECT l_partkey, max(CAST(l_quantity AS bigint)) AS q FROM lineitem GROUP BY l_partkey)"
        return f"SELECT p_partkey AS pid, CAST(p_size AS bigint) AS a1, CAST(greatest(0, 1000 - round(p_retailprice)) AS bigint) AS a2, q AS a3 FROM part JOIN {lines} l ON p_partkey = l_partkey"
    if kind == "SUP":
        lines = "(SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, sum(CAST(l_quantity AS bigint)) AS q, count(*) AS n FROM lineitem GROUP BY l_suppkey)"
        return _scaled(d, f"supplier JOIN {lines} l ON s_suppkey = l_suppkey", "s_suppkey", ["round((s_acctbal + 1000) * 100)", "parts", d.div("q * 100", "n")][:m], "a")
    if kind == "OFF":
        group = f"(SELECT l_partkey, l_suppkey, max(CAST(l_quantity AS bigint)) AS q, min(l_extendedprice) AS pr, max({_cents('l_discount')}) AS dc, min({_cents('l_tax')}) AS tx, max(l_shipdate) AS sd FROM lineitem GROUP BY l_partkey, l_suppkey)"
        raw = ["q", "round((105000 - pr) * 100)", "dc", "8 - tx", d.days("sd"), "p_size"]
        return _scaled(d, f"{group} o JOIN part ON p_partkey = l_partkey", "l_partkey * 100000 + l_suppkey", raw[:m], "a")
    if kind == "EMB":
        return f"SELECT vec_id AS pid, {cols(lambda i: f'greatest(0, round(({d.item('embedding', i - 1)} + 1) * 5000))')} FROM embeddings"
    if kind == "DOC":
        words = "length(text) - length(replace(text, ' ', '')) + 1"
        return _scaled(d, "documents d JOIN labels l ON d.doc_id = l.doc_id", "d.doc_id", ["n_chars", words, "quality * (1 - toxic) * 10000"][:m], "a")
    raise ValueError(kind)


def preference_sql(kind: str, m: int = 3, d=Spark) -> str:
    """SQL of (wid, g1..gm) for a preference fixture: customers, orders, observed, events."""
    if kind == "customers":
        return "SELECT c_custkey AS wid, " + ", ".join(f"CAST(1 + {d.h('w', i - 1, 'c_custkey')} AS bigint) AS g{i}" for i in range(1, m + 1)) + " FROM customer"
    if kind == "orders":
        return "SELECT o_orderkey AS wid, " + ", ".join(f"CAST(1 + {d.h('o', i - 1, 'o_orderkey')} AS bigint) AS g{i}" for i in range(1, m + 1)) + " FROM orders"
    if kind == "observed":
        inner = f"(SELECT o_custkey, sum(CAST(l_quantity AS bigint)) AS q, sum({_cents('l_discount')}) AS dc, sum({_cents('l_tax')}) AS tx FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey)"
        return _scaled(d, f"{inner} o", "o_custkey", ["q", "dc", "tx"][:m], "g", 1)
    if kind == "events":
        return "SELECT user_id AS wid, " + ", ".join(f"CAST(1 + sum(CASE WHEN event_type = '{t}' THEN {_cents('value')} ELSE 0 END) AS bigint) AS g{i}" for i, t in enumerate(TYPES[:m], 1)) + " FROM events GROUP BY user_id"
    raise ValueError(kind)


TABLES = ("part", "lineitem", "supplier", "customer", "orders", "events", "embeddings", "documents", "labels", "nation", "region")


#: Fixtures made of hashes of a key alone, and keys from which such tables are dealt over all cores before they are hashed.
HASHED, DEAL_ROWS = ("UN", "CO", "AC", "ACplane", "CL", "customers", "orders"), 100_000


def _dealt(df: DataFrame) -> DataFrame:
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(2 * cores) if df.rdd.getNumPartitions() < cores and df.count() >= DEAL_ROWS else df


def read(spark: SparkSession, sf_dir: str, sql: str, deal: bool = False) -> DataFrame:
    """Run SQL over the Parquet tables it names; the scans are pruned and filtered by Catalyst as usual. deal: work on the
    rows is dear, so few partitions of a small file are dealt anew first (of the columns the SQL uses)."""
    import re

    used = [t for t in TABLES if re.search(rf"\b{t}\b", sql)]
    frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in used}
    frames = {t: _dealt(x) for t, x in frames.items()} if deal else frames
    return spark.sql(re.sub(r"\b(FROM|JOIN)\s+(" + "|".join(used) + r")\b(?!\s*\.)", lambda x: f"{x[1]} {{{x[2]}}} AS {x[2]}", sql).replace(" AS documents d", " AS d").replace(" AS labels l", " AS l"), **frames)


def products(spark: SparkSession, sf_dir: str, kind: str = "UN", m: int = 3) -> DataFrame:
    return read(spark, sf_dir, product_sql(kind, m), kind in HASHED)


def preferences(spark: SparkSession, sf_dir: str, kind: str = "customers", m: int = 3) -> DataFrame:
    return read(spark, sf_dir, preference_sql(kind, m), kind in HASHED)
