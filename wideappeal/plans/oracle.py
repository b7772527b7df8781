"""DuckDB text of the methods, by other routes than the Spark plans where one exists."""

from __future__ import annotations

from wideappeal.sources.fixtures import Duck, preference_sql, product_sql


def base(kind: str = "UN", prefs: str = "customers", m: int = 3, where_p: str = "", where_w: str = "") -> str:
    """CTEs p and w."""
    p = f"SELECT * FROM ({product_sql(kind, m, Duck)}) {where_p}"
    w = f"SELECT * FROM ({preference_sql(prefs, m, Duck)}) {where_w}"
    return f"p AS MATERIALIZED ({p}),\nw AS MATERIALIZED ({w})"


def score(m: int, a: str = "p", g: str = "w") -> str:
    return " + ".join(f"{a}.a{i} * {g}.g{i}" for i in range(1, m + 1))


def top(k: int, m: int = 3, ties: str = "strict") -> str:
    """CTE t (wid, pid, score, rk)."""
    rank = "row_number() OVER (PARTITION BY wid ORDER BY score DESC, pid)" if ties == "strict" else "rank() OVER (PARTITION BY wid ORDER BY score DESC)"
    return f"t AS MATERIALIZED (SELECT wid, pid, score, rk FROM (SELECT *, {rank} AS rk FROM (SELECT wid, pid, {score(m)} AS score FROM w CROSS JOIN p)) WHERE rk <= {k})"


def weight(i: int, m: int, g: str = "w") -> str:
    return f"{g}.g{i}::DOUBLE / (" + " + ".join(f"{g}.g{j}" for j in range(1, m + 1)) + ")"


def cent(m: int = 3, source: str = "t", name: str = "c") -> str:
    """CTE c (pid, n, s1.., c1.., u1..) of pairs in source."""
    s = ", ".join(f"sum({weight(i, m)}) AS s{i}" for i in range(1, m + 1))
    norm = "sqrt(" + " + ".join(f"s{i}*s{i}" for i in range(1, m + 1)) + ")"
    more = ", ".join([*[f"s{i}/n AS c{i}" for i in range(1, m + 1)], *[f"s{i}/{norm} AS u{i}" for i in range(1, m + 1)]])
    return f"{name} AS MATERIALIZED (SELECT *, {more} FROM (SELECT {source}.pid, count(*) AS n, {s} FROM {source} JOIN w USING (wid) GROUP BY {source}.pid))"


def dot(a: str, b: str, m: int) -> str:
    return "(" + " + ".join(f"{a}.u{i}*{b}.u{i}" for i in range(1, m + 1)) + ")"


def greedy(r: int, m: int = 3, c: str = "c", name: str = "sel") -> str:
    """CTE chain ending in `name`r (pos, pid, gain)."""
    out = [f"{name}0 AS MATERIALIZED (SELECT a.pid AS p, b.pid AS q, 1 - {dot('a', 'b', m)} AS d FROM {c} a JOIN {c} b ON a.pid < b.pid ORDER BY round(1 - {dot('a', 'b', m)}, 9) DESC, a.pid, b.pid LIMIT 1)",
           f"{name}2 AS MATERIALIZED (SELECT 1 AS pos, p AS pid, 0.0::DOUBLE AS gain FROM {name}0 UNION ALL SELECT 2, q, d FROM {name}0)"]
    for i in range(3, r + 1):
        last = f"{name}{i - 1}"
        pick = f"SELECT {i} AS pos, x.pid, sum(1 - {dot('x', 'y', m)}) AS gain FROM {c} x, (SELECT {c}.* FROM {last} JOIN {c} USING (pid)) y WHERE x.pid NOT IN (SELECT pid FROM {last}) GROUP BY x.pid ORDER BY round(gain, 9) DESC, x.pid LIMIT 1"
        out.append(f"{name}{i} AS MATERIALIZED (SELECT * FROM {last} UNION ALL (SELECT * FROM ({pick})))")
    return ",\n".join(out)


def selection(r: int, c: str = "c", name: str = "sel") -> str:
    return f"SELECT s.pos::BIGINT AS pos, s.pid, {c}.n::BIGINT AS n_audience, round(s.gain, 6) AS gain FROM {name}{r} s JOIN {c} USING (pid)"


def probing(probes: int, r: int, k: int, s: int | None, m: int = 3, seed: int = 0, growth: str = "listing", exclude: bool = True, next_by: str = "cosine", batch: int = 1, sets: str | None = None) -> str:
    """CTE chain of a probe-guided run: probe{probes} (i, wid, total, chosen), pc{probes} centroids, and the last choice sel{probes}_{size}.

    sets: distance of two audiences (i.i, x.n, y.n) for the choice; probes stay guided by cosine.
    """
    key = f"('0x' || substr(md5('s:{seed}:' || CAST(wid AS VARCHAR)), 1, 7))::BIGINT"
    wn = "sqrt(" + " + ".join(f"(g{i}*g{i})::DOUBLE" for i in range(1, m + 1)) + ")"
    sample = "wu" if s is None else f"wu JOIN (SELECT wid FROM w ORDER BY {key}, wid LIMIT {s}) USING (wid)"
    out = [f"wu AS MATERIALIZED (SELECT wid, {', '.join(f'g{i}/{wn} AS u{i}' for i in range(1, m + 1))} FROM w)",
           f"samp AS MATERIALIZED (SELECT wu.* FROM {sample})",
           f"seed AS MATERIALIZED (SELECT a.wid AS p, b.wid AS q FROM samp a JOIN samp b ON a.wid < b.wid ORDER BY round(1 - {dot('a', 'b', m)}, 9) DESC, a.wid, b.wid LIMIT 1)",
           "probe2 AS MATERIALIZED (SELECT 1 AS i, p AS wid, NULL::DOUBLE AS total, 0 AS chosen FROM seed UNION ALL SELECT 2, q, NULL, 0 FROM seed)"]
    size, i, before = 2, 2, None
    while True:
        if before is not None:
            chosen = f"(SELECT pc{before}.* FROM sel{before}_{size} JOIN pc{before} USING (pid))"
            free = f"WHERE x.wid NOT IN (SELECT wid FROM probe{before})" if exclude else ""
            order = "x.wid" if next_by == "first" else "round(sum(1 - " + dot("x", "y", m) + "), 9) DESC, x.wid"
            pick = f"SELECT x.wid, sum(1 - {dot('x', 'y', m)}) AS total FROM wu x, {chosen} y {free} GROUP BY x.wid ORDER BY {order} LIMIT {i - before}"
            out.append(f"probe{i} AS MATERIALIZED (SELECT * FROM probe{before} UNION ALL (SELECT {i}, wid, total, {size} FROM ({pick})))")
            size = min(r, i + 1 if growth == "listing" else i)
        out.append(f"pt{i} AS MATERIALIZED (SELECT t.wid, t.pid FROM t JOIN (SELECT DISTINCT wid FROM probe{i}) USING (wid))")
        out.append(cent(m, f"pt{i}", f"pc{i}"))
        if sets is None:
            out.append(greedy(size, m, f"pc{i}", f"sel{i}_"))
        else:
            out.append(f"n{i} AS MATERIALIZED (SELECT pid, count(*) AS n FROM pt{i} GROUP BY pid)")
            out.append(f"i{i} AS MATERIALIZED (SELECT a.pid AS p, b.pid AS q, count(*) AS i FROM pt{i} a JOIN pt{i} b ON a.wid = b.wid AND a.pid < b.pid GROUP BY 1, 2)")
            out.append(greedy_sets(size, sets, f"sel{i}_").replace("FROM n x JOIN n y", f"FROM n{i} x JOIN n{i} y").replace("LEFT JOIN i ON", f"LEFT JOIN i{i} i ON"))
        if i == probes:
            return ",\n".join(out)
        before, i = i, min(probes, i + batch)


def last_size(probes: int, r: int, growth: str = "listing") -> int:
    return 2 if probes == 2 else min(r, probes + 1 if growth == "listing" else probes)


def greedy_sets(r: int, distance: str, name: str = "sj") -> str:
    """CTE chain of the farthest-sum greedy under a set distance: n (pid, n) and i (p < q, i) must stand before it."""
    out = [f"{name}d AS MATERIALIZED (SELECT x.pid AS p, y.pid AS q, CASE WHEN i.i IS NULL THEN 1.0::DOUBLE ELSE {distance} END AS d FROM n x JOIN n y ON x.pid <> y.pid LEFT JOIN i ON i.p = least(x.pid, y.pid) AND i.q = greatest(x.pid, y.pid))",
           f"{name}0 AS MATERIALIZED (SELECT p, q, d FROM {name}d WHERE p < q ORDER BY round(d, 9) DESC, p, q LIMIT 1)",
           f"{name}2 AS MATERIALIZED (SELECT 1 AS pos, p AS pid, 0.0::DOUBLE AS gain FROM {name}0 UNION ALL SELECT 2, q, d FROM {name}0)"]
    for k in range(3, r + 1):
        last = f"{name}{k - 1}"
        pick = f"SELECT {k} AS pos, x.p AS pid, sum(x.d) AS gain FROM {name}d x JOIN {last} y ON x.q = y.pid WHERE x.p NOT IN (SELECT pid FROM {last}) GROUP BY x.p ORDER BY round(sum(x.d), 9) DESC, x.p LIMIT 1"
        out.append(f"{name}{k} AS MATERIALIZED (SELECT * FROM {last} UNION ALL (SELECT * FROM ({pick})))")
    return ",\n".join(out)


def pruned(kind: str, prefs: str, m: int, n: int | None, q: int | None, k: int) -> str:
    """CTEs pall (first n products), w (first q preferences) and p: products that fewer than k others dominate (weights above 0)."""
    first = lambda sql, key, many: f"SELECT * FROM ({sql})" + (f" ORDER BY {key} LIMIT {many}" if many else "")
    ge = " AND ".join(f"y.a{i} >= x.a{i}" for i in range(1, m + 1))
    ne = " OR ".join(f"y.a{i} <> x.a{i}" for i in range(1, m + 1))
    return (f"pall AS MATERIALIZED ({first(product_sql(kind, m, Duck), 'pid', n)}),\n"
            f"w AS MATERIALIZED ({first(preference_sql(prefs, m, Duck), 'wid', q)}),\n"
            f"above AS MATERIALIZED (SELECT x.pid FROM pall x JOIN pall y ON {ge} AND ({ne} OR y.pid < x.pid) GROUP BY x.pid HAVING count(*) >= {k}),\n"
            f"p AS MATERIALIZED (SELECT * FROM pall WHERE pid NOT IN (SELECT pid FROM above))")
