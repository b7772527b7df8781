"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The headline sums the two routes of this engine (full and probing) over the settings. The reverse and influence-ordered
scans, which are baselines, stand in "baselines" with their counted top-k evaluations, sweeps in "sweeps".
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from wideappeal.operators import centroids, dispersion, measures, probing
from wideappeal.operators.topk import BlockIndex
from wideappeal.plans.cut import cut
from wideappeal.session import local, ship
from wideappeal.sources import generate
from wideappeal.sources.fixtures import preferences, products

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))


def main() -> None:
    spark = ship(local(CPUS, CPUS, os.environ.get("BENCH_MEMORY", "8g")))
    seconds: dict[str, float] = {}
    extra: dict[str, object] = {}
    baselines: dict[str, object] = {}
    sweeps: dict[str, object] = {}

    def run(name, fn, where=seconds):
        t = time.perf_counter()
        got = fn()
        where[name] = round(time.perf_counter() - t, 3)
        return got

    def full(name, p, w, k, r):
        c = run(f"{name}_full", lambda: cut(centroids.candidates(p, w, k)))
        ids = run(f"{name}_greedy", lambda: [x["pid"] for x in dispersion.greedy(c, r).collect()])
        extra[f"{name}_full_diversity"] = round(measures.diversity(c, ids), 4)
        return c

    def probe(name, p, w, k, r, probes, c):
        st = run(f"{name}_probe", lambda: probing.probe_select(p, w, k, r, probes))
        extra[f"{name}_probe_diversity"] = round(measures.diversity(c, st.chosen), 4)

    run("warm_up", lambda: cut(centroids.candidates(products(spark, SF).limit(500), preferences(spark, SF).limit(500), 5)))
    # quality setting: 5,000 x 5,000, k 10, r 5, 100 probes
    p, w = cut(generate.uniform(spark, 5000)), cut(generate.uniform_prefs(spark, 5000))
    c = full("quality", p, w, 10, 5)
    probe("quality", p, w, 10, 5, 100, c)
    # scalability setting: 10,000 x 10,000, k 10, r 10; the reverse routes beside them on 5,000 preferences
    p, w = cut(generate.uniform(spark, 10000)), cut(generate.uniform_prefs(spark, 10000))
    c = full("scale", p, w, 10, 10)
    probe("scale", p, w, 10, 10, 100, c)
    few = cut(w.filter("wid < 5000"))
    c = run("forward_10000x5000", lambda: cut(centroids.candidates(p, few, 10)), baselines)
    got = run("reverse_10000x5000", lambda: centroids.by_reverse_counted(p, few, 10), baselines)
    baselines["reverse_topk_evaluations"], same = got[1], got[0].count() == c.count()
    got = run("influence_10000x5000", lambda: centroids.by_influence_scan(p, few, 10), baselines)
    baselines |= {"influence_topk_evaluations": got[1]["calls"], "forward_topk_evaluations": few.count(), "same_candidates": same and got[0].count() == c.count()}
    # sensitivity setting: 100,000 x 100,000, k 30, r 10, 500 probes
    p, w = cut(generate.uniform(spark, 100_000)), cut(generate.uniform_prefs(spark, 100_000))
    c = full("sensitivity", p, w, 30, 10)
    probe("sensitivity", p, w, 30, 10, 500, c)
    for n in (100, 250, 1000):
        st = run(f"probes_{n}", lambda: probing.probe_select(p, w, 30, 10, n), sweeps)
        sweeps[f"probes_{n}_diversity"] = round(measures.diversity(c, st.chosen), 4)
    index = run("index", lambda: BlockIndex(p), sweeps)
    for mode in ("logical", "lru"):  # the probes' own block reads with a buffer of 100 blocks
        sweeps[f"probe_1000_blocks_{mode}"] = int(sum(measures.block_io(index, [x["g"] for x in st.probes], 30, mode)))
    for share in (0.001, 0.01, 0.1):
        s = int(share * 100_000)
        st = run(f"seed_sample_{share}", lambda: probing.probe_select(p, w, 30, 10, 100, s), sweeps)
        sweeps[f"seed_sample_{share}_diversity"] = round(measures.diversity(c, st.chosen), 4)
    many = cut(generate.uniform_prefs(spark, 500_000))
    c = full("prefs_500k", p, many, 30, 10)
    probe("prefs_500k", p, many, 30, 10, 100, c)
    for kind in ("CL", "CO", "AC"):
        x = cut(generate.GENERATORS[kind](spark, 100_000))
        c = full(f"sensitivity_{kind.lower()}", x, w, 30, 10)
        probe(f"sensitivity_{kind.lower()}", x, w, 30, 10, 500, c)
    # all offers of the tables against all orders: 590,973 x 150,000 at sf0.1
    p, w = cut(products(spark, SF, "OFF")), cut(preferences(spark, SF, "orders"))
    c = full("offers", p, w, 30, 10)
    probe("offers", p, w, 30, 10, 500, c)
    # six-attribute profile of the parts against all orders
    p, w = cut(products(spark, SF, "PRT", 6)), cut(preferences(spark, SF, "orders", 6))
    c = full("profile_m6", p, w, 30, 10)
    probe("profile_m6", p, w, 30, 10, 500, c)
    total = round(sum(v for k, v in seconds.items() if k != "warm_up"), 3)
    print(json.dumps({"metric": "headline_seconds", "value": total, "unit": "sec", "queries": seconds, "diversity": extra, "baselines": baselines, "sweeps": sweeps, "sf": SF.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
