"""Probe-guided selection: few well-chosen top-k queries instead of one per customer.

Each round asks one preference for its best k products, adds it to the partial centroids of those products, chooses
anew among them, and picks as next probe the preference farthest in total from the choice. The loop is sequential by
nature; the answers and partial centroids it keeps are k rows per probe.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.functions.distance import literal_dot, units
from wideappeal.model import dims_of
from wideappeal.operators import dispersion, prune, topk
from wideappeal.operators.sampling import default_size, hash_sample
from wideappeal.plans.cut import cut

#: Preferences that the driver holds; vectors that a pass over more of them brings, of which later picks are made.
LOCAL_PREFS, FAR = 1_000_000, 20_000


@dataclass
class ProbeState:
    """What a run keeps: enough to continue, and to keep up with changes."""

    m: int
    k: int
    r: int
    params: dict
    probes: list[dict] = field(default_factory=list)  # i, wid, g, sum_distance, full, topk [(pid, score)]
    sums: dict[int, tuple[int, list[float]]] = field(default_factory=dict)  # pid -> (n, sum of weights)
    chosen: list[int] = field(default_factory=list)
    gains: list[float] = field(default_factory=list)

    def centroids(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        pid = np.array(sorted(self.sums), np.int64)
        s = np.array([self.sums[p][1] for p in pid.tolist()], np.float64).reshape(len(pid), self.m)
        return pid, np.array([self.sums[p][0] for p in pid.tolist()], np.int64), kernel.unit(s)

    def add(self, w: np.ndarray, pids, sign: int = 1) -> None:
        for p in pids:
            n, s = self.sums.get(p, (0, [0.0] * self.m))
            n, s = n + sign, [a + sign * float(b) for a, b in zip(s, w)]
            if n:
                self.sums[p] = (n, s)
            else:
                self.sums.pop(p, None)

    def choose(self, size: int) -> None:
        pid, _, u = self.centroids()
        picks = kernel.greedy(u, pid, min(size, len(pid)))
        self.chosen, self.gains = [int(pid[i]) for i, _ in picks], [g for _, g in picks]

    def direction(self) -> np.ndarray:
        """Sum of unit centroids of the choice: total distance of a unit vector v is |choice| - v . direction."""
        pid, _, u = self.centroids()
        return u[np.searchsorted(pid, np.array(self.chosen, np.int64))].sum(0)

    def thresholds(self) -> dict[str, float]:
        """Least total distance of a probe when it was picked: of all picks, of those against r products, and per product."""
        picked = [x for x in self.probes if x["sum_distance"] is not None]
        full = [x["sum_distance"] for x in picked if x["chosen"] >= self.r]
        return {"paper": min((x["sum_distance"] for x in picked), default=-math.inf), "full": min(full, default=-math.inf), "mean": min((x["sum_distance"] / x["chosen"] for x in picked), default=-math.inf)}

    def selection(self, spark: SparkSession) -> DataFrame:
        return dispersion.selection(spark, [(p, self.sums[p][0], g) for p, g in zip(self.chosen, self.gains)])

    def log(self, spark: SparkSession) -> DataFrame:
        rows = [(x["i"], x["wid"], x["sum_distance"], [tuple(t) for t in x["topk"]]) for x in self.probes]
        return spark.createDataFrame(rows, "i int, wid long, sum_distance double, topk array<struct<pid:long,score:long>>")

    def centroid_frame(self, spark: SparkSession) -> DataFrame:
        rows = [(p, n, *[float(x) for x in s], *[float(x) / n for x in s]) for p, (n, s) in sorted(self.sums.items())]
        cols = ", ".join(f"s{i} double" for i in range(1, self.m + 1)) + ", " + ", ".join(f"c{i} double" for i in range(1, self.m + 1))
        return spark.createDataFrame(rows, f"pid long, n long, {cols}")

    def save(self, spark: SparkSession, path: str) -> None:
        """One Parquet row; small by construction."""
        body = {**self.__dict__, "sums": [[p, n, list(s)] for p, (n, s) in self.sums.items()]}
        spark.createDataFrame([(json.dumps(body),)], "state string").coalesce(1).write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> ProbeState:
        """A saved state, or the latest whole one of a folder of numbered states."""
        numbered = versions(spark, path)
        body = json.loads(spark.read.parquet(numbered[-1] if numbered else path).first()["state"])
        body["sums"] = {p: (n, s) for p, n, s in body["sums"]}
        for x in body["probes"]:
            x["topk"] = [tuple(t) for t in x["topk"]]
        return ProbeState(**body)


def versions(spark: SparkSession, path: str, prefix: str = "state-") -> list[str]:
    """Folders path/<prefix><number> that were written to their end, in order of the number."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(where):
        return []
    found = [x.getPath() for x in fs.listStatus(where) if x.isDirectory() and x.getPath().getName().startswith(prefix)]
    whole = [x.toString() for x in found if fs.exists(spark.sparkContext._jvm.org.apache.hadoop.fs.Path(x, "_SUCCESS"))]
    return sorted(whole, key=lambda x: int(x.rsplit(prefix, 1)[1]))


class Products:
    """Answers top-k for single vectors: from driver memory if the pruned products fit, else by one Spark job each."""

    def __init__(self, p: DataFrame, w: DataFrame, k: int, pruned: bool = True):
        self.m = dims_of(p, "a")
        if pruned:
            p = prune.skyband(p, k, "strict", prune.weights_positive(w))
        self.p = cut(p)
        self.held = topk.collect_products(self.p) if topk.fits(self.p) else None

    def top(self, g: np.ndarray, k: int) -> list[tuple[int, int]]:
        if self.held is None:
            return [(x["pid"], x["score"]) for x in topk.topk_one(self.p, g, k).orderBy("rk").collect()]
        pid, a = self.held
        _, col, score, _ = kernel.top(np.asarray(g, np.float64)[None, :], a, k, "strict")
        return [(int(pid[c]), int(s)) for c, s in zip(col, score)]


class Prefs:
    """Picks probes: NumPy on the driver for few preferences, else one top-n pass over cached unit vectors."""

    def __init__(self, w: DataFrame, where: str = "auto"):
        self.m = dims_of(w, "g")
        self.cols = [f"g{i}" for i in range(1, self.m + 1)]
        size = w.limit(LOCAL_PREFS + 1).count()
        self.local = where == "driver" or where == "auto" and size <= LOCAL_PREFS
        self.w = w
        if self.local:
            self.wid, self.g = topk.to_numpy(w, "wid", self.cols)
            self.u = kernel.unit(self.g)
            self.size = len(self.wid)
            self.free, self.gone = np.ones(self.size, bool), set()
        else:
            self.frame = cut(units(w.select("wid", *self.cols), "g"))
            self.size = self.frame.count()
            self.wid, self.g, self.u, self.known = np.empty(0, np.int64), np.empty((0, self.m)), np.empty((0, self.m)), []

    def seeds(self, s: int | None, seed: int) -> list[tuple[int, list[int]]]:
        sample = hash_sample(self.w.select("wid", *self.cols), "wid", s, seed, self.size)
        pair = dispersion.farthest_pair(units(sample, "g"), "wid")
        ids = [x["wid"] for x in sample.limit(1).collect()] if pair is None else list(pair[:2])
        return [self.get(i) for i in ids]

    def get(self, wid: int) -> tuple[int, list[int]]:
        if self.local:
            i = int(np.searchsorted(self.wid, wid))
            return wid, self.g[i].astype(int).tolist()
        x = self.frame.filter(F.col("wid") == wid).first()
        return wid, [x[c] for c in self.cols]

    def farthest(self, direction: np.ndarray, size: int, used: set[int], exclude: bool, n: int = 1, first_only: bool = False):
        """[(wid, g, total distance)] of the n preferences farthest from the choice; ties by smaller wid. first_only: next by id."""
        if self.local:
            total = size - self.u @ direction
            key = np.zeros(self.size) if first_only else np.round(total, 9)
            if exclude:
                for x in used - self.gone:
                    self.free[np.searchsorted(self.wid, x)] = False
                self.gone |= used
                key = np.where(self.free, key, -np.inf)
            if n == 1:  # wids ascend: the first maximum has the smallest
                order = [int(key.argmax())] if self.size else []
            else:
                some = np.argpartition(-key, min(n, self.size) - 1)[:n]
                some = np.flatnonzero(key >= key[some].min())
                order = some[np.lexsort((self.wid[some], -key[some]))][:n]
            return [(int(self.wid[i]), self.g[i].astype(int).tolist(), float(total[i])) for i in order if key[i] > -np.inf]
        if not first_only and min(direction) >= 0:
            got = self._remembered(direction, size, used, exclude, n)
            if got is None:
                self._look(direction)
                got = self._remembered(direction, size, used, exclude, n)
            if got is not None:
                return got
        rest = self.frame
        if exclude and used:
            gone = self.w.sparkSession.createDataFrame([(int(x),) for x in used], "wid long")
            rest = rest.join(F.broadcast(gone), "wid", "left_anti")  # at most `probes` ids
        total = F.lit(float(size)) - literal_dot(self.m, "u", direction)
        order = [F.asc("wid")] if first_only else [F.desc(F.round("total", 9)), F.asc("wid")]
        got = rest.withColumn("total", total).orderBy(*order).limit(n).collect()
        return [(x["wid"], [x[c] for c in self.cols], x["total"]) for x in got]


    def _look(self, direction: np.ndarray) -> None:
        """Keep the FAR vectors farthest from a direction; all others have at least the last one's product with it."""
        cols = [*self.cols, *[f"u{i}" for i in range(1, self.m + 1)], "__near"]
        near = self.frame.withColumn("__near", literal_dot(self.m, "u", direction))
        wid, x = topk.to_numpy(near.orderBy("__near", "wid").limit(FAR), "wid", cols)
        if len(self.wid) + FAR > LOCAL_PREFS:
            self.wid, self.g, self.u, self.known = self.wid[:0], self.g[:0], self.u[:0], []
        self.known.append((np.asarray(direction, np.float64), float(x[:, -1].max(initial=-math.inf)) if len(wid) == FAR else math.inf))
        self.wid, first = np.unique(np.concatenate([self.wid, wid]), return_index=True)
        self.g = np.concatenate([self.g, x[:, : self.m]])[first]
        self.u = np.concatenate([self.u, x[:, self.m : 2 * self.m]])[first]

    def _remembered(self, direction, size: int, used: set[int], exclude: bool, n: int):
        """The n farthest among the vectors kept, if no other can be as far; else None.

        A vector has no part below 0, so if a direction has at least `part` times each part of an earlier one, products
        with it are at least `part` times those with the earlier one.
        """
        least = -math.inf
        for before, bound in self.known:
            some = before > 0
            if math.isinf(bound) or some.any():
                least = max(least, bound if math.isinf(bound) else float((direction[some] / before[some]).min()) * bound)
        near = self.u @ direction
        free = ~np.isin(self.wid, np.fromiter(used, np.int64, len(used))) if exclude else np.ones(len(near), bool)
        some = np.flatnonzero(free)
        key = np.round(size - near[some], 9)
        some = some[np.lexsort((self.wid[some], -key))][:n]
        if math.isfinite(least) and (len(some) < n or not near[some].max() < least - 1e-8):  # compared at 9 digits
            return None
        return [(int(self.wid[i]), self.g[i].astype(int).tolist(), float(size - near[i])) for i in some] if self.known else None


def probe_select(p: DataFrame, w: DataFrame, k: int, r: int, probes: int | None = 100, s: int | None = -1, seed: int = 0, growth: str = "listing",
                 exclude_used: bool = True, next_by: str = "cosine", batch: int = 1, distance: str = "cosine", where: str = "auto", pruned: bool = True) -> ProbeState:
    """Run `probes` top-k queries (None: one per preference), the two seeds included.

    s: size of the seed sample (-1: a hundredth, None: all). growth: how many products are chosen after query i:
    'listing' i + 1, 'prose' i, both at most r. exclude_used: never probe a vector twice. next_by: 'cosine' the farthest
    vector, 'first' simply the next id. batch: probes taken per pass over W. distance: 'cosine', or a set measure for
    the choice (probes stay guided by cosine).
    """
    if r < 2:
        raise ValueError("r must be at least 2")
    if probes is not None and probes < max(2, r):
        raise ValueError("probes must be at least r and 2")
    prods, prefs = Products(p, w, k, pruned), Prefs(w, where)
    if s == -1:
        s = default_size(prefs.size)
    probes = prefs.size if probes is None else min(probes, prefs.size) if exclude_used else probes
    state = ProbeState(prods.m, k, r, {"probes": probes, "s": s, "seed": seed, "growth": growth, "exclude_used": exclude_used, "next_by": next_by, "distance": distance})
    members: dict[int, set[int]] = {}
    used: set[int] = set()
    pairs = kernel.Pairs(prods.m)  # of the partial centroids: a probe changes at most k of them

    def ask(wid, g, total, chosen):
        answer = prods.top(np.array(g), k)
        if wid not in used:
            state.add(np.array(g) / sum(g), [x for x, _ in answer])
            if distance == "cosine":
                pairs.update({x: state.sums[x][1] for x, _ in answer})
            for x, _ in answer:
                members.setdefault(x, set()).add(wid)
        used.add(wid)
        state.probes.append({"i": len(state.probes) + 1, "wid": wid, "g": [int(x) for x in g], "sum_distance": total, "chosen": chosen, "topk": answer})

    def choose(size):
        if distance == "cosine":
            picks = kernel.greedy(pairs.u, pairs.ids, min(size, len(pairs.ids)), pairs.farthest())
            state.chosen, state.gains = [int(pairs.ids[i]) for i, _ in picks], [g for _, g in picks]
        else:
            state.chosen, state.gains = greedy_members(members, size, distance)

    for wid, g in prefs.seeds(s, seed):
        ask(wid, g, None, 0)
    choose(2)
    while len(state.probes) < probes:
        direction = pairs.u[np.searchsorted(pairs.ids, np.array(state.chosen, np.int64))].sum(0) if distance == "cosine" else state.direction()
        got = prefs.farthest(direction, len(state.chosen), used, exclude_used, min(batch, probes - len(state.probes)), next_by == "first")
        if not got:
            break
        for wid, g, total in got:
            ask(wid, g, total, len(state.chosen))
        i = len(state.probes)
        choose(min(r, i + 1 if growth == "listing" else i))
    if len(state.probes) >= 2 and len(state.chosen) < r:
        choose(r)
    return state


def greedy_members(members: dict[int, set[int]], r: int, measure: str) -> tuple[list[int], list[float]]:
    """Farthest-sum greedy on small sets held by the driver (at most one element per probe)."""
    f = {"jaccard": lambda i, a, b: 1 - i / (a + b - i), "dice": lambda i, a, b: 1 - 2 * i / (a + b), "overlap": lambda i, a, b: 1 - i / min(a, b), "ochiai": lambda i, a, b: 1 - i / math.sqrt(a * b)}[measure]
    d = lambda p, q: f(len(members[p] & members[q]), len(members[p]), len(members[q]))
    ids = sorted(members)
    if len(ids) < 2:
        return ids, [0.0] * len(ids)
    p, q = max(((a, b) for x, a in enumerate(ids) for b in ids[x + 1 :]), key=lambda t: (round(d(*t), 9), -t[0], -t[1]))
    chosen, gains = [p, q], [0.0, d(p, q)]
    total = {x: d(x, p) + d(x, q) for x in ids}
    while len(chosen) < min(r, len(ids)):
        x = max((x for x in ids if x not in chosen), key=lambda x: (round(total[x], 9), -x))
        chosen.append(x)
        gains.append(total[x])
        for y in ids:
            total[y] += d(y, x)
    return chosen, gains
