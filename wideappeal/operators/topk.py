"""Forward top-k: one preference, all preferences; window, Arrow, block and lateral strategies."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from wideappeal.functions import kernel
from wideappeal.functions.distance import literal_score, score_expr
from wideappeal.model import dims_of
from wideappeal.session import ship

#: Bounds: products that may be held by every task, pairs a window plan may sort.
LOCAL_PRODUCTS, WINDOW_PAIRS = 250_000, 10_000_000
BLOCK_ROWS = 128
#: Preferences up to which a scan deals them over all cores first; more come in many partitions anyway.
SPREAD_ROWS = 20_000_000
#: Preferences of a part of the sequence that a buffer follows.
PART_ROWS = 1_000_000
ANSWER = "wid long, pid long, score long, rk int"


def topk_one(p: DataFrame, g, k: int, ties: str = "strict") -> DataFrame:
    """(pid, score, rk) of the best k products for weights g: one scan, TakeOrderedAndProject."""
    m = dims_of(p, "a")
    scored = p.select("pid", literal_score(m, g).alias("score"))
    best = scored.orderBy(F.desc("score"), "pid").limit(k)
    if ties == "inclusive":
        least = F.broadcast(best.agg(F.min("score").alias("kth")))  # one row
        best = scored.join(least, F.col("score") >= F.col("kth")).select("pid", "score")
    rank = F.rank() if ties == "inclusive" else F.row_number()
    order = [F.desc("score")] if ties == "inclusive" else [F.desc("score"), F.asc("pid")]
    return best.withColumn("rk", rank.over(Window.partitionBy(F.lit(0)).orderBy(*order)))


def collect_products(p: DataFrame, most: int = LOCAL_PRODUCTS) -> tuple[np.ndarray, np.ndarray]:
    """(pid ascending, attributes as float64) on the driver, of a checked size."""
    m = dims_of(p, "a")
    pid, a = to_numpy(p.limit(most + 1), "pid", [f"a{i}" for i in range(1, m + 1)])
    if len(pid) > most:
        raise ValueError(f"more than {most} products; prune them or use strategy='blocks'")
    return pid, a


def to_numpy(df: DataFrame, key: str, cols: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(keys ascending, the columns as float64) on the driver, by Arrow; callers check the size."""
    t = df.select(key, *cols).toArrow()
    ids = t[key].to_numpy().astype(np.int64)
    order = np.argsort(ids, kind="stable")
    x = np.column_stack([t[c].to_numpy().astype(np.float64) for c in cols]) if len(ids) else np.zeros((0, len(cols)))
    return ids[order], x[order]


def spread(w: DataFrame) -> DataFrame:
    """Preferences dealt over all cores: a small table's files may hold them in one partition."""
    n = w.limit(SPREAD_ROWS + 1).count()
    return w if n > SPREAD_ROWS or n < 4096 else w.repartition(2 * w.sparkSession.sparkContext.defaultParallelism, "wid")


def fits(p: DataFrame, most: int = LOCAL_PRODUCTS) -> bool:
    return p.limit(most + 1).count() <= most


def pruned(p: DataFrame, w: DataFrame, k: int, ties: str = "strict") -> DataFrame:
    """The products that can be in any answer (exact); a few products are not worth the pass."""
    from wideappeal.operators import prune

    return p if fits(p, prune.LEAST_ROWS) else prune.wanted(p, w, k, ties)


def by_window(p: DataFrame, w: DataFrame, k: int, ties: str = "strict") -> DataFrame:
    """Broadcast products against preferences dealt by wid first, so the rank filter needs the one exchange of W only.
    Only pruned products meet the preferences; more of them than a broadcast's bound are answered block by block."""
    p = pruned(p, w, k, ties)
    if not fits(p):
        return by_blocks(p, w, k, ties)
    m = dims_of(p, "a")
    small = F.broadcast(p.select("pid", *[f"a{i}" for i in range(1, m + 1)]))
    pairs = w.select("wid", *[f"g{i}" for i in range(1, m + 1)]).repartition("wid").crossJoin(small).select("wid", "pid", score_expr(m).alias("score"))
    by = Window.partitionBy("wid").orderBy(F.desc("score"), "pid") if ties == "strict" else Window.partitionBy("wid").orderBy(F.desc("score"))
    rank = F.row_number() if ties == "strict" else F.rank()
    return pairs.withColumn("rk", rank.over(by)).filter(F.col("rk") <= k)


def by_arrow(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", most: int = LOCAL_PRODUCTS) -> DataFrame:
    """NumPy blocks over Arrow batches of W with all (pruned) products in every task; no shuffle."""
    ship(w.sparkSession)
    m = dims_of(p, "a")
    pid, a = collect_products(p, most)
    shared = w.sparkSession.sparkContext.broadcast((pid, a))

    def run(batches):
        ids, x = shared.value
        tops = kernel.Tops(x, k, ties)
        for b in kernel.gathered(batches, ["wid", *[f"g{i}" for i in range(1, m + 1)]]):
            wid, g = b[:, 0], b[:, 1:].astype(np.float64)
            if not len(ids):
                continue
            kernel.exact_or_raise(g.max(initial=0), x.max(initial=0), m)
            for row, col, score, rank in _together(tops.parts(g)):
                yield pd.DataFrame({"wid": wid[row], "pid": ids[col], "score": score.astype(np.int64), "rk": rank.astype(np.int32)})

    return spread(w.select("wid", *[f"g{i}" for i in range(1, m + 1)])).mapInPandas(run, ANSWER)


def _together(pieces, rows: int = 100_000):
    """Pieces of answers put together to about `rows` rows."""
    held, n = [], 0
    for x in pieces:
        held.append(x)
        n += len(x[0])
        if n >= rows:
            yield [np.concatenate(y) for y in zip(*held)]
            held, n = [], 0
    if held:
        yield [np.concatenate(y) for y in zip(*held)]


def by_blocks(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", rows: int = LOCAL_PRODUCTS) -> DataFrame:
    """Products of any number: blocks of bounded size of the pruned ones, each against all of W, then the best of the block winners."""
    p = pruned(p, w, k, ties)
    n = p.count()
    parts = max(1, -(-n // max(1, rows // 2)))
    cut = F.pmod(F.xxhash64("pid"), F.lit(parts))
    out = None
    for i in range(parts):
        one = by_arrow(p.filter(cut == i) if parts > 1 else p, w, k, ties, rows).drop("rk")
        out = one if out is None else out.unionByName(one)
    by = Window.partitionBy("wid").orderBy(F.desc("score"), "pid") if ties == "strict" else Window.partitionBy("wid").orderBy(F.desc("score"))
    rank = F.row_number() if ties == "strict" else F.rank()
    return out.withColumn("rk", rank.over(by)).filter(F.col("rk") <= k)


def by_lateral(p: DataFrame, w: DataFrame, k: int) -> DataFrame:
    """SQL form: the k best of a correlated subquery over the pruned products. Spark decorrelates it over distinct weights."""
    p, m = pruned(p, w, k), dims_of(p, "a")
    score = " + ".join(f"p.a{i} * w.g{i}" for i in range(1, m + 1))
    return w.sparkSession.sql(
        f"SELECT w.wid, t.pid, t.score FROM {{w}} AS w, LATERAL (SELECT pid, score FROM (SELECT p.pid AS pid, {score} AS score FROM {{p}} AS p) ORDER BY score DESC, pid LIMIT {int(k)}) AS t", w=w, p=p)


def forward_topk(p: DataFrame, w: DataFrame, k: int, ties: str = "strict", strategy: str = "auto") -> DataFrame:
    """(wid, pid, score, rk) of the best k products of every preference.

    strict: exactly min(k, n) rows per wid; inclusive: all that score at least the k-th best.
    """
    if k < 1:
        raise ValueError("k must be at least 1")
    if strategy == "auto":
        p = pruned(p, w, k, ties)
        strategy = "arrow" if fits(p) else "blocks"
    return {"window": by_window, "arrow": by_arrow, "blocks": by_blocks}[strategy](p, w, k, ties)


class BlockIndex:
    """Products in blocks of 128 near each other, with the largest attributes of each block: branch-and-bound top-k.

    Blocks are read in falling order of the score of their upper corner, until that bound falls below the k-th score.
    """

    def __init__(self, p: DataFrame, rows: int = BLOCK_ROWS, most: int = LOCAL_PRODUCTS * 4):
        pid, a = collect_products(p, most)
        self.rows, m = rows, a.shape[1]
        top = a.max(0, initial=1)
        z = np.zeros(len(a), np.uint64)
        q = np.minimum((a / np.where(top == 0, 1, top) * 255).astype(np.uint64), 255)
        for bit in range(8):
            for i in range(m):
                z |= ((q[:, i] >> np.uint64(bit)) & np.uint64(1)) << np.uint64(bit * m + i)
        order = np.lexsort((pid, z))
        self.pid, self.a = pid[order], a[order]
        starts = np.arange(0, len(a), rows)
        self.starts = starts
        self.corner = np.maximum.reduceat(self.a, starts, axis=0) if len(a) else np.zeros((0, m))

    def top(self, g, k: int) -> tuple[list[tuple[int, int]], list[int]]:
        """([(pid, score)] strict order, blocks read in order)."""
        g = np.asarray(g, np.float64)
        bound = self.corner @ g
        best: list[tuple[float, int]] = []
        read = []
        for b in np.lexsort((np.arange(len(bound)), -bound)).tolist():
            if len(best) >= k and bound[b] < -best[k - 1][0]:
                break
            read.append(b)
            s = slice(self.starts[b], self.starts[b] + self.rows)
            best = sorted(best + list(zip((-(self.a[s] @ g)).tolist(), self.pid[s].tolist())))[:k]
        return [(pid, int(-s)) for s, pid in best], read


def block_corners(p: DataFrame, rows: int = BLOCK_ROWS) -> tuple[np.ndarray, int]:
    """(corners of the blocks of `BlockIndex` in order, products), for products of any number: they are sorted and
    numbered in Spark, and only one row a block reaches the driver."""
    m = dims_of(p, "a")
    top = p.agg(*[F.greatest(F.lit(1), F.max(f"a{i}")).cast("double").alias(f"a{i}") for i in range(1, m + 1)]).first()
    q = [F.least(F.floor(F.col(f"a{i}") / F.lit(top[f"a{i}"] or 1.0) * 255), F.lit(255)).cast("long") for i in range(1, m + 1)]
    z = F.lit(0).cast("long")
    for bit in range(8):
        for i in range(m):
            z = z.bitwiseOR(F.shiftleft(F.shiftright(q[i], bit).bitwiseAND(1), bit * m + i))
    cols = [f"a{i}" for i in range(1, m + 1)]
    from wideappeal.plans.cut import cut

    placed = cut(p.select("pid", *cols, z.alias("z")).orderBy("z", "pid").select("pid", *cols, F.spark_partition_id().alias("part"), F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1).alias("at")))
    before, offsets = 0, {}
    for r in placed.groupBy("part").count().orderBy("part").collect():
        offsets[r["part"]], before = before, before + r["count"]
    if not before:
        return np.zeros((0, m)), 0
    start = F.element_at(F.create_map(*[F.lit(x) for kv in offsets.items() for x in kv]), F.col("part")).cast("long")
    got = placed.groupBy(F.floor((F.col("at") + start) / rows).alias("block")).agg(*[F.max(c).alias(c) for c in cols])
    return to_numpy(got, "block", cols)[1], before


def reach(p: DataFrame, w: DataFrame, k: int) -> DataFrame:
    """w with the score of its k-th best product (kth); -1 if there are fewer."""
    least = F.when(F.count(F.lit(1)) < k, F.lit(-1)).otherwise(F.min("score")).cast("long").alias("kth")
    return w.join(forward_topk(p, w, k).groupBy("wid").agg(least).hint("merge"), "wid", "left")


def buffer_reads(p: DataFrame, w: DataFrame, k: int, corners: np.ndarray, size: int, wide: int = 128) -> DataFrame:
    """What a buffer of `size` blocks makes of the reads of `block_reads`, by parts of the preferences in order of id: one row
    each, as `kernel.buffered` takes them, so reads stay in the tasks that find them. Few products answer there as well."""
    ship(w.sparkSession)
    m, held = dims_of(w, "g"), None
    if "kth" not in w.columns:
        few = pruned(p, w, k)
        if fits(few):
            held = collect_products(few)[1]
        else:
            w = reach(few, w, k)
    upper = np.maximum.reduceat(corners, np.arange(0, len(corners), wide), axis=0) if len(corners) else corners
    shared = w.sparkSession.sparkContext.broadcast((corners, upper, held))
    cols = [f"g{i}" for i in range(1, m + 1)]

    def run(batches):
        low, high, a = shared.value
        tops = None if a is None else kernel.Tops(a, k, "strict")
        buffer, least = kernel.Buffer(size), None
        for b in kernel.gathered(batches, ["wid", "kth", *cols]):
            least = int(b[0, 0]) if least is None else least
            g, t = b[:, 2:].astype(np.float64), b[:, 1].astype(np.float64)
            if tops is not None:
                kernel.exact_or_raise(g.max(initial=0), a.max(initial=0), m)
                t = tops.kth(g)
            for s in kernel.blocks(len(g), max(len(high), 4 * wide)):
                buffer.follow(*kernel.reads(g[s], t[s], low, high, wide), len(g[s]))
        if least is not None:
            queries, blocks = zip(*buffer.first) if buffer.first else ((), ())
            yield pd.DataFrame({"wid": [least], "reads": [buffer.reads], "most_reads": [buffer.most_reads], "missed": [buffer.missed], "most_missed": [buffer.most_missed],
                                "sure": [buffer.sure], "queries": [list(queries)], "blocks": [list(blocks)], "held": [list(buffer.held)]})

    kth = F.coalesce("kth", F.lit(-1)) if "kth" in w.columns else F.lit(-1)
    rows = w.select("wid", kth.cast("long").alias("kth"), *cols)
    parts = max(2 * w.sparkSession.sparkContext.defaultParallelism, -(-w.count() // PART_ROWS))
    return rows.repartitionByRange(parts, "wid").sortWithinPartitions("wid").mapInPandas(run, "wid long, reads long, most_reads long, missed long, most_missed long, sure array<long>, queries array<long>, blocks array<long>, held array<long>")


def block_reads(p: DataFrame, w: DataFrame, k: int, corners: np.ndarray, wide: int = 128) -> DataFrame:
    """(wid, blocks): the blocks `BlockIndex` reads for each preference, in order, worked out in tasks.

    A block is read before the search stops exactly if its corner scores at least the k-th best product. Corners are held
    under corners of `wide` neighbours, so few of them are looked at. w may bring the score to reach along (kth; -1: all).
    """
    ship(w.sparkSession)
    m = dims_of(w, "g")
    if "kth" not in w.columns:
        w = reach(p, w, k)
    starts = np.arange(0, len(corners), wide)
    upper = np.maximum.reduceat(corners, starts, axis=0) if len(corners) else corners
    shared = w.sparkSession.sparkContext.broadcast((corners, upper))

    def run(batches):
        low, high = shared.value
        for b in batches:
            g, t = b[[f"g{i}" for i in range(1, m + 1)]].to_numpy(np.float64), b["kth"].to_numpy(np.float64)
            rows, blocks = kernel.reads(g, t, low, high, wide)
            ends = np.searchsorted(rows, np.arange(1, len(g)))
            yield pd.DataFrame({"wid": b["wid"].to_numpy(), "blocks": np.split(blocks, ends)})

    return w.select("wid", *[f"g{i}" for i in range(1, m + 1)], F.coalesce("kth", F.lit(-1)).cast("long").alias("kth")).mapInPandas(run, "wid long, blocks array<long>")


def block_bounds(p: DataFrame, rows: int = BLOCK_ROWS) -> DataFrame:
    """(block, n, hi1..him): products in id order cut into blocks of about `rows`, with their upper corners."""
    m = dims_of(p, "a")
    return p.withColumn("block", F.floor(F.col("pid") / rows)).groupBy("block").agg(F.count(F.lit(1)).alias("n"), *[F.max(f"a{i}").alias(f"hi{i}") for i in range(1, m + 1)])


def kth_scores(answers: DataFrame) -> DataFrame:
    """(wid, kth) the weakest score in each answer."""
    return answers.groupBy("wid").agg(F.min("score").alias("kth"))
