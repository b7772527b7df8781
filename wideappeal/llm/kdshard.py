"""Sharding by a k-d tree over metadata. DataFrame functions only.

Every open node is cut at the byte-weighted median along its widest dimension (spread as a share of the whole
table's). Medians come from histograms that zoom in on the bin with the median: rows are counted where they lie, a
few bins per node reach the driver, and no rows are sorted globally. Rows equal in the chosen dimension are cut by a
hash of doc_id, so one frequent value cannot unbalance the halves.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from wideappeal.llm.common import cut, parts, small

BINS = 512
TIE_BITS = 40
MOST_VALUES = 200_000


def _coded(rows: DataFrame, name: str) -> DataFrame:
    """rows with the string column `name` replaced by its place among the distinct values in order (null: -1).

    The places come from a sorted table of the distinct values: they grow with the whole value, never with a prefix.
    """
    values = cut(rows.filter(F.col(name).isNotNull()).select(F.col(name).alias("value")).distinct().orderBy("value").withColumn("place", F.monotonically_increasing_id()))
    out = rows.join(small(values, MOST_VALUES), F.col(name) == F.col("value"), "left")
    return out.withColumn(name, F.coalesce("place", F.lit(-1).cast("long"))).drop("value", "place")


def _zoom(rows: DataFrame, spans: dict, dims: dict, exact: float) -> dict:
    """One histogram pass. spans: node -> [dim, lo, hi, bytes below lo, wanted]; gives node -> narrowed span and whether it is settled."""
    spark = rows.sparkSession
    values = ", ".join(f"({n}L, {dims[n]}, {s[0]}L, {max(1, -(-(s[1] - s[0] + 1) // BINS))}L, {s[1]}L)" for n, s in spans.items())
    view = spark.sql(f"SELECT * FROM VALUES {values} AS t(node, dim, lo, width, hi)")
    key = F.element_at("keys", F.col("dim") + 1)
    hist = (rows.join(F.broadcast(view), "node").filter(key.between(F.col("lo"), F.col("hi")))
            .groupBy("node", ((key - F.col("lo")) / F.col("width")).cast("long").alias("bin")).agg(F.sum("size").alias("b")))
    run = Window.partitionBy("node").orderBy("bin")
    hist = hist.withColumn("upto", F.sum("b").over(run))
    want = spark.sql("SELECT * FROM VALUES " + ", ".join(f"({n}L, {s[3] - s[2]}D)" for n, s in spans.items()) + " AS t(node, want)")
    hit = hist.join(F.broadcast(want), "node").groupBy("node").agg(
        F.min_by(F.struct("bin", "upto", "b"), F.when(F.col("upto") >= F.col("want"), F.col("bin"))).alias("m"))
    out = {}
    for r in hit.collect():
        if r["m"] is None:
            continue
        lo, hi, below, wanted = spans[r["node"]]
        width = max(1, -(-(hi - lo + 1) // BINS))
        a = lo + r["m"]["bin"] * width
        out[r["node"]] = (a, min(hi, a + width - 1), below + r["m"]["upto"] - r["m"]["b"], wanted, r["m"]["b"])
    return out


def kd_shards(docs: DataFrame, n_shards: int | None = 16, target_bytes: int | None = None, exact: float = 5e-4) -> DataFrame:
    """What `_placed` says, without meta: see there."""
    return _placed(docs, n_shards, target_bytes, exact).drop("meta")


def _placed(docs: DataFrame, n_shards: int | None, target_bytes: int | None = None, exact: float = 5e-4) -> DataFrame:
    """doc_id, size, text_crc32, meta (a hash of source and language), shard, slot for all docs.

    n_shards leaves, or as many as bring every leaf to about target_bytes. size: UTF-8 bytes of text (null: 0) + 1.
    Null metadata sorts first; repeated rows stay together; an empty table gives no rows; other columns of docs are
    ignored, whatever they are called. slot: gapless from 0 within
    a shard, by a count of hash bins and a rank inside each bin. exact: share of a node's bytes that need not be cut
    finer. The driver sees bounds of open nodes and their bins' medians: O(shards), never rows.
    """
    text = F.col("text")
    size = (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long")
    tie = F.shiftrightunsigned(F.xxhash64("doc_id"), 64 - TIE_BITS)
    n_dims = 4
    rows = cut(docs.select("doc_id", size.alias("size"), F.crc32(F.encode(F.coalesce(text, F.lit("")), "UTF-8")).alias("text_crc32"), F.coalesce(F.length(text), F.lit(0)).cast("long").alias("length"), F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), F.xxhash64(F.col("source").cast("string"), F.col("lang").cast("string")).alias("meta")))
    keys = F.array(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 40))), F.col("length"), F.col("source"), F.col("lang"), tie)
    rows = cut(_coded(_coded(rows, "source"), "lang").select("doc_id", "size", "text_crc32", "meta", keys.alias("keys"), F.lit(1).cast("long").alias("node")))
    bounds = [f(F.element_at("keys", d + 1)).alias(f"{k}{d}") for d in range(n_dims) for k, f in (("lo", F.min), ("hi", F.max))]

    def measure(df):
        return {r["node"]: r for r in df.groupBy("node").agg(F.sum("size").alias("b"), F.count(F.lit(1)).alias("n"), *bounds).collect()}

    stats = measure(rows)
    if not stats:
        return rows.select("doc_id", "size", "text_crc32", "meta", F.lit(0).alias("shard"), F.lit(0).cast("long").alias("slot"))
    whole = stats[1]
    quota = {1: n_shards or max(1, -(-int(whole["b"]) // target_bytes))}
    base = {1: 0}  # first shard of a node
    scale = [max(1, whole[f"hi{d}"] - whole[f"lo{d}"]) for d in range(n_dims)]
    while any(q > 1 for q in quota.values()):
        open_nodes = [n for n, q in quota.items() if q > 1 and n in stats]
        dims = {n: max(range(n_dims), key=lambda d: ((stats[n][f"hi{d}"] - stats[n][f"lo{d}"]) / scale[d], -d)) for n in open_nodes}
        spans = {n: (int(stats[n][f"lo{dims[n]}"]), int(stats[n][f"hi{dims[n]}"]), 0, stats[n]["b"] * (quota[n] // 2) / quota[n]) for n in open_nodes}
        first = dict(spans)
        cuts: dict[int, list] = {}
        while spans:  # zoom along the dimension
            got, spans = _zoom(rows, spans, dims, exact), {}
            for n, (a, b, below, wanted, inside) in got.items():
                if a == b or inside <= exact * stats[n]["b"]:
                    cuts[n] = [a, b, below, wanted, inside]
                else:
                    spans[n] = (a, b, below, wanted)
        ties = {n: (0, (1 << TIE_BITS) - 1, c[2], c[3]) for n, c in cuts.items() if c[0] == c[1] and c[4] > exact * stats[n]["b"]}
        fine = {}
        inside = rows
        if ties:  # rows equal in the dimension: zoom along the hash
            at = rows.sparkSession.sql("SELECT * FROM VALUES " + ", ".join(f"({n}L, {dims[n]}, {cuts[n][0]}L)" for n in ties) + " AS t(node, d, v)")
            inside = rows.join(F.broadcast(at), "node").filter(F.element_at("keys", F.col("d") + 1) == F.col("v")).drop("d", "v")
        while ties:
            got, ties = _zoom(inside, ties, dict.fromkeys(ties, n_dims), exact), {}
            for n, (a, b, below, wanted, b_in) in got.items():
                if a == b or b_in <= exact * stats[n]["b"]:
                    fine[n] = b if abs(below + b_in - wanted) <= abs(below - wanted) else a - 1
                else:
                    ties[n] = (a, b, below, wanted)
        marks = []
        new_quota, new_base = {n: q for n, q in quota.items() if q <= 1}, {n: base[n] for n, q in quota.items() if q <= 1}
        for n in open_nodes:
            a, b, below, wanted, b_in = cuts[n]
            v, t = (a, fine[n]) if n in fine else (b if abs(below + b_in - wanted) <= abs(below - wanted) else a - 1, (1 << TIE_BITS))
            marks.append(f"({n}L, {dims[n]}, {v}L, {t}L)")
            half = quota[n] // 2
            new_quota |= {2 * n: half, 2 * n + 1: quota[n] - half}
            new_base |= {2 * n: base[n], 2 * n + 1: base[n] + half}
        at = rows.sparkSession.sql("SELECT * FROM VALUES " + ", ".join(marks) + " AS t(node, d, v, t)")
        key = F.element_at("keys", F.col("d") + 1)
        below = (key < F.col("v")) | ((key == F.col("v")) & (F.element_at("keys", n_dims + 1) <= F.col("t")))
        child = F.when(F.col("d").isNull(), F.col("node")).otherwise(2 * F.col("node") + F.when(below, 0).otherwise(1))
        rows = cut(rows.join(F.broadcast(at), "node", "left").select("doc_id", "size", "text_crc32", "meta", "keys", child.cast("long").alias("node")))
        quota, base = new_quota, new_base
        stats = measure(rows)
    names = rows.sparkSession.sql("SELECT * FROM VALUES " + ", ".join(f"({n}L, {s})" for n, s in base.items()) + " AS t(node, shard)")
    placed = rows.join(F.broadcast(names), "node").select("doc_id", "size", "text_crc32", "meta", "shard", "keys")
    bins = max(8, parts(rows.sparkSession))
    placed = placed.withColumn("bin", F.pmod(F.xxhash64("doc_id", "text_crc32", F.lit(5)), F.lit(bins)))
    counts = placed.groupBy("shard", "bin").agg(F.count(F.lit(1)).alias("c"))
    run = Window.partitionBy("shard").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("shard", "bin", F.coalesce(F.sum("c").over(run), F.lit(0)).alias("start"))
    rank = F.row_number().over(Window.partitionBy("shard", "bin").orderBy("doc_id", "size", "text_crc32", "meta"))
    return placed.withColumn("rank", rank).join(starts, ["shard", "bin"]).select("doc_id", "size", "text_crc32", "meta", "shard", (F.col("start") + F.col("rank") - 1).cast("long").alias("slot"))


def shard_rows(docs: DataFrame, n_shards: int = 16) -> DataFrame:
    """docs with the columns shard and slot, which replace columns of those names; all others stay whatever they are called.

    Rows equal in doc_id, size, text, source and language share a shard and differ in slot, in the order of a hash of
    their whole row, so a task that runs again numbers them alike.
    """
    same = ("doc_id", "size", "text_crc32", "meta")
    at = _placed(docs, n_shards).select(*[F.col(c).alias(f"at_{c}") for c in same], "shard", "slot")
    at = at.withColumn("at_nth", F.row_number().over(Window.partitionBy(*[f"at_{c}" for c in same]).orderBy("slot")))
    keep = [c for c in docs.columns if c.lower() not in ("shard", "slot")]
    row = F.struct(*[F.col(f"`{c}`") for c in keep])
    mine = docs.select(row.alias("row"), F.col("doc_id").alias("doc_id"), (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
                       F.crc32(F.encode(F.coalesce(F.col("text"), F.lit("")), "UTF-8")).alias("text_crc32"), F.xxhash64(F.col("source").cast("string"), F.col("lang").cast("string")).alias("meta"))
    mine = mine.withColumn("nth", F.row_number().over(Window.partitionBy(*same).orderBy(F.xxhash64("row"))))
    on = mine["doc_id"].eqNullSafe(at["at_doc_id"]) & (mine["size"] == at["at_size"]) & (mine["text_crc32"] == at["at_text_crc32"]) & (mine["meta"] == at["at_meta"]) & (mine["nth"] == at["at_nth"])
    return mine.join(at, on).select("row.*", "shard", "slot")
