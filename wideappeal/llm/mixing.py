"""Mixing sources to target weights by pivotal dependent rounding. DataFrame functions only.

Each source gets a target number of words (weights repeat over the sources in code-point order, null last; a target
stops at `cap` times the source and its excess is shared out anew by weight). Each document of a source is then due
x = target / source_size copies. The whole part is taken outright; the fractional parts are rounded in pairs: mass in
WORDS moves at random from one document to the other until one of the two is decided, so the words taken of a source
are kept exactly at every step and only one document per source is left to chance at the root.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wideappeal.llm.common import cut, small, unit_hash, word_count

FAN = 48
MOST_SOURCES = 100_000


def source_targets(sizes: DataFrame, weights=(5, 2, 1), cap: float = 3.0) -> DataFrame:
    """(source, source_size, n_docs, target) from (source, size). Windows run over one row per source, not over documents."""
    per = sizes.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
    order = Window.orderBy(F.asc_nulls_last("source"))
    every = Window.partitionBy(F.lit(1))
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    per = per.withColumn("weight", w).withColumn("ratio", F.col("source_size") * F.lit(float(cap)) / F.col("weight"))
    rising = Window.orderBy("ratio", F.asc_nulls_last("source"))
    before = rising.rowsBetween(Window.unboundedPreceding, -1)
    per = per.withColumn("k", F.row_number().over(rising))
    per = per.withColumn("full_before", F.coalesce(F.sum("source_size").over(before), F.lit(0)) * F.lit(float(cap)))
    per = per.withColumn("weight_left", F.sum("weight").over(rising.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
    per = per.withColumn("level", (F.sum("source_size").over(every) - F.col("full_before")) / F.col("weight_left"))
    fits = F.col("level") <= F.col("ratio")
    per = per.withColumn("share", F.min_by(F.when(fits, F.col("level")), F.when(fits, F.col("k"))).over(every))
    full = F.col("source_size") * F.lit(float(cap))
    per = per.withColumn("target", F.least(full, F.coalesce(F.col("share") * F.col("weight"), full)))
    return per.select("source", "source_size", "n_docs", "target")


def _entry(doc_id, size, mass, p) -> Column:
    return F.struct(doc_id.alias("doc_id"), size.alias("size"), mass.alias("mass"), p.alias("p"))


def _reduce(group: Column, seed: int, level: int) -> Column:
    """Fold a sorted array of entries; result: struct(open entry, decided entries with p 0 or 1)."""

    def meet(acc, b):
        a = acc["left"]
        up_a, down_a = a["mass"] * (1 - a["p"]), a["mass"] * a["p"]
        up_b, down_b = b["mass"] * (1 - b["p"]), b["mass"] * b["p"]
        to_a, to_b = F.least(up_a, down_b), F.least(down_a, up_b)
        u = unit_hash(a["doc_id"], a["size"], b["doc_id"], b["size"], F.lit(seed), F.lit(level))
        a_gains = u * (to_a + to_b) < to_b
        a_done = F.when(a_gains, up_a <= down_b).otherwise(down_a <= up_b)
        one, zero = F.lit(1.0), F.lit(0.0)
        a_end = _entry(a["doc_id"], a["size"], a["mass"], F.when(a_gains, one).otherwise(zero))
        b_end = _entry(b["doc_id"], b["size"], b["mass"], F.when(a_gains, zero).otherwise(one))
        a_on = _entry(a["doc_id"], a["size"], a["mass"], F.when(a_gains, a["p"] + to_a / a["mass"]).otherwise(a["p"] - to_b / a["mass"]))
        b_on = _entry(b["doc_id"], b["size"], b["mass"], F.when(a_gains, b["p"] - to_a / b["mass"]).otherwise(b["p"] + to_b / b["mass"]))
        return F.struct(F.when(a_done, b_on).otherwise(a_on).alias("left"), F.array_append(acc["done"], F.when(a_done, a_end).otherwise(b_end)).alias("done"))

    first = F.element_at(group, 1)
    start = F.struct(_entry(first["doc_id"], first["size"], first["mass"], first["p"]).alias("left"), F.slice(group, 1, 0).alias("done"))
    return F.aggregate(F.slice(group, F.lit(2), F.greatest(F.size(group) - 1, F.lit(0))), start, meet)


def _tree(level: DataFrame, n_max: int, seed: int) -> DataFrame:
    """(source, e) with e.p 0 or 1 for all entries (source, bucket, e): one pass per tree level, then the root's draw."""
    depth = 1 + max(0, math.ceil(math.log(max(1.0, n_max / FAN), FAN)))
    out = None
    for i in range(depth + 1):
        falling = F.struct((-F.col("e.mass")).alias("m"), F.xxhash64("e.doc_id", "e.size").alias("h"), F.col("e").alias("e"))
        group = F.transform(F.array_sort(F.collect_list(falling)), lambda x: x["e"])
        folded = cut(level.groupBy("source", "bucket").agg(group.alias("g")).select("source", "bucket", _reduce(F.col("g"), seed, i).alias("r")))
        done = folded.select("source", F.explode("r.done").alias("e"))
        out = done if out is None else out.unionByName(done)
        level = folded.select("source", F.floor(F.col("bucket") / FAN).cast("long").alias("bucket"), F.col("r.left").alias("e"))
    e = F.col("e")
    last = F.when(unit_hash(e["doc_id"], e["size"], F.lit(seed)) < e["p"], F.lit(1.0)).otherwise(F.lit(0.0))
    return out.unionByName(level.select("source", _entry(e["doc_id"], e["size"], e["mass"], last).alias("e")))


def copies(units: DataFrame, seed: int = 17) -> DataFrame:
    """(doc_id, source, size, copies) of units (doc_id, source, size, mult, x, target) by reduction trees of fan-in FAN.

    A unit is all rows equal in id, source and size; they share one decision. Units without words get no copies.
    Pairing keeps a source's words but for the root's one document, mostly a long one. So documents over a twentieth
    and over a two-hundredth of the target get trees of their own, heaviest first, and what a root's draw adds or
    lacks shifts the probabilities of the next lighter tree. Expectations stay as they were: that draw has mean 0.
    """
    whole = F.floor(F.least(F.col("x"), F.lit(1e15))).cast("long")
    some = F.col("size") > 0
    mass = (F.col("mult") * F.col("size")).cast("double")
    weight = F.when(mass * 20 > F.col("target"), 0).when(mass * 200 > F.col("target"), 1).otherwise(2)
    units = cut(units.withColumns({"whole": F.when(some, whole).otherwise(F.lit(0)), "p": F.when(some, F.col("x") - F.floor("x")).otherwise(F.lit(0.0)), "mass": mass, "weight": weight}))
    per = units.filter("p > 0").groupBy("source", "weight").agg(F.count(F.lit(1)).alias("n"), F.sum("mass").alias("of"))
    per = cut(per)
    counts = {r["weight"]: r["n"] for r in per.groupBy("weight").agg(F.max("n").alias("n")).collect()}
    decided, owed = [], None
    for w in sorted(counts):
        mine = per.filter(F.col("weight") == w).select(F.col("source").alias("s"), "n", "of")
        rows = units.filter((F.col("weight") == w) & (F.col("p") > 0))
        rows = rows.join(small(mine, MOST_SOURCES), rows["source"].eqNullSafe(mine["s"])).drop("s")
        if owed is not None:
            rows = rows.join(small(owed, MOST_SOURCES), rows["source"].eqNullSafe(owed["s"]), "left").drop("s")
            shifted = F.col("p") + F.coalesce("owed", F.lit(0.0)) / F.col("of")
            rows = rows.withColumn("p", F.least(F.lit(1.0), F.greatest(F.lit(0.0), shifted)))
        bucket = F.pmod(F.xxhash64("doc_id", "size", F.lit(seed)), F.greatest(F.lit(1), F.ceil(F.col("n") / FAN)).cast("long"))
        leaves = rows.select("source", bucket.alias("bucket"), _entry(F.col("doc_id"), F.col("size"), F.col("mass"), F.col("p")).alias("e"))
        got = cut(_tree(leaves, counts[w], seed + w))
        decided.append(got)
        due = units.filter((F.col("weight") <= w) & (F.col("p") > 0)).groupBy("source").agg(F.sum(F.col("mass") * F.col("p")).alias("due"))
        took = decided[0]
        for d in decided[1:]:
            took = took.unionByName(d)
        took = took.groupBy(F.col("source").alias("t")).agg(F.sum(F.col("e.mass") * F.col("e.p")).alias("took"))
        owed = cut(due.join(took, due["source"].eqNullSafe(took["t"])).select(F.col("source").alias("s"), (F.col("due") - F.col("took")).alias("owed")))
    if not decided:
        return units.select("doc_id", "source", "size", "source_size", "target", F.col("whole").alias("copies"))
    out = decided[0]
    for d in decided[1:]:
        out = out.unionByName(d)
    out = out.select(F.col("source").alias("s"), F.col("e.doc_id").alias("d"), F.col("e.size").alias("z"), F.col("e.p").cast("long").alias("up"))
    same = units["doc_id"].eqNullSafe(out["d"]) & units["source"].eqNullSafe(out["s"]) & (units["size"] == out["z"])
    return units.join(out, same, "left").select("doc_id", "source", "size", "source_size", "target", (F.col("whole") + F.coalesce(F.col("up"), F.lit(0))).alias("copies"))


def mix_units(docs: DataFrame, weights=(5, 2, 1), cap: float = 3.0, seed: int = 17) -> DataFrame:
    """One row per distinct (doc_id, source, size) of docs with its copies; see the module text."""
    base = cut(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")))
    targets = cut(source_targets(base, weights, cap))
    t = targets.select(F.col("source").alias("s"), "source_size", "n_docs", "target")
    units = base.groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("mult"))
    units = units.join(small(t, MOST_SOURCES), units["source"].eqNullSafe(t["s"]), "left").drop("s")
    x = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    return copies(units.withColumn("x", x), seed)


def mix_report(docs: DataFrame, weights=(5, 2, 1), cap: float = 3.0, seed: int = 17) -> DataFrame:
    """Per document: doc_id, size, source_size, target (of its source), taken (words taken, repeats counted), source, copies.

    Null text has no words; a null source is a source of its own, last in order; repeated rows stay repeated and
    share their decision; an empty table gives no rows. The result depends on the rows and seed only.
    """
    base = docs.select(F.col("doc_id").alias("doc_id"), F.col("source").alias("source"), word_count(F.col("text")).alias("size"))
    u = mix_units(docs, weights, cap, seed)
    u = u.select(F.col("doc_id").alias("d"), F.col("source").alias("s"), F.col("size").alias("z"), "source_size", "target", "copies")
    same = base["doc_id"].eqNullSafe(u["d"]) & base["source"].eqNullSafe(u["s"]) & (base["size"] == u["z"])
    return base.join(u, same).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "source", "copies")


def mix(docs: DataFrame, weights=(5, 2, 1), cap: float = 3.0, seed: int = 17) -> DataFrame:
    """The mixed rows: each document as often as its copies, with the columns docs came with, whatever they are called.

    Null and wordless texts get no copies; null ids and sources count like values; equal (id, source, size) share one
    decision; an empty table gives no rows.
    """
    u = mix_units(docs, weights, cap, seed)
    u = u.select(F.col("doc_id").alias("d"), F.col("source").alias("s"), F.col("size").alias("z"), "copies").filter("copies > 0")
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").alias("doc_id"), F.col("source").alias("source"), word_count(F.col("text")).alias("n"))
    same = rows["doc_id"].eqNullSafe(u["d"]) & rows["source"].eqNullSafe(u["s"]) & (rows["n"] == u["z"])
    return rows.join(u, same).select("row", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("i")).select("row.*")
