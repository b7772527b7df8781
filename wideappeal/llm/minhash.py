"""Near-duplicate documents by MinHash bands and odd sketches.

1. Documents become sets of word shingles (64-bit fingerprints). Equal sets collapse to one representative.
2. Each set gets MinHash values. Bands of them put similar sets into common buckets. An odd sketch, a bitmap of the
   parities of all (MinHash position, value) pairs, estimates the similarity of two sets from the population count
   of their XOR, most precisely where similarity is high.
3. In every bucket the smallest id is compared with all others (a star, not all pairs); pairs whose sketches are
   clearly too far apart are dropped, all others are verified on full sets. Verified links are contracted to components.
4. Where a bucket still holds several components, a link ACROSS them may be missing. Members of such a bucket meet in
   blocks of bounded size, where sketches are compared inside the task; it returns a spanning forest of the components
   whose members come near, never the pairs. The forest's links are verified and contracted.
5. What still stays apart though sketches come near forms clumps of components. The members of a clump meet in blocks
   of bounded size and text, on full sets, and again a task returns a spanning forest only. So nothing is capped, every
   pair that shares a bucket is decided on full sets or known to be connected, and no pair becomes a row unverified.
"""

from __future__ import annotations

import math
from itertools import chain

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wideappeal.llm.common import WordHash, cut, forget, free_shuffles, hashed, mix, parts, stash, trim, unused, words_of
from wideappeal.session import ship

ROWS, BANDS = 6, 42
SKETCH_BITS = 1024
#: Members of a bucket of which two blocks meet in one task by sketch; members of a clump, and bytes of their texts, by set.
BLOCK, MEMBERS, MEMBER_BYTES = 1024, 256, 2_000_000
_cache = WordHash()


def shingle_set(words: list[bytes], size: int, cache: WordHash = _cache) -> np.ndarray:
    """Sorted distinct fingerprints of the shingles; fewer words than size form one shingle; no words: empty."""
    if not words:
        return np.empty(0, np.uint64)
    h = hashed(cache, words)
    k = min(size, len(h))
    s = np.zeros(len(h) - k + 1, np.uint64)
    for j in range(k):
        s = (s + h[j : len(h) - k + 1 + j]) * np.uint64(0x9E3779B97F4A7C15)
        s ^= s >> np.uint64(29)
    return np.unique(mix(s))


def _seeds(n: int) -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(20_24)
    return (r.integers(0, 1 << 31, n, dtype=np.uint32) * np.uint32(2) + np.uint32(1)), r.integers(0, 1 << 32, n, dtype=np.uint32)


class MinHash:
    """n MinHash values of non-empty sets (32-bit multiply-add hashing) in bounded scratch, for sets of any size."""

    def __init__(self, n: int):
        self.a, self.b = _seeds(n)
        self.scratch = np.empty((128, n), np.uint32)

    def __call__(self, s: np.ndarray) -> np.ndarray:
        x = (s >> np.uint64(32)).astype(np.uint32)
        out = np.full(len(self.a), 0xFFFFFFFF, np.uint32)
        for i in range(0, len(x), 128):
            part = x[i : i + 128, None]
            h = self.scratch[: len(part)]
            np.multiply(part, self.a, out=h)
            np.add(h, self.b, out=h)
            np.minimum(out, h.min(0), out=out)
        return out.astype(np.uint64)


def odd_sketch(mh: np.ndarray, bits: int = SKETCH_BITS) -> np.ndarray:
    """Parity bitmap of the pairs (position, MinHash value), as bytes."""
    at = mix(mh ^ mix(np.arange(len(mh), dtype=np.uint64) + np.uint64(77))) % np.uint64(bits)
    return np.packbits((np.bincount(at.astype(np.int64), minlength=bits) & 1).astype(np.uint8))


def likeness(differing_bits, n: int, bits: int = SKETCH_BITS):
    """Similarity estimate from the XOR population count of two odd sketches of n MinHash values."""
    x = np.minimum(np.asarray(differing_bits, np.float64), bits / 2 - 1)
    return 1 + bits / (4 * n) * np.log1p(-2 * x / bits)


def most_bits(least_similarity: float, n: int, bits: int = SKETCH_BITS, sigmas: float = 5.0) -> int:
    """Largest XOR count that pairs of at least that similarity reach, but for `sigmas` deviations.

    Two deviations add up: of the number of differing MinHash values (binomial), and of values that fall on one bit.
    """
    miss = n * (1 - least_similarity)
    expect = bits / 2 * (1 - math.exp(-4 * miss / bits))
    slope = 2 * math.exp(-4 * miss / bits)  # bits for one more differing value
    spread = math.hypot(slope * math.sqrt(n * least_similarity * (1 - least_similarity)), 2 * miss / math.sqrt(bits / 2))
    return math.ceil(expect + sigmas * spread)


_POP = np.array([bin(i).count("1") for i in range(256)], np.uint16)


def _far(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return _POP[np.bitwise_xor(a, b)].sum(-1)


def signatures(docs: DataFrame, shingle: int, rows: int = ROWS, bands: int = BANDS) -> DataFrame:
    """doc_id, n_shingles, set_key (fingerprint of the whole set, null if empty), bands (64-bit keys), sketch."""
    n = rows * bands

    def work(batches):
        minhashes, cache = MinHash(n), WordHash()
        for b in batches:
            out = []
            for doc_id, text in zip(b["doc_id"], b["text"]):
                s = shingle_set(words_of(text), shingle, cache)
                if not len(s):
                    out.append((doc_id, 0, None, None, None))
                    continue
                mh = minhashes(s)
                m = mh.reshape(bands, rows)
                k = mix(np.arange(bands, dtype=np.uint64) + np.uint64(1))
                for j in range(rows):
                    k = mix(k ^ m[:, j] * np.uint64(0x9E3779B97F4A7C15))
                key = int(np.bitwise_xor.reduce(mix(s)) & np.uint64(0x7FFFFFFFFFFFFFFF)) ^ len(s)
                key2 = int(s.sum(dtype=np.uint64) >> np.uint64(1))
                out.append((doc_id, len(s), f"{key:x}-{key2:x}", k.astype(np.int64), odd_sketch(mh).tobytes()))
            yield pd.DataFrame(out, columns=["doc_id", "n_shingles", "set_key", "bands", "sketch"])
        trim()

    rows_ = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows_.mapInPandas(work, "doc_id long, n_shingles long, set_key string, bands array<long>, sketch binary")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root): smallest node reachable by edges (a, b). Large-star and small-star steps until nothing moves;
    minima combine before the shuffle, so a star's centre is no hot group."""
    e = edges.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).filter("hi <> lo").distinct()
    e, last = cut(e), None
    for _ in range(max_rounds):
        both = e.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(e.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        big = both.join(low, "u").filter("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).filter("hi <> lo").distinct()
        low = big.groupBy("hi").agg(F.min("lo").alias("m"))
        linked = big.join(low, "hi").select(F.col("lo").alias("hi"), F.col("m").alias("lo")).filter("hi <> lo")
        e = cut(linked.unionByName(low.select("hi", F.col("m").alias("lo"))).distinct())
        now = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("hi", "lo") % (1 << 40))).first()
        if now == last:
            return e.select(F.col("hi").alias("node"), F.col("lo").alias("root"))
        last = now
    raise RuntimeError("components did not settle")


def _verify(pairs: DataFrame, sets: DataFrame, least: int, shingle: int) -> DataFrame:
    """Pairs (a, b) whose full sets have 100 * intersection >= least * union, decided on the shingles themselves.

    A pair goes to the text of its smaller id, in slices of about 64 partners; that text is repeated for every slice,
    so a document with very many partners spreads over tasks. A task streams its rows and holds one set at a time.
    """
    pairs = cut(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    fan = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / 64).cast("long").alias("slices"))
    dealt = pairs.join(fan, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.col("slices")).alias("slice"))
    texts = sets.select(F.col("doc_id").alias("d"), "body")
    left = dealt.select("a", "slice").distinct().join(texts, F.col("a") == F.col("d")).select("a", "slice", F.lit(None).cast("long").alias("b"), "body")
    right = dealt.join(texts, F.col("b") == F.col("d")).select("a", "slice", "b", "body")

    def decide(batches):
        z, held, one = zstandard.ZstdDecompressor(), None, set()
        for t in batches:
            good = []
            for a, b, body in zip(t["a"].tolist(), t["b"].tolist(), t["body"].tolist()):
                if b is None or b != b:
                    held, one = a, set(_shingles(z.decompress(body), shingle))
                elif a == held:
                    two = set(_shingles(z.decompress(body), shingle))
                    both = len(one & two)
                    if both and 100 * both >= least * (len(one) + len(two) - both):
                        good.append((a, int(b)))
            yield pd.DataFrame(good, columns=["a", "b"], dtype="int64")

    rows = left.unionByName(right).repartition("a", "slice").sortWithinPartitions("a", "slice", F.asc_nulls_first("b"))
    return rows.mapInPandas(decide, "a long, b long")


def _shingles(text: bytes, size: int) -> list[tuple]:
    words = text.lower().split()
    k = min(size, len(words))
    return list(zip(*[words[j:] for j in range(k)])) if words else []


def row_key(doc_id: Column, text: Column) -> Column:
    """doc_id, or for null a number from 2^62 up that equal texts share: real ids stay below."""
    return F.coalesce(doc_id.cast("long"), F.lit(1 << 62) + F.shiftrightunsigned(F.xxhash64(text.cast("string")), 2))


def near_duplicates(docs: DataFrame, shingle: int = 5, least: int = 80, rows: int = ROWS, bands: int = BANDS) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of docs (doc_id, text).

    Links: 100 * intersection >= least * union of the distinct shingles of A-Z lower-cased texts. Null, empty and
    wordless texts have no shingles and no links. component_id is the smallest doc_id reachable; kept marks it. Rows
    with one doc_id but different texts belong to one document for links; repeated rows all return. Rows without a
    doc_id are documents of their own by text, larger than all ids: their component_id is null where no id is
    reachable, and kept is then true for one text of the group. An empty table gives no rows; other columns are ignored.
    """
    got = _grouped(docs.select(row_key(F.col("doc_id"), F.col("text")).alias("doc_id"), F.col("text").cast("string").alias("text")), shingle, least, rows, bands)
    real = lambda c: F.when(F.col(c) < (1 << 62), F.col(c))
    return got.select(real("doc_id").alias("doc_id"), "n_shingles", real("component_id").alias("component_id"), "kept")


def _grouped(base: DataFrame, shingle: int, least: int, rows: int, bands: int) -> DataFrame:
    """near_duplicates on rows whose doc_id is never null."""
    spark = ship(base.sparkSession)
    sig = stash(signatures(base, shingle, rows, bands), "signatures")
    classes = sig.filter("set_key IS NOT NULL").groupBy("set_key").agg(F.min("doc_id").alias("rep"))
    member = sig.select("doc_id", "n_shingles", "set_key").join(classes, "set_key", "left")
    first = sig.filter("set_key IS NOT NULL").groupBy("set_key").agg(F.min(F.struct("doc_id", "n_shingles", "bands", "sketch")).alias("r"))
    reps = cut(first.select("r.*"))
    bits = most_bits(least / 100, rows * bands)
    keyed = reps.select("doc_id", F.posexplode("bands").alias("i", "k")).select("doc_id", F.xxhash64("i", "k").alias("k"))
    # stars: bucket minimum against the others, by sketch
    shared = keyed.groupBy("k").agg(F.min("doc_id").alias("a"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("k", "a")
    in_bucket = cut(keyed.join(shared, "k").select("k", "a", F.col("doc_id").alias("b")))
    stars = in_bucket.filter("a <> b").select("a", "b").distinct()
    sk = reps.groupBy("doc_id").agg(F.max("n_shingles").alias("size"), F.first("sketch").alias("sketch"))
    stars = stars.join(sk.select(F.col("doc_id").alias("a"), F.col("sketch").alias("sa")), "a").join(sk.select(F.col("doc_id").alias("b"), F.col("sketch").alias("sb")), "b")

    @F.pandas_udf("int")
    def apart(x: pd.Series, y: pd.Series) -> pd.Series:
        if not len(x):
            return pd.Series([], dtype="int32")
        a = np.frombuffer(b"".join(x), np.uint8).reshape(len(x), -1)
        b = np.frombuffer(b"".join(y), np.uint8).reshape(len(y), -1)
        return pd.Series(_far(a, b).astype("int32"))

    pairs = cut(stars.filter(apart("sa", "sb") <= bits).select("a", "b"))
    needed = in_bucket.select(F.col("b").alias("doc_id")).distinct()

    def squeeze(batches):
        z = zstandard.ZstdCompressor(level=3)
        for t in batches:
            plain = [b" ".join(words_of(x)) for x in t["text"]]
            yield pd.DataFrame({"doc_id": t["doc_id"], "bytes": [len(x) for x in plain], "body": [z.compress(x) for x in plain]})

    only = base.join(needed, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    sets = stash(only.mapInPandas(squeeze, "doc_id long, bytes long, body binary"), "texts")
    free_shuffles(spark)
    links = stash(_verify(pairs, sets, least, shingle), "links")
    written = [links]
    free_shuffles(spark)
    for last in (False, True):
        roots = components(links)
        rest, near = _near_components(in_bucket, roots, sk, bits, least)
        if near.isEmpty():
            break
        more = _within_clumps(rest, near, sk, sets, bits, least, shingle) if last else _verify(near.select("a", "b"), sets, least, shingle)
        links = stash(links.unionByName(more), "links")
        written.append(links)
        free_shuffles(spark)
    else:
        roots = components(links)
    both = member.join(roots, member["rep"] == roots["node"], "left")
    # rows of one doc_id with different sets tie their components together
    comp = cut(both.select("doc_id", "n_shingles", F.coalesce("root", "rep", "doc_id").alias("component_id")))
    twice = comp.groupBy("doc_id").agg(F.min("component_id").alias("a"), F.max("component_id").alias("b")).filter("a <> b")
    if not twice.isEmpty():
        again = components(comp.join(twice.select("doc_id"), "doc_id", "left_semi").select(F.col("doc_id").alias("a"), F.col("component_id").alias("b")))
        comp = comp.join(again, comp["component_id"] == again["node"], "left").select("doc_id", "n_shingles", F.coalesce("root", "component_id").alias("component_id"))
    forget(sig, sets, *written)
    return comp.select("doc_id", "n_shingles", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))


class Forest(dict):
    """Union-find over numbers."""

    def find(self, x: int) -> int:
        while (up := self.get(x, x)) != x:
            self[x] = x = self.get(up, up)
        return x

    def join(self, x: int, y: int) -> bool:
        """Whether x and y were apart."""
        x, y = self.find(x), self.find(y)
        self[max(x, y)] = min(x, y)
        return x != y


def _pairs_by_sketch(one: np.ndarray, two: np.ndarray, sketch: np.ndarray, size: np.ndarray, root: np.ndarray, bits: int, least: int):
    """For each of the rows `one`: those of the rows `two` of another root that size and sketch allow a link with."""
    if not len(two):
        return
    low, high = size[two] * 100, size[two] * least
    for x in one.tolist():
        y = two[(root[two] != root[x]) & (low >= size[x] * least) & (size[x] * 100 >= high)]
        if len(y):
            y = y[np.bitwise_count(sketch[y] ^ sketch[x]).sum(1) <= bits]
            if len(y):
                yield x, y


def _near_components(in_bucket: DataFrame, roots: DataFrame, sk: DataFrame, bits: int, least: int) -> tuple[DataFrame, DataFrame]:
    """(b, root) of all members of buckets with several components, and (a, b, ra, rb): a spanning forest, from every two
    blocks of a bucket, of the components (ra, rb) of which two members (a, b) have sketches that allow a link."""
    place = in_bucket.select("k", "b").join(roots.withColumnRenamed("node", "b"), "b", "left").select("k", "b", F.coalesce("root", "b").alias("root"))
    mixed = place.groupBy("k").agg(F.min("root").alias("r0"), F.max("root").alias("r1"), F.ceil(F.count(F.lit(1)) / BLOCK).cast("long").alias("blocks")).filter("r0 <> r1").select("k", "blocks")
    rest = cut(place.join(mixed, "k").select("k", "blocks", "b", "root"))
    h = F.pmod(F.xxhash64("b"), F.col("blocks"))
    dealt = rest.join(sk.withColumnRenamed("doc_id", "b"), "b").withColumn("h", h)
    dealt = dealt.select("k", "b", "root", "size", "sketch", "h", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("o"))

    def forest_of(block, root, ids, sketch, size):
        order = np.argsort(ids)
        block, root, ids, sketch, size = block[order], root[order], ids[order], sketch[order], size[order]
        if block.min() == block.max():
            sides = ((np.array([i]), np.arange(i + 1, len(ids))) for i in range(len(ids) - 1))
        else:
            sides = [(np.flatnonzero(block == block.min()), np.flatnonzero(block == block.max()))]
        forest = Forest()
        for one, two in sides:
            for x, near in _pairs_by_sketch(one, two, sketch, size, root, bits, least):
                for y in near.tolist():
                    if forest.join(int(root[x]), int(root[y])):
                        yield ids[x], ids[y], root[x], root[y]

    def meet(batches):  # rows come sorted by group: whole groups at a time, the last one of a batch waits for the next
        held = None
        for t in chain(batches, [None]):
            last = t is None
            t = held if last else t if held is None else pd.concat([held, t], ignore_index=True)
            if t is None or not len(t):
                continue
            k, i, j = (t[c].to_numpy(np.int64) for c in ("k", "i", "j"))
            new = np.flatnonzero((k[1:] != k[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1
            ends = [*new.tolist(), *([len(t)] if last else [])]
            held = None if last else t.iloc[ends[-1] if ends else 0 :]
            if not ends:
                continue
            block, root, ids, size = (t[c].to_numpy(np.int64) for c in ("h", "root", "b", "size"))
            sketch = np.frombuffer(b"".join(t["sketch"]), np.uint64).reshape(len(t), -1)
            out = [x for at, end in zip([0, *ends], ends) if end - at > 1 for x in forest_of(block[at:end], root[at:end], ids[at:end], sketch[at:end], size[at:end])]
            yield pd.DataFrame(out, columns=["a", "b", "ra", "rb"], dtype="int64")

    keys = dealt.withColumn("i", F.least("h", "o")).withColumn("j", F.greatest("h", "o")).drop("o")
    keys = keys.repartition(parts(in_bucket.sparkSession), "k", "i", "j").sortWithinPartitions("k", "i", "j")
    near = cut(keys.mapInPandas(meet, "a long, b long, ra long, rb long"))
    return rest.select("b", "root").distinct(), near


def _within_clumps(rest: DataFrame, near: DataFrame, sk: DataFrame, sets: DataFrame, bits: int, least: int, shingle: int) -> DataFrame:
    """Links (a, b) that connect components (root) of one clump: a spanning forest from every two blocks of members.

    The largest component of a clump is dealt into blocks that meet the blocks of all other members, but not each other.
    """
    clump = components(near.select(F.col("ra").alias("a"), F.col("rb").alias("b")))
    clump = clump.unionByName(clump.select(F.col("root").alias("node"), "root")).distinct().select(F.col("node").alias("root"), F.col("root").alias("clump"))
    member = cut(rest.join(clump, "root").join(sets.select(F.col("doc_id").alias("b"), "bytes"), "b"))
    n = F.greatest(F.ceil(F.count(F.lit(1)) / MEMBERS), F.ceil(F.sum("bytes") / MEMBER_BYTES), F.lit(1)).cast("long")
    by_root = member.groupBy("clump", "root").agg(F.count(F.lit(1)).alias("members"))
    largest = by_root.groupBy("clump").agg(F.max_by("root", F.struct("members", "root")).alias("largest"))
    sided = cut(member.join(largest, "clump").withColumn("big", F.col("root") == F.col("largest")).drop("largest"))
    counts = sided.groupBy("clump", "big").agg(n.alias("n"))
    plan = counts.groupBy("clump").agg(F.coalesce(F.max(F.when(F.col("big"), F.col("n"))), F.lit(0)).alias("nb"), F.coalesce(F.max(F.when(~F.col("big"), F.col("n"))), F.lit(0)).alias("no"))
    mine = F.pmod(F.xxhash64("b"), F.when(F.col("big"), F.col("nb")).otherwise(F.col("no")))
    zero = F.lit(0).cast("long")
    every = F.sequence(zero, F.col("no") - 1)
    met = F.when(F.col("big"), F.transform(every, lambda o: F.struct(o.alias("i"), (F.col("no") + F.col("h")).alias("j")))).otherwise(
        F.concat(F.transform(every, lambda o: F.struct(F.least(o, F.col("h")).alias("i"), F.greatest(o, F.col("h")).alias("j"))),
                 F.transform(F.sequence(zero, F.col("nb") - 1), lambda o: F.struct(F.col("h").alias("i"), (F.col("no") + o).alias("j")))))
    dealt = sided.join(plan, "clump").withColumn("h", mine).withColumn("at", F.explode(met))
    dealt = dealt.select("clump", "at.i", "at.j", F.when(F.col("big"), F.col("no") + F.col("h")).otherwise(F.col("h")).alias("h"), "b", "root")
    rows = dealt.join(sk.withColumnRenamed("doc_id", "b"), "b").join(sets.select(F.col("doc_id").alias("b"), "body"), "b")

    def meet(pdf):
        pdf = pdf.sort_values("b", kind="stable")
        block, root, ids, size = (pdf[c].to_numpy(np.int64) for c in ("h", "root", "b", "size"))
        sketch = np.frombuffer(b"".join(pdf["sketch"]), np.uint64).reshape(len(pdf), -1)
        z, number, forest, out, flat = zstandard.ZstdDecompressor(), {}, Forest(), [], {}

        def numbers(i):
            if i not in flat:
                flat[i] = np.array(list({number.setdefault(x, len(number)) for x in _shingles(z.decompress(pdf["body"].iloc[i]), shingle)}), np.int64)
            return flat[i]

        if pdf["i"].iloc[0] == pdf["j"].iloc[0]:
            sides = ((np.array([i]), np.arange(i + 1, len(ids))) for i in range(len(ids)))
        else:
            sides = [(np.flatnonzero(block == pdf["i"].iloc[0]), np.flatnonzero(block == pdf["j"].iloc[0]))]
        for one, two in sides:
            for x, near_x in _pairs_by_sketch(one, two, sketch, size, root, bits, least):
                mine = numbers(x)
                for y in near_x.tolist():
                    if forest.find(int(root[x])) != forest.find(int(root[y])):
                        other = numbers(y)
                        both = len(np.intersect1d(mine, other, assume_unique=True))
                        if both and 100 * both >= least * (len(mine) + len(other) - both):
                            forest.join(int(root[x]), int(root[y]))
                            out.append((min(ids[x], ids[y]), max(ids[x], ids[y])))
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return rows.groupBy("clump", "i", "j").applyInPandas(meet, "a long, b long")


def drop_near_duplicates(docs: DataFrame, shingle: int = 5, least: int = 80) -> DataFrame:
    """docs less all but one document of each group; documents without words stay. Equal rows of a kept document
    (same id and text) stay once. Rows without doc_id are documents of their own by text. Any further column stays."""
    key = unused(docs, "key")
    mine = docs.withColumn(key, row_key(F.col("doc_id"), F.col("text")))
    groups = _grouped(mine.select(F.col(key).alias("doc_id"), F.col("text").cast("string").alias("text")), shingle, least, ROWS, BANDS)
    keep = groups.filter("kept").select(F.col("doc_id").alias(key)).distinct()
    return mine.join(keep, key, "left_semi").dropDuplicates([key, "text"]).drop(key)


def near_duplicates_sql(least: int = 80) -> str:
    """DuckDB: the same groups for two-word shingles by joining on shingles and walking the links (small tables only)."""
    return f"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, w[i] || ' ' || coalesce(w[i + 1], '') AS s FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w), 2))) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM s a JOIN s b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM i JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= {least} * (x.n + y.n - i)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id, doc_id AS root FROM documents UNION SELECT r.doc_id, e.b FROM r JOIN e ON r.root = e.a)
SELECT doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(root) AS component_id, doc_id = min(root) AS kept FROM r LEFT JOIN n USING (doc_id) GROUP BY doc_id"""
