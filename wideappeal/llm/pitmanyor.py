"""Language-model scoring with a hierarchical Pitman-Yor model of words.

Every word (and the end of a text) that precedes another has a context restaurant, however rare; all of them share one
parent, the restaurant of all words, whose own parent is uniform over the training words and one unknown word. A context
never seen in training has an empty restaurant, which answers as the parent does. Customers are seated by Gibbs (`seating`): in every sweep
all customers of every dish are seated anew given all other dishes; after each sweep the tables of all context
restaurants become the customers of the parent, whose seating and totals go back to all contexts. Predictive
probabilities are averaged over several seatings. Discounts come from the counts of ones and twos.

What moves between tasks are packed counts. A block of documents sends its distinct (context, word) pairs with their
training counts to buckets of contexts, which hold the restaurants; the number of buckets follows the bytes of text.
Buckets send tables by word to the homes of words (the parent restaurant is dealt over homes by word) and get back what
the parent says of their words; in the end they answer each block with one probability per pair it sent, and blocks add
up their documents. All counting covers all training documents; no vocabulary is collected or broadcast. A context with
so many followers that it would fill buckets of its own is dealt over several by word: such contexts are found on a
sample of blocks, which decides about this layout only, and their totals meet after every sweep.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.llm.common import bucket_of, chunked, forget, free_shuffles, mix, pack, parts, stash, trim, unblock, unpack, word_hashes
from wideappeal.llm.seating import Ratios, gibbs, likely, predictive
from wideappeal.session import ship

END = np.uint64(0x9D2C5680A1B3C7E1)
#: Sweeps with an exchange of totals, Gibbs passes in each, seatings that predictions are averaged over.
SWEEPS, PASSES, SAMPLES = 2, 2, 3
#: Concentrations of the context restaurants and of their parent.
THETA, THETA_BASE = 2.0, 10.0
#: Text of a block of documents, and text whose pairs a bucket of contexts holds.
BLOCK_BYTES, BUCKET_BYTES = 8_000_000, 16_000_000
#: Blocks the layout is decided on, contexts that may be dealt over several buckets, smallest share of pairs that makes one so.
LAYOUT_BLOCKS, LEAST_SHARE = 16, 1e-5
NULL = -(1 << 63)


def _tokens(sizes, body):
    """Token hashes of all documents of a block, each with its end, and the document of every token."""
    words, n = word_hashes(body, sizes)
    return np.insert(words, np.cumsum(n), END), np.repeat(np.arange(len(n)), n + 1)


def _trains(ids: np.ndarray, k: int, r: int) -> np.ndarray:
    return np.array([i == NULL or zlib.crc32(str(i).encode()) % k != r for i in ids.tolist()], bool)


def _cuts(b: np.ndarray):
    e = np.flatnonzero(np.diff(b)) + 1
    return zip([0, *e.tolist()], [*e.tolist(), len(b)]) if len(b) else ()


class Layout:
    """Buckets 0..n-1 are ranges of context hashes; a split context has buckets of its own from n up, dealt by word."""

    def __init__(self, n: int, split: dict[int, int] | None = None):
        self.n = n
        self.split = np.array(sorted(split or {}), np.uint64)
        self.slices = np.array([(split or {})[int(u)] for u in self.split], np.uint64)
        self.first = (n + np.cumsum(self.slices) - self.slices).astype(np.int64) if len(self.split) else np.empty(0, np.int64)

    def bucket(self, u: np.ndarray, w: np.ndarray) -> np.ndarray:
        out = bucket_of(u, self.n)
        if len(self.split):
            at = np.minimum(np.searchsorted(self.split, u), len(self.split) - 1)
            on = np.flatnonzero(self.split[at] == u)
            out[on] = self.first[at[on]] + (mix(w[on]) % self.slices[at[on]]).astype(np.int64)
        return out


class Pairs:
    """The distinct (context, word) pairs of a block by (bucket, context, word), and the pair of every token."""

    def __init__(self, sizes, body, layout: Layout):
        w, self.doc = _tokens(sizes, body)
        self.words, wi = np.unique(w, return_inverse=True)
        before = np.empty(len(wi), np.int64)
        if len(wi):
            before[0], before[1:] = np.searchsorted(self.words, END), wi[:-1]
        key, at = np.unique((before.astype(np.uint64) << np.uint64(32)) | wi.astype(np.uint64), return_inverse=True)
        self.u, self.w = (key >> np.uint64(32)).astype(np.int64), (key & np.uint64(0xFFFFFFFF)).astype(np.int64)
        del key, before, w, wi
        self.bucket = layout.bucket(self.words[self.u], self.words[self.w])
        order = np.argsort(self.bucket.astype(np.uint16) if self.bucket.max(initial=0) < 1 << 16 else self.bucket, kind="stable")  # few bits sort faster
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        self.u, self.w, self.bucket, self.at = self.u[order], self.w[order], self.bucket[order], place[at]


NOTE = "bucket long, chunk long, blob binary"


def _spread(layout: Layout, k: int, r: int):
    """Block -> its pairs by bucket: (words of the piece, contexts as numbers, pairs of each, word numbers, training counts)."""

    def work(batches):
        for t in batches:
            for chunk, ids, sizes, body in zip(t["chunk"], t["ids"], t["sizes"], t["body"]):
                ids, sizes, body = unblock(ids, sizes, body)
                x = Pairs(sizes, body, layout)
                count = np.bincount(x.at, _trains(ids, k, r)[x.doc], len(x.u)).astype(np.int64)
                rows = []
                for a, b in _cuts(x.bucket):
                    own, mine = np.unique(x.w[a:b], return_inverse=True)
                    starts = np.flatnonzero(np.diff(x.u[a:b], prepend=-1))
                    per = np.diff(np.append(starts, b - a))
                    rows.append((int(x.bucket[a]), int(chunk), pack((x.words[own], 8), (x.words[x.u[a:b][starts]], 8), (per, 4), (mine, 4), (count[a:b], 4))))
                if rows:
                    yield pd.DataFrame(rows, columns=["bucket", "chunk", "blob"])
                del x, count, rows
                trim()

    return work


def _followers(k: int, r: int):
    """Block -> (context, distinct pairs) of contexts with a share of the block's pairs, and the block's pairs (context null)."""

    def work(batches):
        for t in batches:
            for ids, sizes, body in zip(t["ids"], t["sizes"], t["body"]):
                ids, sizes, body = unblock(ids, sizes, body)
                x = Pairs(sizes, body, Layout(1))
                n = np.bincount(x.u, minlength=len(x.words))
                on = np.flatnonzero(n > max(1, LEAST_SHARE * n.sum()))
                yield pd.DataFrame({"u": pd.array([*x.words[on].view(np.int64).tolist(), None], dtype="Int64"), "n": [*n[on].tolist(), int(n.sum())]})
                trim()

    return work


def plan_layout(blocks: DataFrame, buckets: int, k: int, r: int) -> Layout:
    """Contexts whose pairs would make more than half a bucket get buckets of their own."""
    few = blocks.orderBy(F.xxhash64("chunk")).limit(LAYOUT_BLOCKS)
    n = few.select("ids", "sizes", "body").mapInPandas(_followers(k, r), "u long, n long").groupBy("u").agg(F.sum("n").alias("n"))
    n = stash(n, "followers")
    total = n.filter("u IS NULL").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    share = max(LEAST_SHARE, 0.5 / buckets)
    many = n.filter(F.col("u").isNotNull() & (F.col("n") > share * max(total, 1))).limit(int(1 / LEAST_SHARE) + 1).collect()
    return Layout(buckets, {r_["u"] & ((1 << 64) - 1): s for r_ in many if (s := math.ceil(2 * buckets * r_["n"] / total)) > 1})


NOTES = "bucket long, chunks binary, starts binary, asked binary, blob binary, once double, twice double"


def _merge(pdf: pd.DataFrame) -> pd.DataFrame:
    """All notes of one bucket as one row: pairs by (context, word) with their counts, and for each block its pairs' numbers."""
    got = [unpack(b) for b in pdf["blob"]]
    words, wi = np.unique(np.concatenate([g[0] for g in got]), return_inverse=True)
    contexts, ui = np.unique(np.concatenate([g[1] for g in got]), return_inverse=True)
    w_ends, u_ends = (np.concatenate([[0], np.cumsum([len(g[i]) for g in got])]) for i in (0, 1))
    ui = np.repeat(ui, np.concatenate([g[2] for g in got]).astype(np.int64)).astype(np.uint64)
    wi = np.concatenate([wi[a:b][g[3].astype(np.int64)] for g, a, b in zip(got, w_ends[:-1], w_ends[1:])]).astype(np.uint64)
    count, starts = np.concatenate([g[4] for g in got]), np.concatenate([[0], np.cumsum([len(g[3]) for g in got])]).astype(np.int64)
    del got
    key, at = np.unique(ui << np.uint64(32) | wi, return_inverse=True)
    c = np.bincount(at, count.astype(np.float64), len(key)).astype(np.int64)
    per = np.bincount((key >> np.uint64(32)).astype(np.int64), minlength=len(contexts))
    step = np.diff(at, prepend=0).astype(np.uint64) & np.uint64(0xFFFFFFFF)
    out = pd.DataFrame({"bucket": [pdf["bucket"].iloc[0]], "chunks": [pdf["chunk"].to_numpy(np.int64).tobytes()], "starts": [starts.tobytes()], "asked": [pack((step, 4))],
                        "blob": [pack((words, 8), (contexts, 8), (per, 4), (key & np.uint64(0xFFFFFFFF), 4), (c, 5))], "once": [float((c == 1).sum())], "twice": [float((c == 2).sum())]})
    del ui, wi, key, at, c, count, step
    trim()
    return out


class Bucket:
    """The restaurants of one bucket of contexts."""

    def __init__(self, row):
        self.words, self.contexts, per, word, c = unpack(row.blob)
        self.word, self.c = word.astype(np.int64), c.astype(np.int64)
        self.room = np.repeat(np.arange(len(per)), per.astype(np.int64))
        self.customers = np.bincount(self.room, self.c, len(self.contexts))

    def tables(self, t: np.ndarray) -> np.ndarray:
        return np.bincount(self.room, t, len(self.contexts))

    def rows(self, bucket: int, layout: Layout, t: np.ndarray, first: bool) -> pd.DataFrame:
        """What a seating tells: 0 tables by word for the home of the word, 1 the seating itself, 2 totals of a split context."""
        customers = np.bincount(self.word, t, len(self.words)).astype(np.int64)
        plain = np.bincount(self.word, self.c, len(self.words)).astype(np.int64) if first else np.empty(0, np.int64)
        out = []
        for a, b in _cuts(bucket_of(self.words, layout.n)):
            out.append((0, int(bucket_of(self.words[a : a + 1], layout.n)[0]), bucket, pack((self.words[a:b], 8), (customers[a:b], 5), (plain[a:b], 5)), 0.0, 0.0))
        out.append((1, bucket, bucket, pack((t, 5)), 0.0, 0.0))
        if bucket >= layout.n:
            out.append((2, int(self.contexts[:1].view(np.int64)[0]), bucket, b"", float(self.customers.sum()), float(t.sum())))
        return pd.DataFrame(out, columns=["kind", "home", "bucket", "blob", "x", "y"])


TALLY = "kind int, home long, bucket long, blob binary, x double, y double"


def _begin(layout: Layout):
    """First tables, before the parent has anything to say."""

    def work(batches):
        for t in batches:
            for row in t.itertuples(index=False):
                b = Bucket(row)
                yield b.rows(int(row.bucket), layout, np.rint(b.c**0.75).astype(np.int64), True)
                trim()

    return work


ANSWER = "kind int, home long, bucket long, blob binary, customers double, tables double, once double, twice double, n double, v double"


def _parent(g: dict):
    """The parent restaurant's words of one home: their tables by Gibbs, and answers to all buckets in the order they asked."""

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        got = [unpack(b) for b in pdf["blob"]]
        h, at = np.unique(np.concatenate([g_[0] for g_ in got]), return_inverse=True)
        customers = np.bincount(at, np.concatenate([g_[1] for g_ in got]).astype(np.float64), len(h)).astype(np.int64)
        plain = np.concatenate([g_[2] for g_ in got])
        plain = np.bincount(at, plain.astype(np.float64), len(h)).astype(np.int64) if len(plain) else np.zeros(len(h), np.int64)
        base = np.full(len(h), 1.0 / (g["V"] + 1))
        tables = likely(customers, (g["theta0"] + g["d0"] * g["tables0"]) * base, g["d0"])
        rng, ratios = np.random.default_rng([41, int(pdf["home"].iloc[0])]), Ratios(g["d0"])
        rest = max(0.0, g["tables0"] - tables.sum())
        for _ in range(PASSES):
            tables = gibbs(customers, tables, base, np.zeros(len(h), np.int64), 1, g["theta0"], ratios, rng, rest)
        ends = np.concatenate([[0], np.cumsum([len(g_[0]) for g_ in got])])
        blobs = [pack((customers[at[a:b]], 5), (tables[at[a:b]], 5), (plain[at[a:b]], 5)) for a, b in zip(ends[:-1], ends[1:])]
        sums = [customers.sum(), tables.sum(), (customers == 1).sum(), (customers == 2).sum(), plain.sum(), (plain > 0).sum()]
        out = pd.DataFrame({"kind": 0, "home": pdf["home"], "bucket": pdf["bucket"], "blob": blobs})
        for name, x in zip(("customers", "tables", "once", "twice", "n", "v"), sums):
            out[name] = 0.0
            out.loc[out.index[0], name] = float(x)
        trim()
        return out

    return work


def _said(right: pd.DataFrame, kind: int, column: int) -> np.ndarray:
    mine = right[right["kind"] == kind].sort_values("home")
    return np.concatenate([unpack(b)[column] for b in mine["blob"]]).astype(np.int64) if len(mine) else np.empty(0, np.int64)


def parent_probability(customers: np.ndarray, tables: np.ndarray, g: dict) -> np.ndarray:
    return predictive(customers, tables, 1.0 / (g["V"] + 1), g["customers0"], g["tables0"], g["theta0"], g["d0"])


def _state(row, right: pd.DataFrame, g: dict, split: dict):
    """Bucket, its tables, the parent's probability of each pair's word, and totals its contexts have elsewhere."""
    b = Bucket(row)
    t = _said(right, 1, 0)
    p = parent_probability(_said(right, 0, 0), _said(right, 0, 1), g)[b.word]
    more = np.zeros(2)
    if (u := int(b.contexts[:1].view(np.int64)[0])) in split and row.bucket >= g["n"]:
        more = np.array(split[u]) - [b.customers.sum(), t.sum()]
    return b, t, p, np.maximum(more, 0)


def _sweep(layout: Layout, g: dict, split: dict, number: int):
    def one(notes: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        row = next(notes.itertuples(index=False))
        b, t, p, (_, elsewhere) = _state(row, right, g, split)
        rng, ratios, rooms = np.random.default_rng([43, number, int(row.bucket)]), Ratios(g["d"]), len(b.contexts)
        if number == 0:  # tables the seating may well have, now that the parent has answered
            t = likely(b.c, (g["theta"] + g["d"] * (b.tables(t) + elsewhere))[b.room] * p, g["d"])
        for _ in range(PASSES):
            t = gibbs(b.c, t, p, b.room, rooms, g["theta"], ratios, rng, elsewhere)
        out = b.rows(int(row.bucket), layout, t, False)
        trim()
        return out

    return one


def _answer(g: dict, split: dict):
    """One bucket -> for each block the log probability of every pair it sent, and the training count of every word among them."""

    def one(notes: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        row = next(notes.itertuples(index=False))
        b, t, p, (customers, elsewhere) = _state(row, right, g, split)
        rng, ratios, rooms = np.random.default_rng([47, int(row.bucket)]), Ratios(g["d"]), len(b.contexts)
        total = np.zeros(len(p))
        for _ in range(SAMPLES):
            t = gibbs(b.c, t, p, b.room, rooms, g["theta"], ratios, rng, elsewhere)
            total += predictive(b.c, t, p, (b.customers + customers)[b.room], (b.tables(t) + elsewhere)[b.room], g["theta"], g["d"])
        score = np.rint(np.log10(total / SAMPLES) * -(1 << 18)).astype(np.uint64)
        plain = _said(right, 3, 2)
        starts, chunks = np.frombuffer(row.starts, np.int64), np.frombuffer(row.chunks, np.int64)
        at = np.cumsum(unpack(row.asked)[0].astype(np.uint32).view(np.int32).astype(np.int64))
        rows = []
        for chunk, x, y in zip(chunks.tolist(), starts[:-1].tolist(), starts[1:].tolist()):
            mine = at[x:y]
            rows.append((chunk, int(row.bucket), pack((score[mine], 3), (plain[np.unique(b.word[mine])], 5))))
        trim()
        return pd.DataFrame(rows, columns=["chunk", "bucket", "blob"])

    return one


def _finish(layout: Layout, n_train: int, v_train: int, k: int, r: int):
    def work(left, right):
        rows = []
        got = [unpack(b) for b in right.sort_values("bucket")["blob"]]
        for ids, sizes, body in zip(left["ids"], left["sizes"], left["body"]):
            ids, sizes, body = unblock(ids, sizes, body)
            x = Pairs(sizes, body, layout)
            plain = np.zeros(len(x.words), np.int64)
            for (a, b), g in zip(_cuts(x.bucket), got):
                plain[np.unique(x.w[a:b])] = g[1].astype(np.int64)
            lp = np.concatenate([g[0] for g in got]).astype(np.float64)[x.at] / -(1 << 18) if got else np.empty(0)
            cw = plain[x.w][x.at]
            n = len(ids)
            tokens = np.bincount(x.doc, minlength=n)
            base = np.bincount(x.doc, np.log10(cw + 1), n) - tokens * math.log10(n_train + v_train + 1)
            score, known = np.bincount(x.doc, lp, n), np.bincount(x.doc, cw > 0, n).astype(np.int64)
            for i, (doc_id, ho) in enumerate(zip(ids.tolist(), (~_trains(ids, k, r)).tolist())):
                rows.append((None if doc_id == NULL else doc_id, ho, int(tokens[i]), int(known[i]), n_train, float(base[i]), float(score[i])))
            del x, lp, cw
        trim()
        out = pd.DataFrame(rows, columns=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])
        return out.astype({"doc_id": "Int64"})

    return work


def discount(once: float, twice: float, least: float, most: float) -> float:
    """Share of ones that tells a power law's discount, within bounds."""
    return min(most, max(least, once / (once + 2 * twice))) if once + twice > 0 else least


def score_documents(docs: DataFrame, k: int = 7, r: int = 2) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for every row of docs (doc_id, text).

    Learns from the rows whose crc32(doc_id as text) mod k is not r. Null is an empty text (its end token only);
    repeated rows count and return as often as they occur; an empty table gives no rows; without training rows all
    tokens are unknown; other columns of docs are ignored.
    """
    spark = ship(docs.sparkSession)
    blocks = chunked(docs, BLOCK_BYTES)
    free_shuffles(spark)
    text = docs.agg(F.coalesce(F.sum(F.octet_length(F.col("text").cast("string"))), F.lit(0)).alias("b")).first()["b"]
    layout = plan_layout(blocks, max(parts(spark), int(text) // BUCKET_BYTES + 1), k, r)
    notes = stash(blocks.mapInPandas(_spread(layout, k, r), NOTE).groupBy("bucket").applyInPandas(_merge, NOTES), "notes")
    free_shuffles(spark)
    ones = notes.agg(*[F.coalesce(F.sum(x), F.lit(0.0)).alias(x) for x in ("once", "twice")]).first()
    g = {"n": layout.n, "theta": THETA, "theta0": THETA_BASE, "d": discount(ones["once"], ones["twice"], 0.3, 0.95), "d0": 0.6, "V": 1, "customers0": 1.0, "tables0": 1.0}

    def exchange(told: DataFrame):
        """What the parent answers to a seating, the totals of split contexts, and the parent's new totals."""
        nonlocal g
        answers = stash(told.filter("kind = 0").select("home", "bucket", "blob").groupBy("home").applyInPandas(_parent(g), ANSWER), "parent")
        names = ("customers", "tables", "once", "twice", "n", "v")
        by = answers.agg(*[F.coalesce(F.sum(x), F.lit(0.0)).alias(x) for x in names]).first()
        g = g | {"customers0": max(1.0, by["customers"]), "tables0": max(1.0, by["tables"]), "d0": discount(by["once"], by["twice"], 0.2, 0.9)}
        split = {x["home"]: (x["x"], x["y"]) for x in told.filter("kind = 2").groupBy("home").agg(F.sum("x").alias("x"), F.sum("y").alias("y")).collect()}
        free_shuffles(spark)
        return answers.select("kind", "home", "bucket", "blob"), split, by

    rooms = notes.select("bucket", "blob")  # what the blocks asked stays where it is until the answers
    told = stash(rooms.mapInPandas(_begin(layout), TALLY), "tally")
    first, split, by = exchange(told)
    n_train, v_train = int(by["n"]), int(by["v"])
    g["V"] = v_train
    plain, said = first.withColumn("kind", F.lit(3)), first
    seats = lambda: told.filter("kind = 1").select("kind", "home", "bucket", "blob").unionByName(said).groupBy("bucket")
    for number in range(SWEEPS):
        before = [told, said] if number else [told]  # the first answer holds the words' counts and stays
        told = stash(rooms.groupBy("bucket").cogroup(seats()).applyInPandas(_sweep(layout, g, split, number), TALLY), "tally")
        forget(*before)
        said, split, _ = exchange(told)
    both = told.filter("kind = 1").select("kind", "home", "bucket", "blob").unionByName(said).unionByName(plain)
    answers = stash(notes.groupBy("bucket").cogroup(both.groupBy("bucket")).applyInPandas(_answer(g, split), NOTE), "answers")
    forget(notes, told, said, first)
    free_shuffles(spark)
    out = blocks.groupBy("chunk").cogroup(answers.groupBy("chunk"))
    return out.applyInPandas(_finish(layout, n_train, v_train, k, r), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
