"""Benchmark decontamination by pigeonhole edit matching over words.

Texts and items are lower-cased words stripped of everything but letters and digits. An item of m words may differ
from a passage by k = floor(rate * m) word edits. It is cut into k + 1 pieces: at least one piece of any such passage
is unharmed, so exact piece hits find every candidate. Candidates are verified with Myers' bit-parallel edit distance
over the word alphabet, free at both ends of the window. Items go out in blocks of bounded size, each block against
all documents.
"""

from __future__ import annotations

import re
import uuid
from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.llm.common import stash
from wideappeal.session import ship

RATE, LEAST_WORDS, BLOCK_ITEMS, BLOCK_BYTES = 0.2, 6, 50_000, 16_000_000
_STRIP = re.compile(r"[^\w]+|_+")
HITS = "doc_id long, item_ids array<long>, distances array<int>"


def plain(token: str) -> str:
    return _STRIP.sub("", token)


class Pattern:
    """Myers' automaton of one item over word numbers."""

    def __init__(self, words: list[int]):
        self.m, self.masks = len(words), defaultdict(int)
        for i, w in enumerate(words):
            self.masks[w] |= 1 << i
        self.masks = dict(self.masks)

    def best(self, window) -> int:
        """Least edit distance of the item to any stretch of the window."""
        full, last = (1 << self.m) - 1, 1 << (self.m - 1)
        plus, minus, score, least = full, 0, self.m, self.m
        get = self.masks.get
        for w in window:
            eq = get(w, 0)
            d0 = ((((eq & plus) + plus) ^ plus) | eq | minus) & full
            up = minus | ~(d0 | plus) & full
            down = plus & d0
            if up & last:
                score += 1
            elif down & last:
                score -= 1
                least = min(least, score)
            up = up << 1
            plus = ((down << 1) | ~(d0 | up)) & full
            minus = up & d0 & full
        return least


class Finder:
    """All items of a block, ready for search."""

    def __init__(self, items: list[tuple[int, str]], rate: float = RATE, least_words: int = LEAST_WORDS):
        self.number: dict[str, int] = {}
        self.raw: dict[str, int] = {}
        self.items, pieces = [], defaultdict(list)
        for item_id, text in items:
            words = [w for w in map(plain, (text or "").lower().split()) if w]
            if len(words) < least_words:
                continue
            ids = [self.number.setdefault(w, len(self.number) + 1) for w in words]
            k = int(rate * len(ids))
            at = len(self.items)
            self.items.append((item_id, k, Pattern(ids)))
            ends = [round(j * len(ids) / (k + 1)) for j in range(k + 2)]
            for a, b in zip(ends, ends[1:]):
                pieces[tuple(ids[a:b])].append((at, a))
        self.lengths: dict[int, tuple[np.ndarray, dict]] = {}
        for size in sorted({len(p) for p in pieces}):
            own = {p: v for p, v in pieces.items() if len(p) == size}
            seen = np.zeros(1 << 20, bool)
            seen[self.keys(np.array(list(own), np.uint64).T)] = True
            self.lengths[size] = (seen, own)

    @staticmethod
    def keys(columns) -> np.ndarray:
        h = np.zeros(len(columns[0]), np.uint64)
        for c in columns:
            h = (h + c + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        return (h >> np.uint64(44)).astype(np.int64)

    def find(self, text: str | None) -> dict[int, int]:
        """item id -> least distance, for the items within their budget. Null and empty texts hold nothing."""
        if not text or not self.items:
            return {}
        if len(self.raw) > 150_000:
            self.raw.clear()
        ids, raw, number = [], self.raw, self.number
        for token in text.lower().split():
            n = raw.get(token)
            if n is None:
                w = plain(token)
                n = raw[token] = number.get(w, 0) if w else -1
            ids.append(n)
        a = np.array(ids, np.int64)
        a = a[a >= 0].astype(np.uint64)  # tokens without letters or digits don't count
        found: dict[int, int] = {}
        tried = set()
        words = None
        for size, (seen, own) in self.lengths.items():
            if len(a) < size:
                continue
            hit = seen[self.keys([a[j : len(a) - size + 1 + j] for j in range(size)])]
            for p in np.flatnonzero(hit).tolist():
                if words is None:
                    words = a.tolist()
                for at, offset in own.get(tuple(words[p : p + size]), ()):
                    item_id, k, pattern = self.items[at]
                    start = p - offset
                    if found.get(item_id) == 0 or (at, start) in tried:
                        continue
                    tried.add((at, start))
                    d = pattern.best(words[max(0, start - k) : start + pattern.m + k])
                    if d <= k and d < found.get(item_id, 1 << 30):
                        found[item_id] = d
        return found


_finders: dict = {}


def _search(docs: DataFrame, items: list[tuple[int, str]], rate: float, least_words: int) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(items)
    key = uuid.uuid4().hex  # names the items in workers that serve several queries

    @F.pandas_udf("item_ids array<long>, distances array<int>")
    def look(text: pd.Series) -> pd.DataFrame:
        if key not in _finders:
            _finders.clear()
            _finders[key] = Finder(shared.value, rate, least_words)
        got = [sorted(_finders[key].find(t).items()) for t in text]
        return pd.DataFrame({"item_ids": [[i for i, _ in g] for g in got], "distances": [[d for _, d in g] for g in got]})

    return docs.select("row", "text", "hits", look(F.col("text")).alias("hit")).select("row", "text", F.array_append("hits", F.col("hit")).alias("hits"))


def contamination(docs: DataFrame, benchmark: DataFrame, rate: float = RATE, least_words: int = LEAST_WORDS, block_items: int = BLOCK_ITEMS, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """docs with item_ids (ascending in each block of items) and distances of the items each text holds.

    Items of fewer than least_words words are no evidence and are left out, as are null items; repeated items are found
    alike. Null and empty texts hold none; an empty table gives no rows, an empty benchmark finds nothing. Columns of
    docs called item_ids or distances are replaced, all others stay whatever they are called.
    """
    wrapped, columns = _wrapped(docs)
    out = _hits(wrapped, benchmark, rate, least_words, block_items, block_bytes)
    keep = [c for c in columns if c.lower() not in ("item_ids", "distances")]
    return out.select(*[F.col(f"row.`{c}`").alias(c) for c in keep], "item_ids", "distances")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, rate: float = RATE, least_words: int = LEAST_WORDS) -> DataFrame:
    """The rows of docs that hold no benchmark item, with all their columns whatever these are called."""
    wrapped, _ = _wrapped(docs)
    return _hits(wrapped, benchmark, rate, least_words, BLOCK_ITEMS, BLOCK_BYTES).filter(F.size("item_ids") == 0).select("row.*")


def _wrapped(docs: DataFrame) -> tuple[DataFrame, list[str]]:
    ship(docs.sparkSession)
    none = F.array().cast("array<struct<item_ids:array<bigint>,distances:array<int>>>")
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("text").cast("string").alias("text"), none.alias("hits")), docs.columns


def _hits(out: DataFrame, benchmark: DataFrame, rate: float, least_words: int, block_items: int, block_bytes: int) -> DataFrame:
    """row, item_ids, distances. Items go out in blocks of bounded number and bytes; with several, each block is a pass of
    its own over the documents, written down in between, so a worker holds one block's patterns at a time."""
    items = benchmark.select(F.col("item_id").cast("long"), F.col("text").cast("string")).filter("item_id IS NOT NULL")
    size = items.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("b")).first()
    blocks = max(1, -(-size["n"] // block_items), -(-int(size["b"]) // block_bytes))
    for b in range(blocks):
        part = items.filter(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == b) if blocks > 1 else items
        rows = sorted((r[0], r[1]) for r in part.collect() if r[1] is not None)
        out = _search(out, rows, rate, least_words)
        if b + 1 < blocks:
            out = stash(out, "searched")
    flat = lambda k: F.flatten(F.transform("hits", lambda h: h[k]))
    return out.select("row", flat("item_ids").alias("item_ids"), flat("distances").alias("distances"))
