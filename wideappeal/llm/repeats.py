"""Removal of byte strings that already start in an earlier document, suffix bucket by suffix bucket.

Blockwise suffix sorting over many machines, in two steps; every byte that goes has been compared as a byte.

1. Every `length`-byte window (a suffix cut to that depth) belongs to one bucket: the fingerprint of its least
   GRAM-byte gram, so equal windows always meet. The windows of one such gram form a unit, a run of neighbouring
   suffixes with one small piece of text. Blocks of documents (`chunked`) tell each bucket the fingerprints of their
   units, equal ones once; a gram that occurs in one unit only ties with nothing and goes no further.
2. Blocks send the texts of all other units to their buckets, where equal texts are found by comparing bytes and the
   suffixes of different texts that share a gram are sorted one bucket at a time, with long ties resolved by the ranks
   of a difference-cover sample (`diffcover`). Neighbours that agree on `length` bytes are the repeats. A difference
   cover over the whole corpus would sample 19 to 31 % of all positions; unique grams leave a few.

A passage shared by very many documents reaches its bucket once per block. Inside a block, units of one class are
compared byte by byte with the class's first before anything is removed.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.llm import diffcover
from wideappeal.llm.common import bucket_of, chunked, forget, free_shuffles, mix, pack, parts, stash, trim, unblock, unpack
from wideappeal.session import ship

#: Least gram, and most windows a unit may have.
GRAM, MOST_WINDOWS = 28, 40
PIECE = 1 << 18
#: Buckets per shuffle partition at least (a task sorts one at a time), and text whose units a bucket holds.
SPLIT, BUCKET_BYTES = 3, 16_000_000
_BYTES = np.random.default_rng(7).integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_MUL = np.random.default_rng(8).integers(0, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
ANSWER = "chunk long, blob binary"
NOTE = "bucket long, chunk long, blob binary"


def _join(a, b, width: int, i: int):
    """Hashes of strings of `width` + more bytes from hashes of their two parts."""
    n = min(len(a), len(b) - width)
    return a[:n] * _MUL[i] + b[width : width + n] if n > 0 else np.empty(0, np.uint64)


def _hashes(raw: np.ndarray, gram: int, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all grams and of all windows, by doubling."""
    level, w = {1: _BYTES[raw]}, 1
    while 2 * w <= length:
        h = _join(level[w], level[w], w, w.bit_length())
        if w in (4, 16):
            h ^= h >> np.uint64(31)
        level[2 * w] = h
        w *= 2

    def span(n: int):
        out, done = None, 0
        for w in sorted(level, reverse=True):
            if n - done >= w:
                out = level[w] if out is None else _join(out, level[w], done, 20 + w.bit_length() + (n % 7))
                done += w
        return out

    return span(gram), span(length)


class Units:
    """Units of a block: s1, s2 (first and last window start in the block), doc, cover (bucket fingerprint), kind (class)."""

    def __init__(self, sizes: np.ndarray, body: bytes, length: int):
        gram = min(length, max(GRAM, length - MOST_WINDOWS + 1))
        n = np.maximum(sizes, 0)
        ends = np.cumsum(n)
        raw = np.frombuffer(body, np.uint8)
        out: list[list] = [[], [], [], [], []]
        i = 0
        while i < len(n):  # pieces of whole documents
            j = i + 1
            while j < len(n) and ends[j] - (ends[i] - n[i]) <= PIECE:
                j += 1
            a, b = int(ends[i] - n[i]), int(ends[j - 1])
            if b - a >= length:
                self._piece(raw[a:b], a, ends[i:j] - a, n[i:j], i, gram, length, out)
            i = j
        self.s1, self.s2, self.doc, self.cover, self.kind = (np.concatenate(x) if x else np.empty(0, t) for x, t in zip(out, (np.int64, np.int64, np.int64, np.uint64, np.uint64)))

    def _piece(self, raw, at, ends, n, first, gram, length, out) -> None:
        hg, hw = _hashes(raw, gram, length)
        hg = mix(hg)
        bits = max(20, int(len(raw)).bit_length())
        shift = np.uint64(bits)
        key = (hg >> shift << shift) | np.arange(len(hg), dtype=np.uint64)
        w, m = length - gram + 1, key
        step = 1
        while 2 * step <= w:
            m = np.minimum(m[:-step], m[step:])
            step *= 2
        if step < w:
            m = np.minimum(m[: len(m) - (w - step)], m[w - step :])
        place = (m & ((np.uint64(1) << shift) - np.uint64(1))).astype(np.int64)
        valid = np.ones(len(hw), bool)
        for e, size in zip(ends.tolist(), n.tolist()):
            valid[max(e - size, e - length + 1, 0) : e] = False
        new = np.ones(len(place), bool)
        new[1:] = (place[1:] != place[:-1]) | ~valid[:-1]
        s1 = np.flatnonzero(new & valid)
        last = np.ones(len(place), bool)
        last[:-1] = new[1:] | ~valid[1:]
        s2 = np.flatnonzero(last & valid)
        cover = mix(hg[place[s1]] * _MUL[44])  # least grams have small hashes: mixed anew, so buckets are even
        span = (s2 - s1).astype(np.uint64)
        offset = (place[s1] - s1).astype(np.uint64)
        kind = mix(hw[s1] * _MUL[40] + hw[s2] * _MUL[41] + span * _MUL[42] + offset * _MUL[43])
        doc = first + np.searchsorted(ends, s1, side="right")
        for x, v in zip(out, (s1 + at, s2 + at, doc, cover, kind)):
            x.append(v)

    def classes(self, same: np.ndarray):
        """Units in order of class, class number of every unit in that order, first unit of every class, its document, and
        the document of every unit (in that order). same: row -> document. Units of one class have equal fingerprints."""
        key = self.cover >> np.uint64(40) << np.uint64(40) | _short(self.kind, 5)
        order = np.argsort(key)
        key, doc = key[order], same[self.doc][order]
        head = np.ones(len(order), bool)
        head[1:] = key[1:] != key[:-1]
        heads = np.flatnonzero(head)
        first = np.minimum.reduceat(order, heads) if len(heads) else order  # units stand in order of documents
        return order, np.cumsum(head) - 1, first, same[self.doc[first]], doc


def _same(ids: np.ndarray) -> np.ndarray:
    """Row -> first row of the same doc_id (ids ascend)."""
    return np.searchsorted(ids, ids, side="left")


def _short(x: np.ndarray, bytes_: int) -> np.ndarray:
    return x >> np.uint64(64 - 8 * bytes_)


def _ask(length: int, buckets: int):
    """Block -> (gram, class, place in the block, windows) of the first unit of every class, by bucket."""

    def work(batches):
        for t in batches:
            for chunk, ids, sizes, body in zip(t["chunk"], t["ids"], t["sizes"], t["body"]):
                ids, sizes, body = unblock(ids, sizes, body)
                u = Units(sizes, body, length)
                _, _, first, _, _ = u.classes(_same(ids))
                yield from _deal(chunk, u.cover[first], buckets, (_short(u.cover[first], 6), 6), (_short(u.kind[first], 5), 5), (u.s1[first], 4), (u.s2[first] - u.s1[first], 1))
                del u, first
            trim()

    return work


def _plain(ids: np.ndarray) -> tuple[np.ndarray, int]:
    """Document ids, shifted to keep their order, with the bytes they need (high bytes are alike and compress)."""
    return ids.view(np.uint64) ^ np.uint64(1 << 63), 8


def _deal(chunk, key, buckets, *columns):
    """Rows (bucket, chunk, blob) of columns in runs of one bucket."""
    b = bucket_of(key, buckets)
    cuts = np.flatnonzero(np.diff(b)) + 1
    rows = [(int(b[x]), int(chunk), pack(*[(v[x:y], w) for v, w in columns])) for x, y in zip([0, *cuts.tolist()], [*cuts.tolist(), len(b)]) if y > x]
    if rows:
        yield pd.DataFrame(rows, columns=["bucket", "chunk", "blob"])


#: Marks a unit whose gram other texts have too: its suffixes must be sorted with theirs.
SORTED = 128
ASKED = "chunk long, bucket long, blob binary"


def _settle(pdf: pd.DataFrame) -> pd.DataFrame:
    """One bucket of units -> places and windows of those whose gram occurs again, for each block."""
    got = [unpack(b) for b in pdf["blob"]]
    cover, kind, place, span = (np.concatenate([g[i] for g in got]) for i in range(4))
    note = np.repeat(np.arange(len(got)), [len(g[0]) for g in got])
    del got
    order = np.argsort(cover)
    new = np.ones(len(order) + 1, bool)
    new[1:-1] = cover[order[1:]] != cover[order[:-1]]
    order = order[~(new[:-1] & new[1:])]  # a gram that occurs once ties with nothing
    if not len(order):
        return pd.DataFrame({"chunk": [], "bucket": [], "blob": []})
    c = cover[order]
    head = np.ones(len(c), bool)
    head[1:] = c[1:] != c[:-1]
    starts = np.flatnonzero(head)
    k = kind[order]
    several = np.minimum.reduceat(k, starts) != np.maximum.reduceat(k, starts)
    flag = np.where(several[np.cumsum(head) - 1], SORTED, 0).astype(np.uint64)
    note, place, span = note[order], place[order], span[order] | flag
    by = np.lexsort((place, note))
    rows = []
    for x, y in _runs(note[by]):
        at = by[x:y]
        rows.append((int(pdf["chunk"].iloc[note[at[0]]]), int(pdf["bucket"].iloc[0]), pack((np.diff(place[at].astype(np.int64), prepend=0), 4), (span[at], 1))))
    del cover, kind, order, c, k, by
    trim()
    return pd.DataFrame(rows, columns=["chunk", "bucket", "blob"])


def _runs(x: np.ndarray):
    """(start, end) of runs of equal values."""
    cuts = (np.flatnonzero(np.diff(x)) + 1).tolist()
    return zip([0, *cuts], [*cuts, len(x)]) if len(x) else ()


def _spans(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """All positions of the given runs, one run after the other."""
    if not len(sizes):
        return np.empty(0, np.int64)
    return np.repeat(starts - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes) + np.arange(sizes.sum())


def _texts(length: int):
    """Block and the places it is asked for -> notes (place, windows, document, text) by bucket."""

    def work(left, right):
        rows = []
        if len(left) and len(right):
            ids, sizes, body = unblock(left["ids"].iloc[0], left["sizes"].iloc[0], left["body"].iloc[0])
            ends, raw = np.cumsum(np.maximum(sizes, 0)), np.frombuffer(body, np.uint8)
            same = _same(ids)
            for bucket, blob in zip(right["bucket"], right["blob"]):
                step, span = unpack(blob)
                place = np.cumsum(step.astype(np.int64))
                doc = ids[same[np.searchsorted(ends, place, side="right")]]
                text = raw[_spans(place, (span & np.uint64(SORTED - 1)).astype(np.int64) + length)]
                rows.append((int(bucket), int(left["chunk"].iloc[0]), pack((step, 4), (span, 1), _plain(doc), (text, 1))))
            trim()
        return pd.DataFrame(rows, columns=["bucket", "chunk", "blob"])

    return work


def _same_texts(text: np.ndarray, start: np.ndarray, size: np.ndarray, ids: np.ndarray):
    """(class of every text, its entry of least id): texts of a class are equal byte by byte."""
    inside = np.arange(len(text)) - np.repeat(start, size)
    h = np.add.reduceat((text.astype(np.uint64) + np.uint64(1)) * mix(inside.astype(np.uint64) + np.uint64(977)), start)
    order = np.lexsort((ids, h, size))
    h, n = h[order], size[order]
    head = np.ones(len(order), bool)
    head[1:] = (h[1:] != h[:-1]) | (n[1:] != n[:-1])
    heads = order[np.flatnonzero(head)][np.cumsum(head) - 1]  # least id of the class, for every text in order
    check = np.flatnonzero(~head)
    equal = _equal(text, start[order[check]], start[heads[check]], n[check])
    first = heads.copy()
    first[check[~equal]] = order[check[~equal]]  # texts that only hash alike: each a class of its own
    out = np.empty(len(order), np.int64)
    out[order] = first
    return out


def _equal(raw: np.ndarray, a: np.ndarray, b: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Whether the strings of the given sizes at a and at b are equal, byte by byte."""
    if not len(a):
        return np.empty(0, bool)
    differ = raw[_spans(a, size)] != raw[_spans(b, size)]
    return np.add.reduceat(differ.astype(np.int64), np.cumsum(size) - size) == 0


def _sort_suffixes(length: int):
    """One bucket: compare texts, sort the suffixes of those that share a gram; answer which windows an earlier document has."""

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        got = [unpack(b) for b in pdf["blob"]]
        place = np.concatenate([np.cumsum(g[0].astype(np.int64)) for g in got])
        span, ids = np.concatenate([g[1] for g in got]), (np.concatenate([g[2] for g in got]) ^ np.uint64(1 << 63)).view(np.int64)
        text = np.concatenate([g[3] for g in got]).astype(np.uint8)
        note = np.repeat(np.arange(len(got)), [len(g[0]) for g in got])
        del got
        windows = (span & np.uint64(SORTED - 1)).astype(np.int64) + 1
        size = windows + length - 1
        start = np.cumsum(size) - size
        rep = _same_texts(text, start, size, ids)
        every = (np.uint64(1) << windows.astype(np.uint64)) - np.uint64(1)
        mask = np.where(ids > ids[rep], every, np.uint64(0))
        some = np.flatnonzero((rep == np.arange(len(rep))) & (span >= SORTED))
        if len(some):
            text, size, windows, ids = text[_spans(start[some], size[some])], size[some], windows[some], ids[some]
            start = np.cumsum(size) - size
            block = diffcover.Block(text, size)
            order = block.sort(_spans(start, windows))
            unit = np.searchsorted(start, order, side="right") - 1
            group = block.runs(order, length)
            mine = ids[unit]
            least = np.minimum.reduceat(mine, np.searchsorted(group, np.arange(group[-1] + 1)))
            seen = mine > least[group]
            mask[some] = np.bincount(unit[seen], np.exp2((order - start[unit])[seen]), len(size)).astype(np.uint64)
            del block, order, unit, group, mine, least
        rows = []
        on = np.flatnonzero(mask)
        for x, y in _runs(note[on]):
            at = on[x:y]
            rows.append((int(pdf["chunk"].iloc[note[at[0]]]), pack((np.diff(place[at], prepend=0), 4), (mask[at], 5))))
        del text, rep, mask
        trim()
        return pd.DataFrame(rows, columns=["chunk", "blob"])

    return work


def _finish(length: int):
    def work(left, right):
        rows = []
        for ids, sizes, body in zip(left["ids"], left["sizes"], left["body"]):
            ids, sizes, body = unblock(ids, sizes, body)
            raw = np.frombuffer(body, np.uint8)
            u = Units(sizes, body, length)
            order, group, first, owner, doc = u.classes(_same(ids))
            step = np.zeros(len(body) + 1, np.int32)
            if len(order):
                bits = np.zeros(len(first), np.uint64)
                listed = [unpack(b) for b in right["blob"]]
                if listed:
                    by = np.argsort(u.s1[first])
                    at = np.concatenate([np.cumsum(g[0].astype(np.int64)) for g in listed])
                    bits[by[np.searchsorted(u.s1[first][by], at)]] = np.concatenate([g[1] for g in listed])
                later = doc > owner[group]
                check = np.flatnonzero((later | (bits[group] > 0)) & (order != first[group]))
                a, b = order[check], first[group[check]]
                size = u.s2[a] - u.s1[a] + length
                equal = size == u.s2[b] - u.s1[b] + length
                equal[equal] = _equal(raw, u.s1[a[equal]], u.s1[b[equal]], size[equal])
                odd = np.zeros(len(order), bool)
                odd[check[~equal]] = True  # same fingerprint, other bytes: nothing goes
                whole = order[later & ~odd]
                np.add.at(step, u.s1[whole], 1)
                np.add.at(step, u.s2[whole] + length, -1)
                own = np.flatnonzero((bits[group] > 0) & ~later & ~odd)  # a document may have a class twice
                every = (np.uint64(1) << (u.s2 - u.s1 + 1)[order[own]].astype(np.uint64)) - np.uint64(1) == bits[group[own]]
                np.add.at(step, u.s1[order[own[every]]], 1)
                np.add.at(step, u.s2[order[own[every]]] + length, -1)
                own = own[~every]
                s1, bits = u.s1[order[own]], bits[group[own]]
                for o in range(MOST_WINDOWS):
                    p = s1[(bits >> np.uint64(o) & np.uint64(1)).astype(bool)] + o
                    np.add.at(step, p, 1)
                    np.add.at(step, p + length, -1)
            covered, at = np.cumsum(step[:-1]) > 0, 0
            for doc_id, size in zip(ids.tolist(), np.maximum(sizes, 0).tolist()):
                c = covered[at : at + size]
                spans = int(np.count_nonzero(c[1:] & ~c[:-1]) + (size > 0 and c[0]))
                kept = raw[at : at + size][~c] if spans else raw[at : at + size]
                rows.append((doc_id, size, int(c.sum()), spans, hashlib.sha256(kept.tobytes()).hexdigest(), kept.tobytes()))
                at += size
            del u, step, covered
        trim()
        return pd.DataFrame(rows, columns=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    return work


def remove_repeats(docs: DataFrame, length: int = 50, with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept, the bytes left, if with_text) for every row.

    A byte goes if it lies in a string of `length` bytes that also starts in a row with a smaller doc_id, judged on
    the input. Null is an empty text; matches never cross documents; rows of one doc_id don't count against each
    other; a null doc_id counts as the smallest; an empty table gives no rows.
    """
    spark = ship(docs.sparkSession)
    total = int(docs.agg(F.coalesce(F.sum(F.octet_length(F.col("text").cast("string"))), F.lit(0)).alias("b")).first()["b"])
    blocks = chunked(docs, max(2_000_000, int(6 * total**0.5)))  # fewer, larger blocks where there are very many buckets
    free_shuffles(spark)
    n = max(SPLIT * parts(spark), total // BUCKET_BYTES + 1)
    notes = blocks.mapInPandas(_ask(length, n), NOTE)
    asked = stash(notes.groupBy("bucket").applyInPandas(_settle, ASKED), "asked")
    free_shuffles(spark)
    notes = blocks.groupBy("chunk").cogroup(asked.groupBy("chunk")).applyInPandas(_texts(length), NOTE)
    repeats = stash(notes.groupBy("bucket").applyInPandas(_sort_suffixes(length), ANSWER), "repeats")
    forget(asked)
    free_shuffles(spark)
    done = _finish(length)
    drop = (lambda l, r: done(l, r)) if with_text else (lambda l, r: done(l, r).drop(columns="kept"))  # noqa: E741
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_text
    out = blocks.groupBy("chunk").cogroup(repeats.groupBy("chunk")).applyInPandas(drop, schema)
    return out.withColumn("doc_id", F.when(F.col("doc_id") > -(1 << 63), F.col("doc_id")))


def remove_repeats_sql(length: int = 50, piece: int = 2000) -> str:
    """DuckDB: the same by listing every window with its least doc_id (small tables only). Bytes are pairs of hex digits."""
    return f"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
q AS (SELECT doc_id, n, a, substr(h, 2 * a + 1, 2 * ({piece} + {length - 1})) AS h FROM (SELECT doc_id, n, h, unnest(range(0, n, {piece})) AS a FROM d WHERE n >= {length})),
w AS (SELECT doc_id, a + o AS i, substr(h, 2 * o + 1, {2 * length}) AS s FROM (SELECT doc_id, a, h, unnest(range(0, least({piece}, n - a - {length - 1}))) AS o FROM q WHERE n - a >= {length})),
f AS (SELECT s, min(doc_id) AS m FROM w GROUP BY s HAVING min(doc_id) < max(doc_id)),
r AS (SELECT DISTINCT doc_id, i FROM w JOIN f USING (s) WHERE doc_id > m),
g AS (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS k FROM (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + {length} THEN 0 ELSE 1 END AS new FROM r)),
s AS (SELECT doc_id, k, min(i) AS x, max(i) + {length} AS y FROM g GROUP BY doc_id, k),
b AS (SELECT doc_id, x, y, coalesce(lag(y) OVER (PARTITION BY doc_id ORDER BY x), 0) AS z FROM s),
c AS (SELECT doc_id, count(*) AS spans, sum(y - x) AS removed, max(y) AS last, string_agg(substr(h, 2 * z + 1, 2 * (x - z)), '' ORDER BY x) AS kept FROM b JOIN d USING (doc_id) GROUP BY doc_id)
SELECT doc_id, n::BIGINT AS n_bytes, coalesce(removed, 0)::BIGINT AS n_removed, coalesce(spans, 0)::BIGINT AS n_spans,
  sha256(unhex(CASE WHEN c.doc_id IS NULL THEN h ELSE kept || substr(h, 2 * last + 1) END)) AS kept_sha256 FROM d LEFT JOIN c USING (doc_id)"""
