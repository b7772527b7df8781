"""Suffix sorting of a block of strings with a difference cover.

The positions of a block whose number modulo V lies in the cover are the sample; their ranks are computed first. Then
suffixes are sorted by their first V bytes, and long ties are settled without reading on: for any two positions there
is a shift below V that brings both onto sample positions, whose ranks decide. All steps are array operations over one
block, so memory is a fixed multiple of the block.
"""

from __future__ import annotations

import numpy as np

V = 32
#: A set whose pairwise differences give every residue modulo 32.
COVER = (0, 1, 2, 3, 7, 11, 19)


def shifts(cover=COVER, v: int = V) -> np.ndarray:
    """[i mod v, j mod v] -> the least shift that brings both onto the cover."""
    on = np.zeros(v, bool)
    on[list(cover)] = True
    r = np.arange(v)
    out = np.full((v, v), -1)
    for d in range(v - 1, -1, -1):
        hit = on[(r + d) % v]
        out[np.ix_(hit, hit)] = d
    if (out < 0).any():
        raise ValueError("not a difference cover")
    return out


_SHIFT = shifts()


class Block:
    """Strings one after the other: text (bytes as numbers) and the length of each string. A suffix ends with its string."""

    def __init__(self, text: np.ndarray, lengths: np.ndarray):
        n = len(text)
        self.n, ends = n, np.cumsum(lengths)
        self.end = np.repeat(ends, lengths)
        w = text.astype(np.uint64)
        for k in (1, 2, 4):  # eight bytes from every position, first byte highest
            tail = np.zeros_like(w)
            tail[:-k] = w[k:] if k < n else 0
            w = w << np.uint64(8 * k) | tail
        left = np.minimum(self.end - np.arange(n), 8).astype(np.uint64)
        self.word = np.where(left > 0, w >> (np.uint64(64) - np.uint64(8) * left) << (np.uint64(64) - np.uint64(8) * left), np.uint64(0))
        self.rank = self._sample()

    def at(self, i: np.ndarray, k: int) -> np.ndarray:
        """Word k bytes further on, 0 beyond the string."""
        j = i + k
        inside = j < self.end[i]
        return np.where(inside, self.word[np.minimum(j, self.n - 1)], np.uint64(0))

    def keys(self, i: np.ndarray) -> list[np.ndarray]:
        """First V bytes as sort keys, most significant first; then the bytes left, so an end is less than a zero byte."""
        return [self.at(i, k) for k in range(0, V, 8)] + [np.minimum(self.end[i] - i, V).astype(np.uint64)]

    def _sample(self) -> np.ndarray:
        """Rank (from 1; equal suffixes share one) of every sample suffix, by doubling from the first V bytes."""
        rank = np.zeros(self.n + 1, np.int64)
        on = np.zeros(V, bool)
        on[list(COVER)] = True
        i = np.flatnonzero(on[np.arange(self.n) % V])
        if not len(i):
            return rank
        rank[i] = _classes(self.keys(i))
        far, longest = V, int((self.end[i] - i).max())
        while far < longest:
            j = i + far  # V divides far: again a sample position
            nxt = np.where(j < self.end[i], rank[np.minimum(j, self.n)], 0)
            rank[i] = _classes([rank[i], nxt])
            far *= 2
        return rank

    def compare(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Sign of the order of suffixes i and j that agree on V bytes (both at least that long)."""
        d = _SHIFT[i % V, j % V]
        a = np.where(i + d < self.end[i], self.rank[np.minimum(i + d, self.n)], 0)
        b = np.where(j + d < self.end[j], self.rank[np.minimum(j + d, self.n)], 0)
        return np.sign(a - b)

    def sort(self, i: np.ndarray) -> np.ndarray:
        """Positions i in suffix order."""
        if not len(i):
            return i
        keys = self.keys(i)
        order = np.lexsort(keys[::-1])
        i = i[order]
        new = np.ones(len(i), bool)
        for k in keys:
            k = k[order]
            new[1:] &= k[1:] == k[:-1]
        new = ~new
        new[0] = True
        run = np.cumsum(new) - 1
        long = (self.end[i] - i >= V) & (np.bincount(run)[run] > 1)
        work = np.flatnonzero(long)
        if len(work):  # runs of suffixes that agree on V bytes: quicksort of all runs at once around one pivot each
            i[work] = self._settle(i[work], run[work])
        return i

    def _settle(self, i: np.ndarray, run: np.ndarray) -> np.ndarray:
        done = np.zeros(len(i), bool)
        key = run.astype(np.int64)
        while not done.all():
            head = np.ones(len(i), bool)
            head[1:] = key[1:] != key[:-1]
            start = np.flatnonzero(head)
            size = np.diff(np.append(start, len(i)))
            middle = (start + size // 2)[np.cumsum(head) - 1]
            side = np.where(done, 0, self.compare(i, i[middle]))
            order = np.lexsort((side, key))
            i, side, key, done = i[order], side[order], key[order], done[order]
            fresh = np.ones(len(i), bool)
            fresh[1:] = (key[1:] != key[:-1]) | (side[1:] != side[:-1])
            done |= side == 0  # equal to the pivot: in place
            key = np.cumsum(fresh) - 1
            alone = np.bincount(key)[key] == 1
            done |= alone
        return i

    def runs(self, order: np.ndarray, length: int) -> np.ndarray:
        """Number of the class of each suffix in suffix order: neighbours that agree on `length` bytes (all at least that long)."""
        new = np.zeros(len(order), bool)
        new[:1] = True
        for k in range(0, length, 8):
            w = self.at(order, k)
            if length - k < 8:
                w = w >> np.uint64(8 * (8 - (length - k)))
            new[1:] |= w[1:] != w[:-1]
        return np.cumsum(new) - 1


def _classes(keys: list[np.ndarray]) -> np.ndarray:
    """1, 2, ... in order of the keys (most significant first); equal keys share a number."""
    order = np.lexsort(keys[::-1])
    new = np.zeros(len(order), bool)
    for k in keys:
        k = k[order]
        new[1:] |= k[1:] != k[:-1]
    out = np.empty(len(order), np.int64)
    out[order] = np.cumsum(new) + 1
    return out


def suffix_array(text: bytes) -> np.ndarray:
    """Suffix array of one string."""
    a = np.frombuffer(text, np.uint8)
    return Block(a, np.array([len(a)])).sort(np.arange(len(a))) if len(a) else np.empty(0, np.int64)
