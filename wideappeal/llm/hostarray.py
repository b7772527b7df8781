"""Suffix array of the token streams of several pages: what of each page other pages repeat."""

from __future__ import annotations

import numpy as np


class PageArray:
    """Pages one after the other as token numbers; every page ends with a mark of its own, so no repeat crosses pages.

    order: positions in suffix order, by doubling of ranks; lcp: tokens that neighbours in that order have in common.
    """

    def __init__(self, tokens: list[np.ndarray], pages: np.ndarray):
        n = [len(t) + 1 for t in tokens]
        self.page = np.repeat(pages, n)
        self.ends = np.cumsum(n)
        marks = int(max((t.max(initial=-1) for t in tokens), default=-1)) + 1
        text = np.concatenate([np.append(t, marks + i) for i, t in enumerate(tokens)]) if tokens else np.empty(0, np.int64)
        self.size = len(text)
        _, rank = np.unique(text, return_inverse=True)
        self.ranks = [rank.astype(np.int32)]
        width = 1
        while self.size and rank.max() < self.size - 1:
            following = np.zeros(self.size, np.int64)
            following[: max(0, self.size - width)] = rank[width:] + 1
            _, rank = np.unique(rank.astype(np.int64) * (self.size + 1) + following, return_inverse=True)
            self.ranks.append(rank.astype(np.int32))
            width *= 2
        self.order = np.empty(self.size, np.int64)
        self.order[rank] = np.arange(self.size)
        self.lcp = self._common(self.order[:-1], self.order[1:])

    def _common(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        n = np.zeros(len(i), np.int64)
        for k in range(len(self.ranks) - 1, -1, -1):
            a, b = i + n, j + n
            inside = (a < self.size) & (b < self.size)
            r = self.ranks[k]
            same = inside & (r[np.minimum(a, self.size - 1)] == r[np.minimum(b, self.size - 1)])
            n += same.astype(np.int64) << k
        return n

    def longest(self) -> np.ndarray:
        """For every position the most tokens that another page repeats from there."""
        out = np.zeros(self.size, np.int64)
        if self.size > 1:
            page = self.page[self.order]
            group = np.concatenate([[0], np.cumsum(page[1:] != page[:-1])])  # neighbours of one page say nothing: least lcp on the way out
            out[self.order] = np.maximum(_least_on_the_way(np.append(self.lcp, 0)[::-1], group[::-1])[::-1], _least_on_the_way(np.append(0, self.lcp), group))
        return out

    def sharing(self, depth: int) -> np.ndarray:
        """For every position on how many pages its first `depth` tokens stand."""
        out = np.ones(self.size, np.int64)
        if self.size:
            run = np.concatenate([[0], np.cumsum(self.lcp < depth)])
            _, page = np.unique(self.page[self.order], return_inverse=True)
            pairs = np.unique(run * (page.max() + 1) + page)
            out[self.order] = np.bincount(pairs // (page.max() + 1), minlength=run[-1] + 1)[run]
        return out


def _least_on_the_way(lcp: np.ndarray, group: np.ndarray) -> np.ndarray:
    """Running minimum of lcp, anew in every group of consecutive rows."""
    visit = np.concatenate([[0], np.cumsum(group[1:] != group[:-1])])
    far = (lcp.max(initial=0) + 1) * visit
    return np.minimum.accumulate(lcp - far) + far


def covered(starts: np.ndarray, lengths: np.ndarray, size: int) -> np.ndarray:
    """Positions inside any run [start, start + length)."""
    step = np.zeros(size + 1, np.int64)
    np.add.at(step, starts, 1)
    np.add.at(step, np.minimum(starts + lengths, size), -1)
    return np.cumsum(step[:-1]) > 0
