"""NumPy blocks for scoring many preferences against many products. Exact for scores below 2**53."""

from __future__ import annotations

import numpy as np

EXACT = 1 << 53
CELLS = 4_000_000  # scores held at once
#: Weights answered together at least, rows that are not worth thinning out, and weights gathered before they are dealt.
LEAF, FEW, GATHER = 64, 64, 65_536


def exact_or_raise(g_max: float, a_max: float, m: int) -> None:
    if g_max * a_max * m >= EXACT:
        raise ValueError("scores would not be exact; scale attributes or weights down")


def blocks(n_prefs: int, n_products: int):
    step = max(1, CELLS // max(1, n_products))
    for i in range(0, n_prefs, step):
        yield slice(i, min(n_prefs, i + step))


def top(g: np.ndarray, a: np.ndarray, k: int, ties: str):
    """(row, column, score, rank) of the best k columns of each row of g @ a.T; columns stand in order of product id.

    strict: exactly min(k, n), equal scores by smaller id. inclusive: all with at least the k-th best score.
    """
    s = g @ a.T
    n = s.shape[1]
    k = min(k, n)
    if ties == "inclusive":
        kth = np.partition(s, n - k, axis=1)[:, n - k]
        row, col = np.nonzero(s >= kth[:, None])
        score = s[row, col]
        order = np.lexsort((col, -score, row))
        row, col, score = row[order], col[order], score[order]
        new = np.ones(len(row), bool)
        new[1:] = (row[1:] != row[:-1]) | (score[1:] != score[:-1])
        first = np.searchsorted(row, row)
        at = np.arange(len(row))
        rank = np.maximum.accumulate(np.where(new, at, 0)) - first + 1
        return row, col, score, rank
    if s.max(initial=0) * n < EXACT:  # score and id in one exact key
        key = s * n + np.arange(n - 1, -1, -1)
        col = np.argpartition(key, n - k, axis=1)[:, n - k :]
        order = np.argsort(-np.take_along_axis(key, col, 1), axis=1)
        col = np.take_along_axis(col, order, 1)
    else:
        col = np.argsort(-s, axis=1, kind="stable")[:, :k]
    row = np.repeat(np.arange(len(s)), k)
    return row, col.ravel(), np.take_along_axis(s, col, 1).ravel(), np.tile(np.arange(1, k + 1), len(s))


def open_to(a: np.ndarray, c: np.ndarray, r: np.ndarray, k: int) -> np.ndarray:
    """Rows of a that may be among the k best (ties included) for weights within r of c: they sum to 1, the last is left out.

    Scores are compared less that of the best row at c, so rows like it have narrow ranges. A hair is left for rounding.
    """
    if len(a) <= k:
        return np.arange(len(a))
    d = a[:, :-1] - a[:, -1:]
    s = a[:, -1] + d @ c
    wide = np.abs(d - d[s.argmax()]) @ r
    kth = np.partition(s - wide, len(a) - k)[len(a) - k]
    return np.flatnonzero(s + wide >= kth - 1e-9 * (1 + np.abs(a).max()))


def near(lo: np.ndarray, hi: np.ndarray, a: np.ndarray, k: int, leaf: int = LEAF):
    """(rows of lo and hi, rows of a): boxes of weights near each other with all rows of a that may be among the k best of
    any weights in them. Boxes are halved, and rows of a thinned out, until few are left of either."""
    todo = [(np.arange(len(lo)), np.arange(len(a)))] if len(lo) and len(a) else []
    while todo:
        rows, cols = todo.pop()
        least, most = lo[rows].min(0), hi[rows].max(0)
        cols = cols[open_to(a[cols], (least + most) / 2, (most - least) / 2, k)]
        middle = lo[rows] + hi[rows]
        apart = middle.max(0) - middle.min(0)
        if len(rows) <= leaf or len(cols) <= max(FEW, 2 * k) or not apart.any():
            yield rows, cols
            continue
        half = len(rows) // 2
        order = np.argpartition(middle[:, int(apart.argmax())], half)
        todo += [(rows[order[:half]], cols), (rows[order[half:]], cols)]


def shares(g: np.ndarray) -> np.ndarray | None:
    """Weights that sum to 1, without the last; None if there are some of sum 0."""
    total = g.sum(1, keepdims=True)
    return (g / total)[:, :-1] if total.min(initial=1) > 0 else None


def gathered(batches, columns: list[str]):
    """(columns as one array for each) of batches put together to about GATHER rows: what is near meets in one call."""
    held, n = [], 0
    for b in batches:
        held.append(b[columns].to_numpy(np.int64))
        n += len(held[-1])
        if n >= GATHER:
            yield np.concatenate(held)
            held, n = [], 0
    if n:
        yield np.concatenate(held)


class Tops:
    """`top` for many blocks of weights: rows of `a` that are equal are scored once."""

    def __init__(self, a: np.ndarray, k: int, ties: str):
        self.a, self.k, self.ties = a, k, ties
        order = np.lexsort((np.arange(len(a)), *a.T))
        first = np.flatnonzero(np.append(True, (a[order[1:]] != a[order[:-1]]).any(1))) if len(a) else order
        self.once = ties == "strict" and len(first) < 0.7 * len(a)
        self.width = len(first) if self.once else len(a)
        if self.once:  # distinct rows in order of their smallest id; their copies behind each other
            sizes = np.diff(np.append(first, len(a)))
            by = np.argsort(order[first])
            self.n, self.rows = sizes[by], a[order[first[by]]]
            self.start = np.cumsum(self.n) - self.n
            self.copies = order[np.repeat(first[by] - self.start, self.n) + np.arange(len(a))]

    def parts(self, g: np.ndarray):
        """Answers of any number of weights in pieces. Weights near each other look at those rows only that they may want."""
        x = shares(g) if self.width > FEW and len(g) > LEAF else None
        for rows, cols in [(np.arange(len(g)), None)] if x is None else near(x, x, self.rows if self.once else self.a, self.k):
            for at in blocks(len(rows), self.width if cols is None else len(cols)):
                row, col, score, rank = self(g[rows[at]], cols)
                yield rows[at][row], col, score, rank

    def kth(self, g: np.ndarray) -> np.ndarray:
        """The k-th best score of each row of g; -1 if there are fewer."""
        out = np.full(len(g), -1.0)
        if len(self.a) >= self.k:
            for row, _, score, rank in self.parts(g):
                last = rank == self.k
                out[row[last]] = score[last]
        return out

    def __call__(self, g: np.ndarray, some: np.ndarray | None = None):
        """some: the only rows (distinct ones, if they are scored once) that can be in an answer, ascending."""
        if not self.once:
            row, col, score, rank = top(g, self.a if some is None else self.a[some], self.k, self.ties)
            return row, col if some is None else some[col], score, rank
        some = np.arange(self.width) if some is None else some
        k, kept = min(self.k, len(self.a)), min(self.k, len(some))
        row, col, score, _ = top(g, self.rows[some], kept, "strict")
        col = some[col]
        n = np.minimum(self.n[col], k)
        upto = np.cumsum(n.reshape(len(g), kept), 1)
        # the k-th copy stands in this one's score or a better one: equal scores mix their copies by id
        last = np.take_along_axis(score.reshape(len(g), kept), (upto < k).sum(1)[:, None].clip(max=kept - 1), 1)
        some = np.flatnonzero(score >= np.repeat(last[:, 0], kept))
        row, score, n, at = row[some], score[some], n[some], self.start[col[some]]
        before = np.cumsum(n) - n
        col = self.copies[np.repeat(at - before, n) + np.arange(n.sum())]
        row, score = np.repeat(row, n), np.repeat(score, n)
        order = np.lexsort((col, -score, row))
        row, col, score = row[order], col[order], score[order]
        rank = np.arange(len(row)) - np.searchsorted(row, row) + 1
        few = rank <= k
        return row[few], col[few], score[few], rank[few]


def reads(g: np.ndarray, kth: np.ndarray, low: np.ndarray, high: np.ndarray, wide: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows of g, blocks) whose corner scores at least kth: by row, the highest corner first. high: corners of `wide` corners of low."""
    rows, blocks, bounds = [], [], []
    hit = g @ high.T >= kth[:, None]
    for u in np.flatnonzero(hit.any(0)).tolist():
        mine = np.flatnonzero(hit[:, u])
        bound = g[mine] @ low[u * wide : (u + 1) * wide].T
        r, c = np.nonzero(bound >= kth[mine][:, None])
        rows.append(mine[r])
        blocks.append(c + u * wide)
        bounds.append(bound[r, c])
    rows, blocks, bounds = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (rows, blocks, bounds))
    order = np.lexsort((blocks, -bounds, rows))
    return rows[order], blocks[order]


class Buffer:
    """A least-recently-used buffer of `size` blocks over a part of a sequence of queries, what came before unknown.

    Whether the first `size` different blocks of the part are held depends on the parts before: they stay open (first).
    Of all other reads the part knows. A query reads a block once.
    """

    def __init__(self, size: int):
        self.size, self.step = size, 64
        self.held: dict[int, None] = {}  # the latest last
        self.first: list[tuple[int, int]] = []  # (query of the open ones, block) in order
        self.sure: list[int] = []  # known misses of the queries that have open ones
        self.reads = self.most_reads = self.missed = self.most_missed = 0
        self.seen: set[int] = set()

    def follow(self, rows: np.ndarray, blocks: np.ndarray, n: int) -> None:
        """Reads of n queries, by query, in order."""
        if not n:
            return
        ends = np.searchsorted(rows, np.arange(n + 1))
        self.reads, self.most_reads = self.reads + len(rows), max(self.most_reads, int(np.diff(ends).max()))
        at = 0
        while at < n:  # as many queries at once as read at most `size` different blocks: these are held until the last of them
            step = min(self.step, n - at)
            s = slice(ends[at], ends[at + step])
            once, first = np.unique(blocks[s], return_index=True)
            if len(once) > self.size and step > 1:
                self.step = max(1, step // 2)
                continue
            self._together(rows[s], blocks[s], once, np.sort(first))
            at, self.step = at + step, min(2 * self.step, 1 << 16)

    def _together(self, rows, blocks, once, first) -> None:
        missed: dict[int, int] = {}
        opened: dict[int, int] = {}
        for q, b in zip(rows[first].tolist(), blocks[first].tolist()):
            if b in self.held:
                del self.held[b]
            elif len(self.seen) < self.size and b not in self.seen:
                self.seen.add(b)
                if q not in opened:
                    opened[q] = len(self.sure)
                    self.sure.append(0)
                self.first.append((opened[q], b))
            else:
                missed[q] = missed.get(q, 0) + 1
            self.held[b] = None
            if len(self.held) > self.size:
                del self.held[next(iter(self.held))]
        if len(once) <= self.size:  # in order of their last reads
            last = len(blocks) - 1 - np.unique(blocks[::-1], return_index=True)[1]
            for b in blocks[np.sort(last)].tolist():
                del self.held[b]
                self.held[b] = None
        for q, x in missed.items():
            self.missed += x
            if q in opened:
                self.sure[opened[q]] += x
            else:
                self.most_missed = max(self.most_missed, x)


def buffered(parts, size: int) -> tuple[int, int]:
    """(misses in all, of the query with most) of parts in order, each (missed, most_missed, sure, open queries, open blocks, held)."""
    total, most, before = 0, 0, []
    for missed, most_missed, sure, queries, blocks, held in parts:
        total, most, seen, sure = total + missed, max(most, most_missed), set(), list(sure)
        place = {b: i for i, b in enumerate(before)}
        for q, b in zip(queries, blocks):
            if b not in place or len(seen.union(before[place[b] + 1 :])) >= size:
                total, sure[q] = total + 1, sure[q] + 1
            seen.add(b)
        most = max(most, *sure, 0)
        own = set(held)
        before = [*[b for b in before if b not in own], *held][-size:] if size else []
    return total, most


def best(score: np.ndarray, k: int) -> np.ndarray:
    """The k best places of one row of scores, equal ones by place."""
    n = len(score)
    if n <= k or score.max(initial=0) * n >= EXACT:
        return np.argsort(-score, kind="stable")[:k]
    return np.argpartition(score * n + np.arange(n - 1, -1, -1), n - k)[n - k :]


def skyband(pid: np.ndarray, a: np.ndarray, k: int, ties: str, positive: bool) -> np.ndarray:
    """Rows that fewer than k others surely outrank, whatever the weights (all > 0 if positive, else >= 0).

    Sure relations are transitive, so counting among survivors is enough, and a first pass on any part of the
    products never drops one of the k that remove another.
    """
    if positive and ties == "strict" and len(a):  # equal rows outrank each other by id and all others alike: one stands for all
        order = np.lexsort((pid, *a.T))
        first = np.flatnonzero(np.append(True, (a[order[1:]] != a[order[:-1]]).any(1)))
        if len(first) < 0.7 * len(a):
            sizes = np.diff(np.append(first, len(a)))
            group, rank = np.repeat(np.arange(len(first)), sizes), np.arange(len(a)) - np.repeat(first, sizes)
            held, above = _skyband(pid[order[first]], a[order[first]], k, ties, positive, np.minimum(sizes, k))
            room = np.zeros(len(first), np.int64)
            room[held] = k - above
            return order[rank < room[group]]
    return _skyband(pid, a, k, ties, positive, np.ones(len(a), np.int64))[0]


def _skyband(pid, a, k, ties, positive, copies):
    """(rows that fewer than k outrank, how many do) where row i stands for copies[i]."""
    order = np.lexsort((pid, -a.sum(1)))
    pid, x, copies = pid[order], a[order], copies[order]
    held, above = np.empty(len(x), np.int64), np.empty(len(x), np.int64)
    n_held = 0
    for i in range(0, len(x), 256):
        block, ids, own = x[i : i + 256], pid[i : i + 256], copies[i : i + 256]
        count, live, j = np.zeros(len(block), np.int64), np.arange(len(block)), 0
        while j < n_held and len(live):  # the strongest first: most rows fall to the first few hundred
            step = 256 if j < 1024 else 2048
            at = held[j : min(n_held, j + step)]
            count[live] += (_above(x[at], pid[at], block[live], ids[live], ties, positive) * copies[at][:, None]).sum(0)
            live, j = live[count[live] < k], j + step
        inner = _above(block[live], ids[live], block[live], ids[live], ties, positive) * own[live][:, None]
        alive = np.zeros(len(live), bool)
        for t in range(len(live)):  # a block's own members count once they survive
            count[live[t]] += int(inner[:t, t][alive[:t]].sum())
            alive[t] = count[live[t]] < k
        new = live[alive] + i
        held[n_held : n_held + len(new)], above[n_held : n_held + len(new)] = new, count[live[alive]]
        n_held += len(new)
    return order[held[:n_held]], above[:n_held]


def _above(p, p_id, q, q_id, ties, positive):
    """Whether row p surely outranks row q: no attribute less, and one more (or, all more where weights may be 0)."""
    ge = np.ones((len(p), len(q)), bool)
    for i in range(p.shape[1]):
        ge &= p[:, i, None] >= q[None, :, i]
    if positive:  # with no attribute less, one is more if the sum is
        more = p.sum(1)[:, None] > q.sum(1)[None, :]
    else:
        more = ge.copy()
        for i in range(p.shape[1]):
            more &= p[:, i, None] > q[None, :, i]
    if ties == "strict":
        more |= p_id[:, None] < q_id[None, :]
    return ge & more


def unit(v: np.ndarray) -> np.ndarray:
    n = np.linalg.norm(v, axis=-1, keepdims=True)
    return v / np.where(n == 0, 1, n)


def farthest(u: np.ndarray, ids: np.ndarray) -> tuple[int, int, float]:
    """Rows (i, j) of the largest cosine distance of unit vectors; ties by smaller id, then by the other's."""
    best, at = -1.0, (0, 0)
    for s in range(0, len(u), 1024):
        d = np.round(1 - u[s : s + 1024] @ u.T, 9)
        top_d = d.max()
        if top_d < best:
            continue
        i, j = np.nonzero(d == top_d)
        i = i + s
        lo, hi = np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j])
        off = i != j
        if not off.any():
            continue
        i, j, lo, hi = i[off], j[off], lo[off], hi[off]
        pick = np.lexsort((hi, lo))[0]
        cand = (i[pick], j[pick]) if ids[i[pick]] == lo[pick] else (j[pick], i[pick])
        if top_d > best or (ids[cand[0]], ids[cand[1]]) < (ids[at[0]], ids[at[1]]):
            best, at = float(top_d), cand
    return int(at[0]), int(at[1]), best


def greedy(u: np.ndarray, ids: np.ndarray, r: int, seeds: tuple[int, int] | None = None) -> list[tuple[int, float]]:
    """Rows picked and their gains by the farthest-sum rule on unit vectors; seeds are rows, else the farthest pair."""
    n = len(u)
    if n == 0:
        return []
    if n == 1:
        return [(0, 0.0)]
    i, j = seeds if seeds is not None else farthest(u, ids)[:2]
    if ids[j] < ids[i]:
        i, j = j, i
    out = [(i, 0.0), (j, float(1 - u[i] @ u[j]))]
    gone = np.zeros(n, bool)
    gone[[i, j]] = True
    total = u[i] + u[j]
    while len(out) < min(r, n):
        gain = len(out) - u @ total
        key = np.where(gone, -np.inf, np.round(gain, 9))
        best = np.flatnonzero(key == key.max())
        q = int(best[np.argmin(ids[best])])
        out.append((q, float(gain[q])))
        gone[q] = True
        total = total + u[q]
    return out[:r]


class Pairs:
    """Unit vectors by ascending id with all their rounded distances, kept up to date for the few that change."""

    def __init__(self, m: int):
        self.ids, self.u, self.d = np.empty(0, np.int64), np.empty((0, m)), np.empty((0, 0))

    def update(self, changed: dict[int, list[float]]) -> None:
        """Vectors (of any length) for some ids, old or new."""
        some = np.array(sorted(changed), np.int64)
        if not len(some):
            return
        new = np.setdiff1d(some, self.ids, assume_unique=True)
        if len(new):
            at = np.searchsorted(self.ids, new)
            self.ids, self.u = np.insert(self.ids, at, new), np.insert(self.u, at, 0.0, axis=0)
            self.d = np.insert(np.insert(self.d, at, 0.0, axis=0), at, 0.0, axis=1)
        at = np.searchsorted(self.ids, some)
        self.u[at] = unit(np.array([changed[i] for i in some.tolist()], np.float64))
        rows = np.round(1 - self.u[at] @ self.u.T, 9)
        rows[np.arange(len(at)), at] = -1.0
        self.d[at], self.d[:, at] = rows, rows.T

    def farthest(self) -> tuple[int, int] | None:
        """Rows of the largest distance, ties by smaller id, then by the other's."""
        if len(self.ids) < 2:
            return None
        return divmod(int(self.d.argmax()), len(self.ids))
