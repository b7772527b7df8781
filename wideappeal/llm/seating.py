"""Chinese-restaurant seating of Pitman-Yor restaurants, sampled by Gibbs on table counts.

The state of a dish with c customers is its number of tables t. One move seats all its customers anew: t is drawn from its
exact conditional given all other dishes, whose odds of t + 1 against t hold a ratio of generalised Stirling numbers
S(c, t + 1) / S(c, t): the number of ways to seat c customers at t tables, with weight (size - d) for joining. Dishes are
independent but for the totals of their restaurant, so dishes of many restaurants move at once; those of one restaurant
take turns, and totals are brought up to date after every turn.
"""

from __future__ import annotations

import numpy as np

#: Customers up to which ratios come from the exact recursion; beyond, from the saddle point (off by a few percent at most,
#: but where nearly every customer sits alone).
EXACT = 256
#: Turns of a restaurant in one pass: its dishes are dealt over them, and each dish has one. Those of one turn see the same totals.
TURNS = 8
#: Odds looked at in one step of a draw; log of the share of a draw that a double's random number cannot tell from none.
WIDE, NONE = 1 << 14, -42.0


class Ratios:
    """S(c, t + 1) / S(c, t) for one discount, 0 < d < 1."""

    def __init__(self, d: float):
        self.d = d
        log = np.full((EXACT + 1, EXACT + 2), -np.inf)
        log[0, 0] = 0.0
        t = np.arange(EXACT + 2)
        for c in range(EXACT):
            stay = np.where(c - d * t > 0, np.log(np.maximum(c - d * t, 1e-300)), -np.inf)
            new = np.concatenate([[-np.inf], log[c, :-1]])
            log[c + 1] = np.logaddexp(new, log[c] + stay)
        with np.errstate(invalid="ignore"):
            self.table = np.exp(np.where(np.isfinite(log[:, :-1]), log[:, 1:] - log[:, :-1], -np.inf))
        # saddle point of [x^c] f^t with f = 1 - (1 - x)^d, half way between t and t + 1: x f'/f = c / (t + 1/2)
        y = np.concatenate([1 - np.geomspace(1e-9, 0.5, 400), np.geomspace(0.5, 1e-30, 1600)[1:]])
        f = -np.expm1(d * np.log(y))
        self.slope, self.f = np.log((1 - y) * d * y ** (d - 1) / f), f

    def __call__(self, c: np.ndarray, t: np.ndarray) -> np.ndarray:
        out = self.table[np.minimum(c, EXACT), np.minimum(t, EXACT)]
        big = np.flatnonzero(c > EXACT)
        if len(big):
            cb, tb = c[big].astype(np.float64), t[big].astype(np.float64)
            f = np.interp(np.log(cb / (tb + 0.5)), self.slope, self.f)
            out[big] = np.where((tb > 0) & (tb < cb), f / (self.d * np.maximum(tb, 1)), 0.0)
        return out


def likely(c: np.ndarray, a: np.ndarray, d: float) -> np.ndarray:
    """Tables that c customers are likely to open where a new one has weight a: where Gibbs passes start."""
    t = np.minimum(c, 1).astype(np.float64)
    j, most = 1.0, float(c.max(initial=1))
    while j < most:
        step = max(1.0, j * 0.25)
        more = np.clip(c - j, 0, step)
        t += more * a / (a + np.maximum(j + step / 2 - d * t, 1e-9))
        j += step
    return np.clip(np.rint(t), np.minimum(c, 1), c).astype(np.int64)


def gibbs(c: np.ndarray, t: np.ndarray, p: np.ndarray, room: np.ndarray, n_rooms: int, theta: float, ratios: Ratios, rng, others: np.ndarray | float = 0.0) -> np.ndarray:
    """Tables after one pass, in which every dish is drawn once, with all its customers.

    c, t: customers and tables of the dishes, p: probability of the dish in the parent, room: restaurant of each dish,
    others: tables of each restaurant that are held elsewhere.
    """
    t = t.copy()
    live = np.flatnonzero(c > 1)
    if not len(live):
        return t
    live = live[np.argsort(room[live], kind="stable")]
    rooms = room[live]
    starts = np.flatnonzero(np.diff(rooms, prepend=-1))
    place = np.arange(len(live)) - np.repeat(starts, np.diff(np.append(starts, len(live))))
    total = np.bincount(room, t, n_rooms) + others
    for turn in range(TURNS):
        mine = live[place % TURNS == turn]
        if not len(mine):
            break
        now = t[mine]
        new = draw(c[mine], now, p[mine], total[room[mine]] - now, theta, ratios, rng)
        total += np.bincount(room[mine], new - now, n_rooms)
        t[mine] = new
    return t


def draw(c: np.ndarray, t: np.ndarray, p: np.ndarray, other: np.ndarray, theta: float, ratios: Ratios, rng) -> np.ndarray:
    """Tables of dishes of at least two customers, drawn from the whole conditional where their restaurants have `other` more.

    Weights are summed up outwards from t, first upwards, then downwards; each further count is taken with its share of
    the sum so far, so the last one taken is a fair draw. A side ends at its last count, or where what is left of it is
    below what a random number resolves: weights rise to one peak and fall, from wherever the sum starts.
    """
    out, whole, logp = t.copy(), np.zeros(len(t)), np.log(p)
    for up in (True, False):
        live = np.flatnonzero(t < c if up else t > 1)
        edge, last = t[live], np.zeros(len(live))  # the outermost count summed up, and the log of its weight
        while len(live):
            k = max(1, min(WIDE // len(live), 512))
            low = (edge[:, None] + np.arange(k) if up else edge[:, None] - 1 - np.arange(k))
            valid = low < c[live][:, None] if up else low >= 1
            at, cs = np.where(valid, low, 1), np.broadcast_to(c[live][:, None], low.shape)
            odds = ratios(cs.ravel(), at.ravel()).reshape(low.shape) * (theta + ratios.d * (other[live][:, None] + at))
            with np.errstate(divide="ignore"):
                step = np.log(odds) + logp[live][:, None]
            log = np.where(valid, step if up else -step, -np.inf)
            log = last[:, None] + np.cumsum(log, 1)
            old = whole[live]
            top = np.maximum(old, log.max(1))
            before, w = np.exp(old - top), np.cumsum(np.exp(log - top[:, None]), 1)
            x = rng.random(len(live)) * (before + w[:, -1]) - before
            hit = np.flatnonzero(x >= 0)
            far = np.minimum((w[hit] <= x[hit][:, None]).sum(1), k - 1)
            out[live[hit]] = edge[hit] + far + 1 if up else edge[hit] - far - 1
            whole[live] = top + np.log(before + w[:, -1])
            edge, last = edge + k if up else edge - k, log[:, -1]
            stay = (last - whole[live] > NONE) & (edge < c[live] if up else edge > 1)
            live, edge, last = live[stay], edge[stay], last[stay]
    return out


def predictive(c, t, p, customers, tables, theta: float, d: float) -> np.ndarray:
    """Probability of dishes with c customers at t tables in a restaurant with these totals, p in the parent."""
    return (np.maximum(c - d * t, 0) + (theta + d * tables) * p) / (theta + customers)
