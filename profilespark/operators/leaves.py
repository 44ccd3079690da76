"""Best matches of short windows by angle: unit rows fall into leaves of near ones, and leaves that lie too far from a window to hold a better match are left out.

Nothing is approximate: a leaf is left out by the triangle inequality of angles alone, and what single precision leaves open is decided in double.
"""

from __future__ import annotations

import math

import numpy as np

from profilespark.functions.correlation import DIGITS

#: Rows of a leaf of the archive, and of a block of queries.
LEAF, QUERIES = 128, 512
#: Windows of either side that are held in leaves at once.
SLAB = 1 << 20
#: Leaves that meet a block of queries in one product.
TOGETHER = 8


class Leaves:
    """Unit rows in leaves of equal size, by halving along the direction in which they spread most; the first rows fill up what is missing.

    Each leaf has a direction and the cosine of the widest angle to it."""

    def __init__(self, rows: np.ndarray, size: int):
        n, m = rows.shape
        depth = max(0, math.ceil(math.log2(max(n, 1) / size)))
        total = math.ceil(n / (1 << depth)) << depth
        self.order = np.arange(total) % n
        x = rows[self.order]
        for level in range(depth):
            y = x.reshape(1 << level, -1, m)
            some = y[:, :: max(1, y.shape[1] // 512)]
            some = some - some.mean(axis=1, keepdims=True)
            spread = np.matmul(some.transpose(0, 2, 1), some)
            v = spread[np.arange(len(y)), spread.diagonal(axis1=1, axis2=2).argmax(axis=1)]
            for _ in range(4):
                v = np.matmul(spread, (v / (np.linalg.norm(v, axis=1, keepdims=True) + 1e-30))[:, :, None])[:, :, 0]
            along = np.matmul(y, v[:, :, None])[:, :, 0]
            part = np.argpartition(along, y.shape[1] // 2, axis=1) + (np.arange(len(y)) * y.shape[1])[:, None]
            x, self.order = x[part.ravel()], self.order[part.ravel()]
        self.rows, self.order = x.reshape(1 << depth, -1, m), self.order.reshape(1 << depth, -1)
        middle = self.rows.mean(axis=1)
        self.middle = middle / (np.linalg.norm(middle, axis=1, keepdims=True) + 1e-30)
        cos = np.matmul(self.rows, self.middle[:, :, None])[:, :, 0].min(axis=1).astype(float) - 1e-5
        # (middle, -cos, sin) times (row, t, sqrt(1 - t t)) tells whether the angle to the middle exceeds both others together.
        self.bound = np.concatenate([self.middle, -cos[:, None], np.sqrt(np.maximum(1 - cos * cos, 0))[:, None]], axis=1).astype(np.float32)
        self.bound[cos <= 0] = [0.0] * (m + 1) + [1.0]


def reachable(rows: np.ndarray, least: np.ndarray, bound: np.ndarray) -> np.ndarray:
    """Whether a leaf (column) can hold a product of ``least`` or more with a row."""
    t = np.clip(least, 0.0, 1.0)[:, None]
    own = np.concatenate([rows, t, np.sqrt(1 - t * t)], axis=1).astype(np.float32)
    own[least <= 0] = [0.0] * (rows.shape[1] + 1) + [1.0]
    return own @ bound.T >= -1e-5


def firsts(w: np.ndarray, most: int) -> np.ndarray:
    """The first ``most`` places of each direction among windows that are not flat, in order.

    Windows that are one another's shifted multiples have the same correlations, so that later ones than these never are a first best."""
    if len(w) and (w == np.floor(w)).all() and np.abs(w).max() * w.shape[1] < 2.0**52:
        w = (w * w.shape[1] - w.sum(axis=1, keepdims=True)).astype(np.int64)
        w = w // np.maximum(np.gcd.reduce(w, axis=1), 1)[:, None]
        moving = np.flatnonzero((w != 0).any(axis=1))
    else:
        moving = np.flatnonzero((w != w[:, :1]).any(axis=1))
    w = np.ascontiguousarray(w[moving] + 0)
    key = w.view(np.dtype((np.void, w.dtype.itemsize * w.shape[1])))[:, 0]
    _, group = np.unique(key, return_inverse=True)
    by = np.argsort(group, kind="stable")
    first = np.flatnonzero(np.diff(group[by], prepend=-1))
    turn = np.arange(len(by)) - np.repeat(first, np.diff(first, append=len(by)))
    return moving[np.sort(by[turn < most])]


def search(q, r, qc: np.ndarray, rc: np.ndarray, excl: int | None, best: np.ndarray, where: np.ndarray) -> np.ndarray:
    """Fill ``best`` and ``where`` as profile.best_matches asks for (not causal); returns the places of ``q`` that are left to do: windows without a match of
    positive correlation, for which the flat windows of ``r``, of correlation 0 with all, would count."""
    m, half = q.m, 0.5 * 10.0**-DIGITS
    error = (m + 4) * 2.0**-24
    near = excl or 0
    if excl is not None:
        # Matches to leave out are neighbours in the order of ``r``.
        low = min(q.start.min(), r.start.min())
        span = int(max(q.start.max(), r.start.max()) - low) + 2 * near + 2
        at, key = rc * span + (r.start - low) + near, qc * span + (q.start - low)
        begin, end = np.searchsorted(at, key), np.searchsorted(at, key + 2 * near, side="right")
        widest = int((end - begin).max())
    else:
        begin = end = np.zeros(len(q), np.int64)
    moving = [np.flatnonzero((q.rows(slice(a, a + SLAB)) != 0).any(axis=1)) + a for a in range(0, len(q), SLAB)]
    for qs in moving:
        if not len(qs):
            continue
        blocks = Leaves(q.rows(qs).astype(np.float32), QUERIES)
        for b in range(0, len(r), SLAB):
            places = firsts(r.view[r.at[b : b + SLAB]], 1 if excl is None else 2 * near + 2) + b
            if not len(places):
                continue
            leaves = Leaves(r.rows(places).astype(np.float32), LEAF)
            size = leaves.rows.shape[1]
            place = places[leaves.order]
            # Where each place stands in the leaves: once, and a second time if it fills up.
            stands = np.full((2, min(SLAB, len(r) - b)), -1)
            filled = leaves.order.ravel()
            by = np.argsort(filled, kind="stable")
            again = np.diff(filled[by], prepend=-1) == 0
            stands[0, places[filled[by[~again]]] - b], stands[1, places[filled[by[again]]] - b] = by[~again], by[again]
            slot = np.full(len(place), -1)
            for rows, own in zip(blocks.rows, qs[blocks.order]):
                open_ = (best[own] < 1.0) | (where[own] >= b)
                if not open_.any():
                    continue
                if not open_.all():
                    rows, own = rows[open_], own[open_]
                if excl is not None:
                    out = begin[own][:, None] + np.arange(widest)
                    out = np.where((out < end[own][:, None]) & (out >= b) & (out < b + stands.shape[1]), out - b, -1)
                    who, out = np.nonzero(out >= 0)[0], out[out >= 0]
                    who, out = np.concatenate([who, who]), np.concatenate([stands[0, out], stands[1, out]])
                    who, out = who[out >= 0], out[out >= 0]
                    leaf, offset = out // size, out % size

                def meet(take: np.ndarray, some: np.ndarray) -> None:
                    c = rows[some] @ leaves.rows[take].reshape(-1, m).T
                    if excl is not None and len(leaf):
                        slot[take] = np.arange(len(take))
                        hit = np.flatnonzero(slot[leaf] >= 0)
                        if len(hit):
                            back = np.full(len(rows), -1)
                            back[some] = np.arange(len(some))
                            i = back[who[hit]]
                            c[i[i >= 0], (slot[leaf[hit]] * size + offset[hit])[i >= 0]] = -np.inf
                        slot[take] = -1
                    peak, mine = c.max(axis=1), own[some]
                    hot = np.flatnonzero((peak >= best[mine] - (half + error)) & (peak > -np.inf))
                    if len(hot):
                        i, j = np.nonzero(c[hot] >= (peak[hot] - (2 * half + 2 * error + 2.0**-22))[:, None])
                        p, mine = place[take].ravel()[j], mine[hot]
                        exact = np.einsum("ij,ij->i", q.rows(mine)[i], r.rows(p))
                        first = np.flatnonzero(np.diff(i, prepend=-1))
                        most = np.maximum.reduceat(exact, first)
                        value = np.round(most, DIGITS)
                        top = np.minimum.reduceat(np.where((exact >= (value - half)[i]) | (exact == most[i]), p, len(r)), first)
                        gain = (value > best[mine]) | ((value == best[mine]) & (top < where[mine]))
                        best[mine[gain]], where[mine[gain]] = value[gain], top[gain]

                order = np.argsort(-(leaves.middle @ rows.mean(axis=0)), kind="stable")
                everyone, burst = np.arange(len(rows)), 1
                meet(order[:TOGETHER], everyone)
                order = order[TOGETHER:]
                while len(order):
                    can = reachable(rows, best[own] - (half + 2 * error), leaves.bound[order])
                    left = can.any(axis=0)
                    order, can = order[left], can[:, left]
                    for k in range(0, min(len(order), burst * TOGETHER), TOGETHER):
                        meet(order[k : k + TOGETHER], np.flatnonzero(can[:, k : k + TOGETHER].any(axis=1)))
                    order, burst = order[burst * TOGETHER :], 2 * burst
    flat = np.ones(len(q), bool)
    flat[np.concatenate(moving)] = False
    todo = np.flatnonzero(~flat & (best <= 0))
    best[todo], where[todo] = -np.inf, 0
    # A flat window has 0 with all others, so its match is the first one that counts.
    flat = np.flatnonzero(flat)
    for k in range(min(len(r), 2 * near + 2)):
        free = (begin[flat] > k) | (end[flat] <= k)
        best[flat[free]], where[flat[free]] = 0.0, k
        flat = flat[~free]
    return todo
