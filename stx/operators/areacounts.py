"""How many points each polygon holds, counted edge by edge: only points beside an edge are tested.

A polygon's points are those with one more edge up than down on their right. For an edge, the points on its left
are counted by rank, row of points by row, and only those within its own extent in the row are compared with it.
Cuts between pieces of one record cancel. Points within rounding of a boundary are told apart.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from stx.functions import geometry as G
from stx.operators.linehits import STEP, Ranks, runs

#: Head of the WKB of a polygon of one ring, before the number of its vertices.
RING = b"\1\3\0\0\0\1\0\0\0"
#: Pieces of a record that are compared in pairs; of more, the record is left to the plain test.
PIECES = 512


def rings_of(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rows that are polygons of one closed ring, number of vertices, all their vertices)."""
    rows, sizes, raw = [], [], []
    for i, w in enumerate(column.to_pylist()):
        if w is not None and w[:9] == RING and len(w) > 13 + 48 and len(w) == 13 + 16 * int.from_bytes(w[9:13], "little") and w[13:29] == w[-16:]:
            rows.append(i)
            sizes.append((len(w) - 13) // 16)
            raw.append(w[13:])
    return np.array(rows, int), np.array(sizes, int), np.frombuffer(b"".join(raw), "<f8").reshape(-1, 2)


def sign_changes(v: np.ndarray, ring: np.ndarray, n: int) -> np.ndarray:
    """How often the sign of a value turns along each ring, zeros left out."""
    some = np.flatnonzero(v != 0)
    s, r = v[some] > 0, ring[some]
    first = np.flatnonzero(np.diff(r, prepend=-1))
    before = np.roll(np.arange(len(r)), 1)
    before[first] = np.append(first[1:], len(r)) - 1
    return np.bincount(r, s != s[before], n)


def simple(a: np.ndarray) -> bool:
    """Whether a closed ring does not meet itself, but for runs along the axes that a cut leaves."""
    e = np.hstack((a[:-1], a[1:]))
    e = e[(e[:, :2] != e[:, 2:]).any(axis=1)]
    n = len(e)
    for lo in range(0, n, 512):
        p, q = e[lo : lo + 512, None], e[None]
        side = lambda s, x, y: np.sign((s[..., 2] - s[..., 0]) * (y - s[..., 1]) - (s[..., 3] - s[..., 1]) * (x - s[..., 0]))
        meet = side(p, q[..., 0], q[..., 1]) * side(p, q[..., 2], q[..., 3]) <= 0
        meet &= side(q, p[..., 0], p[..., 1]) * side(q, p[..., 2], p[..., 3]) <= 0
        for k in (0, 1):
            meet &= (np.minimum(p[..., k], p[..., k + 2]) <= np.maximum(q[..., k], q[..., k + 2])) & (np.maximum(p[..., k], p[..., k + 2]) >= np.minimum(q[..., k], q[..., k + 2]))
        apart = (np.arange(lo, lo + len(p))[:, None] - np.arange(n)[None]) % n
        along = np.zeros_like(meet)
        for k in (0, 1):
            along |= (p[..., k] == p[..., k + 2]) & (q[..., k] == q[..., k + 2]) & (p[..., k] == q[..., k])
        if (meet & ~along & (apart > 1) & (apart < n - 1)).any():
            return False
    return True


def uncancelled(rec, at, lo, hi, turn) -> tuple[np.ndarray, ...]:
    """(rec, at, lo, hi) of the stretches of edges along an axis that do not run to and fro alike."""
    r, v, x, d = (np.concatenate(c) for c in ((rec, rec), (at, at), (lo, hi), (turn, -turn)))
    order = np.lexsort((x, v, r))
    r, v, x, d = r[order], v[order], x[order], d[order]
    own = np.flatnonzero((np.cumsum(d)[:-1] != 0) & (x[:-1] < x[1:])) if len(d) else np.empty(0, int)  # sums of a line end at 0
    return r[own], v[own], x[own], x[own + 1]


class Points:
    """Points in rows: of near y together, by x within a row."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        n = len(x)
        self.x_of, self.y_of = x, y
        self.xs, ys = np.sort(x), np.sort(y)
        self.size = max(1.0, float(np.abs(x).max()), float(np.abs(y).max()))
        self.borders = np.unique(ys[:: max(1, int(np.sqrt(n)))])
        row = np.searchsorted(self.borders, y, side="right") - 1
        self.low, self.high = ys[np.searchsorted(ys, self.borders)], ys[np.append(np.searchsorted(ys, self.borders[1:]), n) - 1]
        self.wide = n + 1
        rank = np.empty(n, int)
        rank[np.argsort(x, kind="stable")] = np.arange(n)
        place = row * self.wide + rank
        self.order = np.argsort(place, kind="stable")
        self.place, self.start = place[self.order], np.append(np.searchsorted(place[self.order], np.arange(len(self.borders)) * self.wide), n)
        self.ranks: Ranks | None = None

    def at(self, row: np.ndarray, x: np.ndarray, side: str) -> np.ndarray:
        return np.searchsorted(self.place, row * self.wide + np.searchsorted(self.xs, x, side=side))

    def below(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Points with a lesser x and a lesser y."""
        self.ranks = self.ranks or Ranks(self.x_of, self.y_of)
        i, t = np.searchsorted(self.xs, x), np.searchsorted(self.ranks.y, y)
        some = t < len(self.xs)
        out = i.copy()
        out[some] = self.ranks.count(i[some], t[some])
        return out


def left_of(e: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Whether points lie left of edges (4, n) at a height that the edges reach, their upper ends not."""
    x0, y0, x1, y1 = e
    with np.errstate(divide="ignore", invalid="ignore"):
        return (y >= np.minimum(y0, y1)) & (y < np.maximum(y0, y1)) & (x < x0 + (y - y0) * ((x1 - x0) / (y1 - y0)))


def count_left(p: Points, e: np.ndarray, turn: np.ndarray, rec: np.ndarray, doubtful: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(sum by record of the points left of its edges (4, m), turned edges taken off; record * points + point of what is near a doubtful edge)."""
    total, doubts = np.zeros(n), [np.empty(0, int)]
    near = G.PointTest.NEAR * np.maximum(p.size, np.abs(e).max(axis=0))
    low, high = np.minimum(e[1], e[3]), np.maximum(e[1], e[3])
    first = np.searchsorted(p.high, low - near)
    many = np.maximum(np.searchsorted(p.low, high + near, side="right") - first, 0)
    cuts = np.unique([0, *np.searchsorted(np.cumsum(many), np.arange(STEP, many.sum(), STEP)).tolist(), len(many)])
    for s, t in zip(cuts[:-1], cuts[1:]):
        i, row = runs(first[s:t], many[s:t])
        i = i + s
        x0, y0, x1, y1 = e[:, i]
        up = y0 != y1
        slope = np.divide(x1 - x0, y1 - y0, out=np.zeros(len(i)), where=up)
        ends = [np.where(up, np.clip(x0 + (np.clip(v, low[i], high[i]) - y0) * slope, np.minimum(x0, x1), np.maximum(x0, x1)), f(x0, x1)) for v, f in ((p.low[row] - near[i], np.minimum), (p.high[row] + near[i], np.maximum))]
        pad = np.where((x0 == x1) & ~doubtful[i], 0.0, 4 * near[i] * np.maximum(1.0, np.abs(slope)))
        west, east = np.minimum(*ends) - pad, np.maximum(*ends) + pad
        a, b = p.at(row, west, "left"), p.at(row, east, "right")
        b = np.where(pad > 0, b, a)
        whole = (low[i] <= p.low[row]) & (high[i] > p.high[row])
        left = np.where(whole, a - p.start[row], 0)
        part = np.flatnonzero(~whole & (turn[i] != 0) & (low[i] <= p.high[row]) & (high[i] > p.low[row]))
        if len(part):
            to, fro = np.minimum(high[i[part]], np.nextafter(p.high[row[part]], np.inf)), np.maximum(low[i[part]], p.low[row[part]])
            left[part] = p.below(west[part], to) - p.below(west[part], fro)
        total += np.bincount(rec[i], left * turn[i], n)
        k = b - a
        stops = np.unique([0, *np.searchsorted(np.cumsum(k), np.arange(STEP, k.sum(), STEP)).tolist(), len(k)])
        for c, d in zip(stops[:-1], stops[1:]):
            j, at = runs(a[c:d], k[c:d])
            j, at = i[c:d][j], p.order[at]
            x, y, g = p.x_of[at], p.y_of[at], e[:, j]
            total += np.bincount(rec[j], turn[j] * left_of(g, x, y), n)
            dx, dy = g[2] - g[0], g[3] - g[1]
            along = np.clip(((x - g[0]) * dx + (y - g[1]) * dy) / np.maximum(dx * dx + dy * dy, 1e-300), 0, 1)
            close = doubtful[j] & (np.hypot(x - g[0] - along * dx, y - g[1] - along * dy) <= near[j])
            doubts.append(rec[j[close]] * len(p.xs) + at[close])
    return total, np.unique(np.concatenate(doubts))


@dataclass(frozen=True)
class AreaCounts:
    """Counts of a cell's points by record, for polygons of one ring that does not meet itself; other records are named."""

    geoms: pa.ChunkedArray
    rec: np.ndarray
    n: int

    def count(self, x: np.ndarray, y: np.ndarray, settle: Callable[[int, np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """(points of each record, records left out). `settle(record, points)` says which of the doubtful are covered."""
        rows, sizes, v = rings_of(self.geoms)
        odd, m = np.ones(len(self.rec), bool), len(rows)
        out = np.zeros(self.n, np.int64)
        fits = np.flatnonzero(~(np.isnan(x) | np.isnan(y)))
        finite = np.isfinite(x[fits]).all() and np.isfinite(y[fits]).all()
        if m and finite:
            ring, last = np.repeat(np.arange(m), sizes), np.cumsum(sizes) - 1
            keep = np.ones(len(v), bool)
            keep[last] = False
            e = np.vstack((v[:-1].T, v[1:].T))[:, keep[:-1]]
            ring = ring[:-1][keep[:-1]]
            some = (e[:2] != e[2:]).any(axis=0)  # a cut through a vertex leaves it twice
            e, ring = e[:, some], ring[some]
            dx, dy = e[2] - e[0], e[3] - e[1]
            base = v[last][ring]
            cross = (e[0] - base[:, 0]) * (e[3] - base[:, 1]) - (e[2] - base[:, 0]) * (e[1] - base[:, 1])
            area = np.bincount(ring, cross, m)
            turn = np.sign(area)
            follows = np.arange(1, len(ring) + 1)
            ends = np.flatnonzero(np.diff(ring, append=m))
            follows[ends] = np.append(0, ends[:-1] + 1)[: len(ends)]
            bend = (dx * dy[follows] - dy * dx[follows]) * turn[ring]
            inward = np.bincount(ring, bend < -1e-9 * np.hypot(dx, dy) * np.hypot(dx[follows], dy[follows]), m) > 0
            unfit = ~np.isfinite(e).all(axis=0) | ((dy != 0) & (np.abs(dy) < 1e-9 * np.abs(dx)))
            good = (turn != 0) & (np.bincount(ring, unfit, m) == 0)
            plain = good & ~inward & (sign_changes(dx, ring, m) <= 2) & (sign_changes(dy, ring, m) <= 2)
            for k in np.flatnonzero(good & ~plain):
                plain[k] = simple(v[last[k] - sizes[k] + 1 : last[k] + 1])
            odd[rows] = ~plain
            lo, hi = (f.reduceat(v, last - sizes + 1) for f in (np.minimum, np.maximum))
            odd[rows] |= self.overlapping(rows, lo, hi)
        left_out = np.zeros(self.n, bool)
        left_out[self.rec[odd]] = True
        if m and finite and len(fits):
            own = self.rec[rows][ring]
            take = ~left_out[own]
            e, own, turn, dx, dy = e[:, take], own[take], turn[ring][take], dx[take], dy[take]
            if e.shape[1]:
                out += self.signed(Points(x[fits], y[fits]), fits, e, own, turn, dx, dy, settle)
        return out, np.flatnonzero(left_out)

    def overlapping(self, rows: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Pieces whose boxes overlap those of others of their record: no parts of one split."""
        out, order = np.zeros(len(rows), bool), np.argsort(self.rec[rows], kind="stable")
        r = self.rec[rows][order]
        first = np.flatnonzero(np.diff(r, prepend=-1))
        n = np.diff(np.append(first, len(r)))
        out[order[np.repeat(n > PIECES, n)]] = True
        some = np.repeat((n > 1) & (n <= PIECES), n)
        at, (start, many) = np.flatnonzero(some), (np.repeat(first, n)[some], np.repeat(n, n)[some])
        cuts = np.unique([0, *np.searchsorted(np.cumsum(many), np.arange(STEP, many.sum(), STEP)).tolist(), len(at)])
        for s, t in zip(cuts[:-1], cuts[1:]):
            i, j = runs(start[s:t], many[s:t])
            i, j = order[at[s:t][i]], order[j]
            both = (i != j) & (lo[i] < hi[j]).all(axis=1) & (lo[j] < hi[i]).all(axis=1)
            out[i[both]] = True
        return out

    def signed(self, p: Points, fits: np.ndarray, e, rec, ring_turn, dx, dy, settle) -> np.ndarray:
        turn = ring_turn * np.sign(dy)
        flat, upright = (dy == 0) & (dx != 0), (dx == 0) & (dy != 0)
        r1, v1, a1, b1 = uncancelled(rec[flat], e[1][flat], np.minimum(e[0], e[2])[flat], np.maximum(e[0], e[2])[flat], (ring_turn * np.sign(dx))[flat])
        r2, v2, a2, b2 = uncancelled(rec[upright], e[0][upright], np.minimum(e[1], e[3])[upright], np.maximum(e[1], e[3])[upright], turn[upright])
        up = dy != 0
        edges = np.hstack((e[:, up], np.stack((a1, v1, b1, v1)), np.stack((v2, a2, v2, b2))))
        zero = np.zeros(len(r1) + len(r2))
        rec_of, turns = np.concatenate((rec[up], r1, r2)), np.concatenate((turn[up], zero))
        doubtful = np.concatenate((~upright[up], zero == 0))
        total, doubts = count_left(p, edges, turns, rec_of, doubtful, self.n)
        out = np.rint(total).astype(np.int64)
        if len(doubts):
            who, at = np.divmod(doubts, len(p.xs))
            order = np.argsort(rec[up], kind="stable")
            own, sorted_rec = e[:, up][:, order], rec[up][order]
            turned = turn[up][order]
            first, n = np.searchsorted(sorted_rec, who), np.searchsorted(sorted_rec, who, side="right")
            n = n - first
            cuts = np.unique([0, *np.searchsorted(np.cumsum(n), np.arange(STEP, n.sum(), STEP)).tolist(), len(n)])
            for s, t in zip(cuts[:-1], cuts[1:]):
                i, j = runs(first[s:t], n[s:t])
                i = i + s
                out -= np.rint(np.bincount(who[i], turned[j] * left_of(own[:, j], p.x_of[at[i]], p.y_of[at[i]]), self.n)).astype(np.int64)
            stops = np.flatnonzero(np.diff(who, prepend=-1, append=-1))
            for s, t in zip(stops[:-1], stops[1:]):
                out[who[s]] += int(settle(int(who[s]), fits[at[s:t]]).sum())
        return out
