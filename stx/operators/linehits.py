"""How many boxes each segment meets, counted without a pair of them.

A box that meets a segment's own box is missed only if it lies wholly on one side of the line, and then one
corner says so. Boxes that meet a box are counted by ranks of their corners; corners beyond the line by
columns of small cells, of which only those near the line have their points tested.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stx.types import BOX

ENDS = ("ax", "ay", "bx", "by")
#: Boxes that one task holds; more of them are dealt into blocks, which every segment meets.
BLOCK_BOXES = 2_000_000
#: Rows of columns and cells that are expanded at once; coordinates beyond FAR are tested pair by pair.
STEP, FAR = 1 << 21, 1e100


def runs(first: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(run, place) for runs of n places from `first` on."""
    who = np.repeat(np.arange(len(n)), n)
    return who, np.arange(len(who)) - np.repeat(np.cumsum(n) - n, n) + first[who]


class Ranks:
    """Points by rank: of the first i by x, how many are among the first t by y. One level for each bit of a rank."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.x, self.y = np.sort(x), np.sort(y)
        v = np.empty(len(y), np.int64)
        v[np.argsort(y, kind="stable")] = np.arange(len(y))
        v, self.levels = v[np.argsort(x, kind="stable")], []
        for bit in range(len(y).bit_length() - 1, -1, -1):
            one = (v >> bit & 1).astype(bool)
            self.levels.append((bit, np.concatenate([[0], np.cumsum(~one)])))
            v = np.concatenate([v[~one], v[one]])

    def count(self, i: np.ndarray, t: np.ndarray) -> np.ndarray:
        low, high, out = np.zeros_like(i), i.copy(), np.zeros_like(i)
        for bit, zeros in self.levels:
            one, a, b = (t >> bit & 1).astype(bool), zeros[low], zeros[high]
            out += np.where(one, b - a, 0)
            low, high = np.where(one, zeros[-1] + low - a, a), np.where(one, zeros[-1] + high - b, b)
        return out


class Beyond:
    """Points above rising segments: with x from the lower end on, y up to the upper end, and beyond the line."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        side = 1 << max(0, int(np.log2(max(1.0, len(x) / 4))) // 2)
        self.n, self.lo, self.hi = (side, 4 * side), (x.min(), y.min()), (x.max(), y.max())
        self.per = [n / (h - l) if h > l and np.isfinite(n / (h - l)) else 0.0 for n, l, h in zip(self.n, self.lo, self.hi)]
        home = self.at(0, x) * self.n[1] + self.at(1, y)
        order = np.argsort(home, kind="stable")
        self.x, self.y = x[order], y[order]
        self.start = np.concatenate([[0], np.cumsum(np.bincount(home, minlength=self.n[0] * self.n[1]))])

    def at(self, axis: int, v: np.ndarray) -> np.ndarray:
        return np.clip((v - self.lo[axis]) * self.per[axis], 0, self.n[axis] - 1).astype(int)

    def count(self, lower, upper, base, d) -> np.ndarray:
        (lx, ly), (ux, uy) = lower, upper
        out = np.zeros(len(lx), np.int64)
        own = np.flatnonzero((ux >= self.lo[0]) & (lx <= self.hi[0]) & (uy >= self.lo[1]) & (ly <= self.hi[1]))
        first = self.at(0, lx[own])
        n = self.at(0, ux[own]) - first + 1
        cuts = np.unique([0, *np.searchsorted(np.cumsum(n), np.arange(STEP, n.sum(), STEP)).tolist(), len(own)])
        size = np.maximum.reduce([np.full(len(lx), max(1.0, *map(abs, (*self.lo, *self.hi)))), *map(np.abs, (lx, ly, ux, uy))])
        slope = np.divide(d[1], d[0], out=np.zeros(len(lx)), where=d[0] > 0)
        slack = 1e-9 * size * (1 + slope)
        for s, e in zip(cuts[:-1], cuts[1:]):
            i, column = runs(first[s:e], n[s:e])
            k = own[s:e][i]
            edges = [self.lo[0] + (column + step) / self.per[0] if self.per[0] else np.full(len(k), v) for step, v in ((0, self.lo[0]), (1, self.hi[0]))]
            rise = [ly[k] + slope[k] * (x - lx[k]) for x in (np.maximum(edges[0], lx[k]), np.minimum(edges[1], ux[k]))]
            top, low, high = self.at(1, uy[k]), self.at(1, rise[0] - slack[k]), self.at(1, rise[1] + slack[k])
            whole = (column == self.at(0, lx[k])) | (d[0][k] <= 0)  # there x itself may be short of the lower end
            high = np.where(whole, top, np.minimum(high, top))
            row = column * self.n[1]
            sure = np.where(high < top, self.start[row + top] - self.start[row + high + 1], 0)
            low = np.minimum(low, high)
            near = [(self.start[row + low], self.start[row + high + 1] - self.start[row + low]), (self.start[row + top], np.where(high < top, self.start[row + top + 1] - self.start[row + top], 0))]
            total = sure.astype(float)
            for begin, m in near:
                stops = np.unique([0, *np.searchsorted(np.cumsum(m), np.arange(STEP, m.sum(), STEP)).tolist(), len(m)])
                for a, b in zip(stops[:-1], stops[1:]):
                    j, p = runs(begin[a:b], m[a:b])
                    g = k[a:b][j]
                    x, y = self.x[p], self.y[p]
                    beyond = (x >= lx[g]) & (y <= uy[g]) & (d[0][g] * (y - base[1][g]) - d[1][g] * (x - base[0][g]) > 0)
                    total[a:b] += np.bincount(j[beyond], minlength=b - a)
            out += np.bincount(k, total, len(lx)).astype(np.int64)
        return out


def meets(s: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The plain test of each segment with each box, (n, m); what is no number is above all, as in SQL."""
    ax, ay, bx, by = s[:, :, None]
    x0, y0, x1, y1 = b[:, None]
    le = lambda p, q: np.isnan(q) | (p <= q)
    with np.errstate(invalid="ignore", over="ignore"):
        dx, dy = bx - ax, by - ay
        c = [dx * (y - ay) - dy * (x - ax) for x in (x0, x1) for y in (y0, y1)]
        hit = le(np.fmin(ax, bx), x1) & le(x0, np.maximum(ax, bx)) & le(np.fmin(ay, by), y1) & le(y0, np.maximum(ay, by))
        return hit & (np.fmin.reduce(c) <= 0) & le(0.0, np.maximum.reduce(c))


class BoxHits:
    """Boxes (4, m) made ready to be counted by segments."""

    def __init__(self, boxes: np.ndarray):
        plain = (np.abs(boxes) < FAR).all(axis=0) & (boxes[0] <= boxes[2]) & (boxes[1] <= boxes[3])
        self.odd, self.boxes = boxes[:, ~plain], boxes[:, plain]
        x0, y0, x1, y1 = self.boxes
        self.ranks = [Ranks(x, y) for x in (x0, x1) for y in (y0, y1)] if plain.any() else None
        self.beyond: dict = {}

    def count(self, s: np.ndarray) -> np.ndarray:
        """The number of boxes that each segment (4, n) meets."""
        out, plain = np.zeros(s.shape[1], np.int64), (np.abs(s) < FAR).all(axis=0)
        for own, boxes in ((np.arange(len(out)), self.odd), (np.flatnonzero(~plain), self.boxes)):
            few = max(1, STEP // max(1, boxes.shape[1]))
            for at in range(0, len(own) if boxes.shape[1] else 0, few):
                out[own[at : at + few]] += meets(s[:, own[at : at + few]], boxes).sum(axis=1)
        if self.ranks and plain.any():
            out[plain] += self.own_boxes(s[:, plain]) - self.missed(s[:, plain])
        return out

    def own_boxes(self, s: np.ndarray) -> np.ndarray:
        """Boxes that meet the segment's box: all but those left, right, below and above, each once."""
        left, low, right, high = np.minimum(s[0], s[2]), np.minimum(s[1], s[3]), np.maximum(s[0], s[2]), np.maximum(s[1], s[3])
        a, b, c, d = self.ranks  # corners (x0, y0), (x0, y1), (x1, y0), (x1, y1)
        n, west, south = len(a.x), np.searchsorted(c.x, left), np.searchsorted(b.y, low)
        up_to_east, up_to_north = np.searchsorted(a.x, right, side="right"), np.searchsorted(a.y, high, side="right")
        none = west + (n - up_to_east) + south + (n - up_to_north)
        twice = d.count(west, south) + west - c.count(west, up_to_north) + south - b.count(up_to_east, south) + n - up_to_east - up_to_north + a.count(up_to_east, up_to_north)
        return n - none + twice

    def missed(self, s: np.ndarray) -> np.ndarray:
        """Boxes that meet the segment's box and lie wholly on one side of its line. Turning signs makes all segments rise, exactly."""
        out = np.zeros(s.shape[1], np.int64)
        falls = [s[2] < s[0], s[3] < s[1]]
        for turn in ((False, False), (True, False), (False, True), (True, True)):
            own = np.flatnonzero((falls[0] == turn[0]) & (falls[1] == turn[1]))
            if not len(own):
                continue
            sx, sy = (-1.0 if t else 1.0 for t in turn)
            if turn not in self.beyond:
                (x0, x1), (y0, y1) = (sorted_ends(sign, *self.boxes[[i, i + 2]]) for i, sign in ((0, sx), (1, sy)))
                self.beyond[turn] = Beyond(x1, y0), Beyond(-x0, -y1)
            ax, ay, bx, by = s[:, own] * np.array([[sx], [sy], [sx], [sy]])
            d = bx - ax, by - ay
            above, below = self.beyond[turn]
            out[own] = above.count((ax, ay), (bx, by), (ax, ay), d) + below.count((-bx, -by), (-ax, -ay), (-ax, -ay), d)
        return out


def sorted_ends(sign: float, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (lo, hi) if sign > 0 else (-hi, -lo)


def count_hits(lines: DataFrame, boxes: DataFrame, by: str, block_boxes: int | None = None) -> DataFrame:
    """(by, n): how many pairs of a segment (ax ay bx by) and a box that meet, for each value of `by` that has some.

    Equal segments of a value are counted as one, with their number. Up to `block_boxes` counted boxes go to
    every task; more are dealt into blocks, and each block of segments meets each.
    """
    most = block_boxes or BLOCK_BOXES
    weighed = lines.select(F.col(by).alias("__value"), *[F.col(c).cast("double").alias(f"__{c}") for c in ENDS]).dropna(subset=[f"__{c}" for c in ENDS])
    weighed = weighed.groupBy(*weighed.columns).agg(F.count(F.lit(1)).alias("__n"))
    boxes = boxes.select(*[F.col(c).cast("double").alias(c) for c in BOX]).dropna()
    blocks, tasks = -(-boxes.count() // most), weighed.sparkSession.sparkContext.defaultParallelism
    schema = weighed.select("__value", F.col("__n").alias("n")).schema

    def counted(index: BoxHits, t: pa.Table | pa.RecordBatch) -> pa.Table:
        hits = index.count(np.stack([t.column(f"__{c}").to_numpy() for c in ENDS]))
        return pa.table({"__value": t.column("__value"), "n": pa.array(hits * t.column("__n").to_numpy())}).group_by("__value").aggregate([("n", "sum")]).select(["__value", "n_sum"]).rename_columns(["__value", "n"])

    if blocks <= 1:
        held = np.stack([c.to_numpy() for c in boxes.toArrow().columns])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            index = None
            for rows in batches:
                index = index or BoxHits(held)
                yield from counted(index, rows).to_batches()

        found = weighed.repartition(tasks).mapInArrow(run, schema)
    else:
        a = weighed.withColumn("__i", F.pmod(F.xxhash64(*[f"__{c}" for c in ENDS]), F.lit(tasks)).cast("int")).withColumn("__j", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
        b = boxes.withColumn("__j", F.pmod(F.xxhash64(*BOX), F.lit(blocks)).cast("int")).withColumn("__i", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1))))

        def pair(p: pa.Table, q: pa.Table) -> pa.Table:
            if not len(p) or not len(q):
                return pa.table({"__value": p.column("__value").slice(0, 0), "n": pa.array([], pa.int64())})
            return counted(BoxHits(np.stack([q.column(c).to_numpy() for c in BOX])), p)

        found = a.groupBy("__i", "__j").cogroup(b.groupBy("__i", "__j")).applyInArrow(pair, schema)
    return found.groupBy(F.col("__value").alias(by)).agg(F.sum("n").alias("n")).where("n > 0")
