"""Spatial partitioners: built from a sample on the driver, applied to all records in parallel.

A tree partitioner is a few arrays (axis, cut, left, right, pid); points go left below the cut, boxes
that straddle it go both ways. In disjoint mode a record is copied to every cell it meets; in single
mode it goes to the cell of its centre. Samples are tied to the number of partitions, not to the data:
PER_PART points a partition, SAMPLE_MOST at most. For more partitions than that serves, space is cut coarsely
on the driver and `refine_parts` cuts each coarse cell in its own group.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stx.functions.sql import cell, hilbert, zorder
from stx.operators.synopsis import histogram, summarize
from stx.types import Box, Layout, Part, box_columns

PER_PART, SAMPLE_MOST, RATIO = 200, 1_000_000, 0.95
#: Cuts of a balanced tree are settled on sums of all records: edges of a level, and passes that zoom in.
EDGES, PASSES = 1 << 16, 3
KINDS = ("grid", "str", "kdtree", "quadtree", "rtree", "rstar", "hash", "zorder", "hilbert")


@dataclass(frozen=True)
class Partitioner:
    """Cells of space and how to find them."""

    kind: str
    box: Box
    dims: tuple[str, ...]
    disjoint: bool
    parts: int
    grid: tuple[int, ...] = ()
    axis: tuple[int, ...] = ()
    cut: tuple[float, ...] = ()
    left: tuple[int, ...] = ()
    right: tuple[int, ...] = ()
    pid: tuple[int, ...] = ()
    key: str = "fid"
    notes: dict = field(default_factory=dict, compare=False)

    @property
    def cells(self) -> list[tuple[tuple[float, ...], tuple[float, ...]]]:
        """Half-open cell of each partition; outer sides are infinite for trees."""
        d = len(self.dims)
        if self.kind == "grid":
            w = [s / n for s, n in zip(self.box.sides, self.grid)]
            out = []
            for p in range(self.parts):
                at, rest = [], p
                for n in reversed(self.grid):
                    at.append(rest % n)
                    rest //= n
                at = at[::-1]
                out.append((tuple(lo + i * s for lo, i, s in zip(self.box.lo, at, w)), tuple(lo + (i + 1) * s for lo, i, s in zip(self.box.lo, at, w))))
            return out
        if not self.axis:
            return [((-math.inf,) * d, (math.inf,) * d)] * self.parts
        out: list = [None] * self.parts
        todo = [(0, (-math.inf,) * d, (math.inf,) * d)]
        while todo:
            node, lo, hi = todo.pop()
            if self.left[node] < 0:
                out[self.pid[node]] = (lo, hi)
                continue
            a, c = self.axis[node], self.cut[node]
            todo.append((self.left[node], lo, (*hi[:a], c, *hi[a + 1 :])))
            todo.append((self.right[node], (*lo[:a], c, *lo[a + 1 :]), hi))
        return out

    def lookup(self, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(record, pid) pairs of all cells that boxes meet, by pairs of (record, node) level by level."""
        axis, cut, left, right, pid = (np.array(x) for x in (self.axis, self.cut, self.left, self.right, self.pid))
        rec, node, done = np.arange(len(lo)), np.zeros(len(lo), int), []
        while len(rec):
            leaf = left[node] < 0
            done.append((rec[leaf], pid[node[leaf]]))
            rec, node = rec[~leaf], node[~leaf]
            a, c = axis[node], cut[node]
            goes_left, goes_right = lo[rec, a] < c, hi[rec, a] >= c
            rec, node = np.concatenate((rec[goes_left], rec[goes_right])), np.concatenate((left[node[goes_left]], right[node[goes_right]]))
        r, p = (np.concatenate(x) for x in zip(*done)) if done else (np.empty(0, int), np.empty(0, int))
        order = np.lexsort((p, r))
        return r[order], p[order]

    def home(self, at: np.ndarray) -> np.ndarray:
        """The pid of the cell of each point; coordinates that are no numbers count as above every cut."""
        axis, cut, left, right, pid = (np.array(x) for x in (self.axis, self.cut, self.left, self.right, self.pid))
        node, todo = np.zeros(len(at), int), np.arange(len(at))
        while len(todo := todo[left[node[todo]] >= 0]):
            n = node[todo]
            node[todo] = np.where(at[todo, axis[n]] < cut[n], left[n], right[n])
        return pid[node]


def ends(df: DataFrame, dims: tuple[str, ...]) -> list[tuple[str, str]]:
    return [(f"{a}0", f"{a}1") if f"{a}0" in df.columns else (a, a) for a in dims]


def assign(df: DataFrame, p: Partitioner, *, only_inside: bool = False) -> DataFrame:
    """The rows with `pid`; in disjoint mode copied to each cell they meet.

    `only_inside` drops records outside the partitioner's box before any copy is made.
    """
    axes = ends(df, p.dims)
    if only_inside:
        for (a, b), lo, hi in zip(axes, p.box.lo, p.box.hi):
            df = df.where((F.col(b) >= lo) & (F.col(a) <= hi))
    if p.kind == "hash":
        return df.withColumn("pid", F.pmod(F.xxhash64(p.key), F.lit(p.parts)).cast("int"))
    if p.kind in ("zorder", "hilbert"):
        return df.withColumn("pid", F.least(F.floor(curve(df, p) * F.lit(p.parts)), F.lit(p.parts - 1)).cast("int"))
    if p.kind == "grid":
        pid, out = F.lit(0), df
        for k, ((a, b), lo, side, n) in enumerate(zip(axes, p.box.lo, p.box.sides, p.grid)):
            w = (side / n) or 1.0
            if p.disjoint and a != b:
                out = out.withColumn(f"__c{k}", F.explode(F.sequence(cell(F.col(a), lo, w, n), cell(F.col(b), lo, w, n))))
                pid = pid * n + F.col(f"__c{k}")
            else:
                pid = pid * n + cell(F.col(a) if a == b else (F.col(a) + F.col(b)) / 2.0, lo, w, n)
        return out.withColumn("pid", pid.cast("int")).drop(*[f"__c{k}" for k in range(len(axes))])
    return tree_pids(df, p, axes)


def tree_pids(df: DataFrame, p: Partitioner, axes) -> DataFrame:
    if not p.axis or p.left[0] < 0:
        return df.withColumn("pid", F.lit(0))
    columns = [F.col(c).cast("double") for ab in axes for c in ab]
    if not p.disjoint or all(a == b for a, b in axes):  # one cell a record

        def run_one(*cols: pa.Array) -> pa.Array:
            v = np.stack([c.to_numpy(zero_copy_only=False).astype(float) for c in cols], axis=1)
            return pa.array(p.home((v[:, 0::2] + v[:, 1::2]) / 2).astype(np.int32))

        return df.withColumn("pid", F.arrow_udf(run_one, "int")(*columns))

    def run(*cols: pa.Array) -> pa.Array:
        v = np.stack([c.to_numpy(zero_copy_only=False).astype(float) for c in cols], axis=1)
        rec, pid = p.lookup(v[:, 0::2], v[:, 1::2])
        lost = np.setdiff1d(np.arange(len(v)), rec)  # of boxes that are no numbers, none meets a cell: they go where points would
        if len(lost):
            rec, pid = np.concatenate((rec, lost)), np.concatenate((pid, p.home((v[lost, 0::2] + v[lost, 1::2]) / 2)))
            order = np.argsort(rec, kind="stable")
            rec, pid = rec[order], pid[order]
        cuts = np.searchsorted(rec, np.arange(len(v) + 1))
        return pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array(pid.astype(np.int32)))

    return df.withColumn("pid", F.explode(F.arrow_udf(run, "array<int>")(*columns)))


def curve(df: DataFrame, p: Partitioner, bits: int = 12) -> Column:
    """Place of the centre on the curve, from 0 to 1."""
    (xa, xb), (ya, yb) = ends(df, p.dims)[:2]
    n = 1 << bits
    cx = cell((F.col(xa) + F.col(xb)) / 2.0, p.box.lo[0], (p.box.sides[0] or 1.0) / n, n)
    cy = cell((F.col(ya) + F.col(yb)) / 2.0, p.box.lo[1], (p.box.sides[1] or 1.0) / n, n)
    return (zorder(cx, cy, bits) if p.kind == "zorder" else hilbert(cx, cy, bits)) / F.lit(float(n * n))


# Building


def take_sample(df: DataFrame, dims: tuple[str, ...], parts: int, n: int, seed: int, weights: str, box: Box) -> tuple[np.ndarray, np.ndarray]:
    """Sample points and their weights, which add up to the dataset's count or bytes."""
    axes = ends(df, dims)
    want = min(SAMPLE_MOST, max(10_000, PER_PART * parts))
    points = df.select(*[((F.col(a) + F.col(b)) / 2.0).alias(f"c{i}") for i, (a, b) in enumerate(axes)])
    points = points.where(F.lit(True) if not axes else ~F.isnan("c0"))
    if n > want:
        points = points.sample(False, min(1.0, want / n), seed)
    table = points.toArrow()
    pts = np.stack([table.column(i).to_numpy() for i in range(len(axes))], axis=1) if table.num_rows else np.empty((0, len(axes)))
    pts = pts[~np.isnan(pts).any(axis=1)]
    pts = pts[np.lexsort(pts.T[::-1])]
    w = np.full(len(pts), n / max(1, len(pts)))
    if weights == "bytes" and len(pts):
        side = min(1024, max(16, int(math.sqrt(want))))
        h = histogram(df, (side, side), box, "bytes").collect()  # as many rows as the grid has cells, at most
        grid = np.zeros((side, side))
        for r in h:
            grid[r.cx, r.cy] = r.w
        at = [np.clip(((pts[:, i] - box.lo[i]) / ((box.sides[i] or 1.0) / side)).astype(int), 0, side - 1) for i in (0, 1)]
        here = np.zeros((side, side))
        np.add.at(here, tuple(at), 1)
        orphans = np.argwhere((grid > 0) & (here == 0))
        homes = np.argwhere(here > 0)
        for lo in range(0, len(orphans), 256):  # weight of cells without a sample point goes to the nearest with one
            o = orphans[lo : lo + 256]
            near = homes[((o[:, None] - homes[None]) ** 2).sum(axis=2).argmin(axis=1)]
            np.add.at(grid, tuple(near.T), grid[tuple(o.T)])
        w = grid[tuple(at)] / here[tuple(at)]
    return pts, w


class Tree:
    def __init__(self):
        self.axis, self.cut, self.left, self.right, self.pid, self.leaves = [], [], [], [], [], 0

    def add(self) -> int:
        for x, v in ((self.axis, 0), (self.cut, 0.0), (self.left, -1), (self.right, -1), (self.pid, -1)):
            x.append(v)
        return len(self.axis) - 1

    def leaf(self, node: int) -> None:
        self.pid[node] = self.leaves
        self.leaves += 1

    def split(self, node: int, axis: int, cut: float) -> tuple[int, int]:
        a, b = self.add(), self.add()
        self.axis[node], self.cut[node], self.left[node], self.right[node] = axis, float(cut), a, b
        return a, b

    def fields(self) -> dict:
        return {k: tuple(getattr(self, k)) for k in ("axis", "cut", "left", "right", "pid")}


def between(a: float, b: float) -> float:
    """A cut with a < cut <= b: the middle, or b where the middle of two neighbours rounds down to a."""
    mid = a + (b - a) / 2
    return float(mid if a < mid <= b else b)


def halves(pts: np.ndarray, w: np.ndarray, axis: int, share: float) -> float | None:
    """A cut between two different coordinates, nearest to a share of the weight."""
    order = np.argsort(pts[:, axis], kind="stable")
    x, c = pts[order, axis], np.cumsum(w[order])
    ok = np.flatnonzero(x[1:] > x[:-1])
    if not len(ok):
        return None
    k = ok[np.argmin(np.abs(c[ok] - share * c[-1]))]
    return between(x[k], x[k + 1])


def build_kd(tree: Tree, node: int, pts, w, parts: int, level: int = 0, cycle: bool = False) -> None:
    """Halves the longest side (or each in turn) at the share of the parts on each side."""
    if parts <= 1:
        return tree.leaf(node)
    spread = pts.max(axis=0) - pts.min(axis=0) if len(pts) else np.zeros(pts.shape[1])
    order = [(level + i) % pts.shape[1] for i in range(pts.shape[1])] if cycle else np.argsort(-spread)
    for axis in order:
        cut = halves(pts, w, int(axis), (parts // 2) / parts) if len(pts) else None
        if cut is not None:
            a, b = tree.split(node, int(axis), cut)
            low = pts[:, axis] < cut
            build_kd(tree, a, pts[low], w[low], parts // 2, level + 1, cycle)
            return build_kd(tree, b, pts[~low], w[~low], parts - parts // 2, level + 1, cycle)
    tree.leaf(node)


def build_str(tree: Tree, node: int, pts, w, parts: int, axis: int = 0) -> None:
    """Slabs of equal weight along one axis, each cut along the next."""
    d = pts.shape[1] - axis
    if parts <= 1 or axis == pts.shape[1] or not len(pts):
        return tree.leaf(node)
    slabs = math.ceil(parts ** (1 / d) - 1e-9)

    def chop(node, pts, w, k):
        if k <= 1:
            return build_str(tree, node, pts, w, math.ceil(parts / slabs), axis + 1)
        cut = halves(pts, w, axis, (k // 2) / k)
        if cut is None:
            return build_str(tree, node, pts, w, math.ceil(parts / slabs), axis + 1)
        a, b = tree.split(node, axis, cut)
        low = pts[:, axis] < cut
        chop(a, pts[low], w[low], k // 2)
        chop(b, pts[~low], w[~low], k - k // 2)

    chop(node, pts, w, slabs)


def build_quad(tree: Tree, node: int, pts, w, limit: float, lo, hi, depth: int = 24) -> None:
    """Quarters a cell while it holds more than the limit."""
    if w.sum() <= limit or not depth or not len(pts) or (pts == pts[0]).all():
        return tree.leaf(node)

    def halve(node, pts, w, lo, hi, axis):
        if axis == pts.shape[1]:
            return build_quad(tree, node, pts, w, limit, lo, hi, depth - 1)
        cut = (lo[axis] + hi[axis]) / 2
        a, b = tree.split(node, axis, cut)
        low = pts[:, axis] < cut
        halve(a, pts[low], w[low], lo, (*hi[:axis], cut, *hi[axis + 1 :]), axis + 1)
        halve(b, pts[~low], w[~low], (*lo[:axis], cut, *lo[axis + 1 :]), hi, axis + 1)

    halve(node, pts, w, tuple(lo), tuple(hi), 0)


def build_rtree(tree: Tree, node: int, pts, w, limit: float) -> None:
    """Splits overfull nodes by the axis whose halves (of at least 40 %) leave the least total area."""
    if w.sum() <= limit or len(pts) < 2:
        return tree.leaf(node)
    best = None
    for axis in range(pts.shape[1]):
        for share in (0.4, 0.5, 0.6):
            cut = halves(pts, w, axis, share)
            if cut is None:
                continue
            low = pts[:, axis] < cut
            cost = sum(np.prod(np.ptp(pts[m], axis=0)) for m in (low, ~low) if m.any())
            if best is None or cost < best[0]:
                best = (cost, axis, cut)
    if best is None:
        return tree.leaf(node)
    a, b = tree.split(node, best[1], best[2])
    low = pts[:, best[1]] < best[2]
    build_rtree(tree, a, pts[low], w[low], limit)
    build_rtree(tree, b, pts[~low], w[~low], limit)


def legal(weight: np.ndarray, full: float, ratio: float, guard: float) -> np.ndarray:
    """Whether a weight can be cut on into parts of ratio * full to full, with room to err by `guard`."""
    out = np.zeros(len(weight), bool)
    i = np.maximum(1, np.ceil(weight / full - 1e-12))
    for k in (i, i + 1):
        out |= (weight >= k * ratio * full + (k - 1) * guard) & (weight <= k * full - (k - 1) * guard)
    return out


def build_rstar(tree: Tree, node: int, pts, w, full: float, ratio: float, notes: dict) -> None:
    """Cuts along the axis of least margins, at the legal place of least overlap, then least area."""
    todo = [(node, pts, w)]
    while todo:
        node, pts, w = todo.pop()
        choice = rstar_cut(pts, w, full, ratio, notes)
        if choice is None:
            tree.leaf(node)
            continue
        axis, cut = choice
        a, b = tree.split(node, axis, cut)
        low = pts[:, axis] < cut
        todo += [(b, pts[~low], w[~low]), (a, pts[low], w[low])]


def rstar_cut(pts, w, full: float, ratio: float, notes: dict) -> tuple[int, float] | None:
    total = w.sum()
    if total <= full or len(pts) < 2:
        return None
    axes, steps = [], []
    for axis in range(pts.shape[1]):
        order = np.argsort(pts[:, axis], kind="stable")
        p, c = pts[order], np.cumsum(w[order])
        low, high = np.minimum.accumulate(p), np.maximum.accumulate(p)
        low2, high2 = np.minimum.accumulate(p[::-1])[::-1], np.maximum.accumulate(p[::-1])[::-1]
        apart = p[1:, axis] > p[:-1, axis]
        left = c[:-1]
        steps.append(float(np.quantile(np.diff(np.concatenate(([0.0], left[apart], [total]))), 0.9)))
        axes.append((p, left, apart, (high - low)[:-1], (high2 - low2)[1:]))
    choice, guard = None, min(steps)  # a cut can miss its place by a record, or by records of equal coordinate
    for slack in (guard, 0.0):
        ranked = []
        for axis, (p, left, apart, a, b) in enumerate(axes):
            ok = np.flatnonzero(apart & legal(left, full, ratio, slack) & legal(total - left, full, ratio, slack))
            if len(ok):
                ranked.append((float((a[ok].sum(axis=1) + b[ok].sum(axis=1)).mean()), axis, ok))
        if ranked:
            _, axis, ok = min(ranked, key=lambda r: r[:2])
            p, left, _, a, b = axes[axis]
            areas = np.prod(a[ok], axis=1) + np.prod(b[ok], axis=1)
            k = ok[np.argmin(areas)]
            choice = (axis, between(p[k, axis], p[k + 1, axis]))
            break
    if choice is None:
        notes["relaxed"] = notes.get("relaxed", 0) + 1
        parts = max(2, round(total / (full * (1 + ratio) / 2)))
        for axis in np.argsort([float((a + b).sum(axis=1).mean()) for _, _, _, a, b in axes]):
            cut = halves(pts, w, int(axis), (parts // 2) / parts)
            if cut is not None:
                choice = (int(axis), cut)
                break
    if choice is None:  # all points equal
        notes["oversize"] = notes.get("oversize", 0) + 1
    return choice


def build_partitioner(df: DataFrame, kind: str, *, num_parts: int | None = None, target_bytes: int = 128 << 20, dims: tuple[str, ...] = ("x", "y"), disjoint: bool = True, weights: str = "count",
                      min_ratio: float = RATIO, seed: int = 0, grid: tuple[int, ...] = (), box: Box | None = None, key: str = "fid") -> Partitioner:
    """A partitioner of that kind for a dataset; no query workload is needed."""
    axes = ends(df, dims)
    r = df.agg(F.count(F.lit(1)).alias("n"), *[F.min(a).cast("double") for a, _ in axes], *[F.max(b).cast("double") for _, b in axes]).first()
    n, d = r[0], len(dims)
    if box is None:
        box = Box(tuple(r[1 : 1 + d]), tuple(r[1 + d :])) if n else Box((0.0,) * d, (1.0,) * d)
    if num_parts is None:
        num_parts = max(1, math.ceil(summarize(df).nbytes / target_bytes))
    if kind in ("hash", "zorder", "hilbert"):
        return Partitioner(kind, box, dims, kind == "hash", num_parts, key=key)
    if kind == "grid":
        side = math.ceil(num_parts ** (1 / d) - 1e-9)
        grid = grid or (side,) * d
        return Partitioner(kind, box, dims, disjoint, math.prod(grid), grid=tuple(grid))
    pts, w = take_sample(df, dims, num_parts, n, seed, weights, box)
    tree, notes = Tree(), {}
    root, total = tree.add(), float(w.sum())
    if not len(pts):
        tree.leaf(root)
    elif kind == "str":
        build_str(tree, root, pts, w, num_parts)
    elif kind == "kdtree":
        build_kd(tree, root, pts, w, num_parts)
    elif kind == "quadtree":
        build_quad(tree, root, pts, w, total / num_parts, box.lo, box.hi)
    elif kind == "rtree":
        build_rtree(tree, root, pts, w, total / num_parts)
    elif kind == "rstar":
        build_rstar(tree, root, pts, w, total / (num_parts * (1 + min_ratio) / 2), min_ratio, notes)
    else:
        raise ValueError(f"kinds are {', '.join(KINDS)}")
    made = Partitioner(kind, box, dims, disjoint, tree.leaves, notes=notes, **tree.fields())
    return settle_cuts(df, made, pts, w, weights) if kind == "rstar" and n > len(pts) and tree.leaves > 1 else made


def slots(axis, cut, left, right, depth: int, place, edges):
    """For points, the number of edges of their node at that depth which they do not lie below, counted on over the nodes; -1 in a leaf above."""

    def run(*cols: pa.Array) -> pa.Array:
        at = np.stack([c.to_numpy(zero_copy_only=False).astype(float) for c in cols], axis=1)
        node, every = np.zeros(len(at), int), np.arange(len(at))
        for _ in range(depth):
            node = np.where(left[node] < 0, node, np.where(at[every, axis[node]] < cut[node], left[node], right[node]))
        v, k, out = at[every, axis[node]], place[node], np.full(len(at), -1)
        for j in np.unique(k[k >= 0]).tolist():
            own = k == j
            out[own] = j * (edges.shape[1] + 1) + np.searchsorted(edges[j], v[own], side="right")  # what is no number comes last
        return pa.array(out, pa.int64())

    return run


def settle_cuts(df: DataFrame, p: Partitioner, pts: np.ndarray, w: np.ndarray, weights: str) -> Partitioner:
    """The sample's tree with each cut moved to where all records divide as the sample did, in whole parts.

    A sample errs by more than the slack of a balanced cut. From the root on, a level's records are
    summed between edges along their node's axis, up to PASSES times, nearer and nearer to the cut:
    at most EDGES sums (64 a node) reach the driver at once.
    """
    axis, left, right = (np.array(x) for x in (p.axis, p.left, p.right))
    cut, leaf = np.array(p.cut, float), np.bincount(p.home(pts), w, p.parts)
    units = np.zeros(len(left))
    for i in range(len(left) - 1, -1, -1):  # children come after their node
        units[i] = max(1.0, round(leaf[p.pid[i]] / (leaf.sum() / p.parts))) if left[i] < 0 else units[left[i]] + units[right[i]]
    axes, d = ends(df, p.dims), len(p.dims)
    size = F.coalesce(F.col("nbytes"), F.lit(0)).cast("double") if weights == "bytes" else F.lit(1.0)
    rows = df.select(*[((F.col(a) + F.col(b)) / 2.0).cast("double").alias(f"c{i}") for i, (a, b) in enumerate(axes)], size.alias("w")).persist()
    level, lo, hi = [0], {0: list(p.box.lo)}, {0: list(p.box.hi)}
    depth = 0
    while level := [i for i in level if left[i] >= 0]:
        bins, place = max(64, EDGES // len(level)), np.full(len(left), -1)
        place[level] = np.arange(len(level))
        span = np.array([(lo[i][axis[i]], hi[i][axis[i]]) for i in level])
        for turn in range(PASSES):
            edges = np.linspace(span[:, 0], span[:, 1], bins + 1, axis=1)
            slot = F.arrow_udf(slots(axis, cut.copy(), left, right, depth, place, edges), "long")(*[F.col(f"c{i}") for i in range(d)])
            sums = np.zeros(len(level) * (bins + 2))
            for r in rows.groupBy(slot.alias("slot")).agg(F.sum("w").alias("w")).where("slot >= 0").collect():
                sums[r.slot] = r.w
            done = True
            for j, i in enumerate(level):
                c = np.cumsum(sums[j * (bins + 2) : (j + 1) * (bins + 2)])
                want, ahead = c[-1] * units[left[i]] / units[i], c[:-1]  # ahead[k]: below edge k
                k = int(np.argmin(np.abs(ahead - want)))
                if 0 < ahead[k] < c[-1]:
                    cut[i] = edges[j, k]
                done &= abs(ahead[k] - want) <= 1e-3 * c[-1] / units[i]
                near = int(np.clip(np.searchsorted(ahead, want, side="right") - 1, 0, bins - 1))
                span[j] = edges[j, near], edges[j, near + 1]
            if done:
                break
        for i in level:
            for side, bound, other in ((left[i], hi, lo), (right[i], lo, hi)):
                bound[side], other[side] = list(bound[i]), list(other[i])
                bound[side][axis[i]] = cut[i]
        level, depth = [x for i in level for x in (int(left[i]), int(right[i]))], depth + 1
    rows.unpersist()
    return replace(p, cut=tuple(cut.tolist()))


def refine_parts(df: DataFrame, coarse: Partitioner, each: int, min_ratio: float = RATIO, seed: int = 0) -> DataFrame:
    """Second level of a large layout: (pid, sub, lo, hi) cells that each coarse cell's own sample gives.

    For so many partitions that one sample would not fit the driver: every coarse cell is cut by a
    task of its own, which holds PER_PART * each sampled points of the cell, whatever the cell holds.
    """
    axes, want, bounds = ends(df, coarse.dims), PER_PART * each, coarse.cells
    d = len(axes)
    points = assign(df, coarse).select("pid", *[((F.col(a) + F.col(b)) / 2.0).alias(f"c{i}") for i, (a, b) in enumerate(axes)])
    sizes = points.groupBy(F.col("pid").alias("__p")).agg(F.count(F.lit(1)).alias("__n"))
    taken = points.join(F.broadcast(sizes), F.col("pid") == F.col("__p")).where(F.rand(seed) < F.lit(float(want)) / F.col("__n"))  # one row a coarse cell

    def run(key, table):
        pts = np.stack([table.column(f"c{i}").to_numpy() for i in range(d)], axis=1)
        tree = Tree()
        build_rstar(tree, tree.add(), pts, np.ones(len(pts)), len(pts) / (each * (1 + min_ratio) / 2), min_ratio, {})
        cells = Partitioner("rstar", coarse.box, coarse.dims, True, tree.leaves, **tree.fields()).cells
        low, high = bounds[key[0].as_py()]
        lo, hi = ([[f(x, y) for x, y in zip(c[k], own)] for c in cells] for k, own, f in ((0, low, max), (1, high, min)))
        return pa.table({"pid": pa.array([key[0].as_py()] * len(cells), pa.int32()), "sub": pa.array(range(len(cells)), pa.int32()), "lo": pa.array(lo, pa.list_(pa.float64())), "hi": pa.array(hi, pa.list_(pa.float64()))})

    return taken.groupBy("pid").applyInArrow(run, "pid int, sub int, lo array<double>, hi array<double>")


def assign_refined(df: DataFrame, coarse: Partitioner, cells: DataFrame) -> DataFrame:
    """Rows with `pid` of the coarse cell and `sub` of the fine one, by the cell that holds the centre.

    Fine cells meet the rows of their coarse cell alone, by an equi-join on it.
    """
    axes = ends(df, coarse.dims)
    single = Partitioner(coarse.kind, coarse.box, coarse.dims, False, coarse.parts, coarse.grid, coarse.axis, coarse.cut, coarse.left, coarse.right, coarse.pid, coarse.key)
    placed = assign(df, single)
    fine = cells.select(F.col("pid").alias("__p"), "sub", "lo", "hi")
    cond = F.col("pid") == F.col("__p")
    for i, (a, b) in enumerate(axes):
        mid = (F.col(a) + F.col(b)) / 2.0
        cond = cond & (mid >= F.col("lo")[i]) & (mid < F.col("hi")[i])
    return placed.join(fine, cond).drop("__p", "lo", "hi")


def stats_of(df: DataFrame, p: Partitioner, *by: Column) -> list:
    """True box, count and bytes of each partition (and of each value of `by`): so many rows reach the driver."""
    axes = ends(df, p.dims)
    size = F.col("nbytes") if "nbytes" in df.columns else F.octet_length("geom") if "geom" in df.columns else F.lit(32)
    return df.groupBy("pid", *by).agg(F.count(F.lit(1)).alias("n"), F.sum(size).cast("long").alias("b"), F.array(*[F.min(a).cast("double") for a, _ in axes]).alias("lo"), F.array(*[F.max(b).cast("double") for _, b in axes]).alias("hi")).orderBy("pid").collect()


def layout_from(rows: list, p: Partitioner) -> Layout:
    """The layout of partitions from their statistics; several rows of a partition are put together."""
    cells, own = p.cells, {}
    for r in rows:
        own.setdefault(r.pid, []).append(r)
    parts = tuple(Part(k, *(tuple(f(v) for v in zip(*(getattr(r, c) for r in rs))) for c, f in (("lo", min), ("hi", max))), sum(r.n for r in rs), sum(r.b or 0 for r in rs), *cells[k]) for k, rs in sorted(own.items()))
    fields = {k: getattr(p, k) for k in ("kind", "dims", "disjoint", "parts", "grid", "axis", "cut", "left", "right", "pid", "key")}
    return Layout(p.kind, p.dims, p.disjoint, parts, fields | {"lo": p.box.lo, "hi": p.box.hi})


def layout_of(df: DataFrame, p: Partitioner) -> Layout:
    """The layout of assigned rows: one row a partition reaches the driver."""
    return layout_from(stats_of(df, p), p)


def partitioner_of(layout: Layout) -> Partitioner:
    f = {k: tuple(v) if isinstance(v, list) else v for k, v in layout.partitioner.items()}
    return Partitioner(f["kind"], Box(f["lo"], f["hi"]), f["dims"], f["disjoint"], f["parts"], f["grid"], f["axis"], f["cut"], f["left"], f["right"], f["pid"], f["key"])


def partition_spatially(df: DataFrame, p: Partitioner) -> DataFrame:
    """Rows with pid, a task (and a file) for each partition, along a Hilbert curve inside it."""
    placed = assign(df, p)
    inner = Partitioner("hilbert", p.box, p.dims, False, 1)
    return placed.withColumn("__h", curve(placed, inner, 8)).repartitionById(max(1, p.parts), F.coalesce("pid", F.lit(0))).sortWithinPartitions("pid", "__h").drop("__h")


# Quality


def partition_quality(layout: Layout, block: int | None = None) -> dict[str, float]:
    """Block utilisation, balance, total area, margin, overlap, thinness and load spread."""
    parts = layout.parts
    if not parts:
        return {}
    b, n = np.array([p.nbytes for p in parts], float), np.array([p.n for p in parts], float)
    lo, hi = np.array([p.lo for p in parts]), np.array([p.hi for p in parts])
    side = hi - lo
    block = block or float(b.max())
    use = b / (np.ceil(b / block) * block)
    order = np.argsort(lo[:, 0], kind="stable")  # a box meets only those that start before it ends
    first, last, overlap = lo[order], hi[order], 0.0
    until = np.searchsorted(first[:, 0], last[:, 0])
    for i, end in enumerate(until.tolist()):
        both = np.minimum(last[i], last[i + 1 : end]) - np.maximum(first[i], first[i + 1 : end])
        overlap += float(np.prod(np.maximum(both, 0), axis=1).sum())
    with np.errstate(divide="ignore", invalid="ignore"):
        thin = np.where(side.min(axis=1) > 0, side.max(axis=1) / side.min(axis=1), np.nan)
    return {"parts": len(parts), "utilisation": float(use.mean()), "utilisation_p5": float(np.quantile(use, 0.05)), "share_over_95": float((use > 0.95).mean()), "balance": float(b.min() / b.max()) if b.max() else 1.0,
            "area": float(np.prod(side, axis=1).sum()), "margin": float(side.sum()), "overlap": overlap, "thinness": float(np.nanmean(thin)) if np.isfinite(thin).any() else 1.0,
            "std_n": float(n.std()), "std_bytes": float(b.std()), "blocks": float(np.ceil(b / block).sum()), "replication": float(n.sum())}

