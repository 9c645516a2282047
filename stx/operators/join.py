"""Spatial joins.

Candidate pairs come from an equi-join on cells with the box test as a residual, so Catalyst plans a
hash or sort-merge join and adaptive execution splits skewed cells; a reference point keeps each pair
once without a shuffle. Points and boxes never leave the JVM. Other geometries are refined by an Arrow
UDF after the box test; `local` chooses a sweep, loop or R-tree within cells instead.

Duplicates can arise whenever either side is replicated, so the reference point is tested against the
cells of every replicated side.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from stx.functions import geometry as G
from stx.functions.sql import cell, st
from stx.operators.areacounts import AreaCounts
from stx.operators.dataset import open_parts, read_layout
from stx.operators.partition import Partitioner, assign, build_partitioner, partitioner_of
from stx.operators.synopsis import bloom_build, bloom_probe, histogram, summarize
from stx.plans.planner import BROADCAST_BYTES, JoinPlan, plan_join
from stx.types import BOX, Box, Layout, Summary, box_columns

AXES = ("x", "y")
#: Rows of a side that a task of a local join holds at once; fuller cells are dealt into blocks.
CELL_ROWS = 200_000
#: Pairs of partitions whose table is broadcast; beyond it they meet by a shuffle join.
PAIR_ROWS = 1_000_000
#: One copied row costs as much as this many box tests; no axis has more fine cells than FINE_MOST.
COPY_TESTS, FINE_MOST = 100, 1024
#: Fine cells on an axis in which points are counted before their nearest are looked for.
KNN_CELLS = 256


def prefixed(df: DataFrame, p: str) -> DataFrame:
    return df.select(*[F.col(c).alias(f"{p}{c}") for c in df.columns])


def boxes_touch(slack: float = 0.0) -> Column:
    return (F.col("l_x0") <= F.col("r_x1") + slack) & (F.col("l_x1") + slack >= F.col("r_x0")) & (F.col("l_y0") <= F.col("r_y1") + slack) & (F.col("l_y1") + slack >= F.col("r_y0"))


def reference(slack: float = 0.0) -> dict[str, Column]:
    """Lower corner of the overlap of a pair's boxes (of the left and the widened right)."""
    return {"x": F.greatest("l_x0", F.col("r_x0") - slack), "y": F.greatest("l_y0", F.col("r_y0") - slack)}


def own_cell(p: Partitioner, ref: dict[str, Column]) -> Column:
    """The pid of a point's cell in a grid."""
    own = F.lit(0)
    for a, lo, s, n in zip(p.dims, p.box.lo, p.box.sides, p.grid):
        own = own * n + cell(ref[a], lo, (s / n) or 1.0, n)
    return own


def in_cell(df: DataFrame, layout: Layout, pid: str, ref: dict[str, Column]) -> DataFrame:
    """Rows whose reference point lies in their partition's half-open cell; the universe's outer sides count as inside."""
    p = partitioner_of(layout) if isinstance(layout, Layout) else layout
    if p.kind == "grid":
        return df.where(own_cell(p, ref) == F.col(pid))
    if not p.axis:
        return df
    cells = p.cells
    spark = df.sparkSession
    table = spark.createDataFrame([(i, *map(float, lo), *map(float, hi)) for i, (lo, hi) in enumerate(cells)], ", ".join(["__cp int", *[f"__clo_{a} double" for a in p.dims], *[f"__chi_{a} double" for a in p.dims]]))
    cond = F.col(pid) == F.col("__cp")
    for a in p.dims:
        cond = cond & (ref[a] >= F.col(f"__clo_{a}")) & (ref[a] < F.col(f"__chi_{a}"))
    return df.join(F.broadcast(table), cond).drop(*table.columns)  # one row a partition


# Refinement


def exact(predicate: str, distance: float = 0.0) -> Column:
    """The predicate on l_geom and r_geom, as an Arrow UDF that decodes each run of equal bytes once."""
    test = (lambda a, b: G.distance(a, b) <= distance) if predicate == "dwithin" else G.PREDICATES[predicate]

    def run(a: pa.Array, b: pa.Array) -> pa.Array:
        known: dict[bytes, G.Geom] = {}

        def get(w: bytes) -> G.Geom:
            if w not in known:
                if len(known) > 10_000:
                    known.clear()
                known[w] = G.from_wkb(w)
            return known[w]

        if predicate == "crosses":
            sure, out = G.segments_cross(a, b)
            rest = np.flatnonzero(~sure)
            left, right = a.take(pa.array(rest)).to_pylist(), b.take(pa.array(rest)).to_pylist()
            none = np.zeros(len(a), bool)
            for i, x, y in zip(rest.tolist(), left, right):
                none[i] = x is None or y is None
                out[i] = not none[i] and bool(test(get(x), get(y)))
            return pa.array(out, pa.bool_(), mask=none)
        left, right = a.to_pylist(), b.to_pylist()
        if predicate in ("intersects", "covers", "contains") and right and all(len(w) == 21 for w in right if w):
            return pa.array(points_in(left, right, get, predicate == "contains"))
        return pa.array([None if x is None or y is None else bool(test(get(x), get(y))) for x, y in zip(left, right)], pa.bool_())

    def points_in(left, right, get, strictly):
        """Many points against few geometries, geometry by geometry."""
        xy = np.array([(np.nan, np.nan) if w is None else np.frombuffer(w, "<f8", 2, 5) for w in right])
        out, rows = np.zeros(len(left), bool), {}
        for i, w in enumerate(left):
            rows.setdefault(w, []).append(i)
        for w, own in rows.items():
            if w is not None:
                out[own] = (G.interior_points if strictly else G.covered_points)(xy[own], get(w))
        return out.tolist()

    run.__annotations__ = {"a": pa.Array, "b": pa.Array, "return": pa.Array}
    return F.arrow_udf(run, T.BooleanType())("l_geom", "r_geom")


def split_pieces(df: DataFrame, threshold: int = 100, keep_whole: bool = True) -> DataFrame:
    """Each geometry as pieces of at most `threshold` vertices with their own boxes; the id stays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            take, parts = [], []
            for i, w in enumerate(b.column(at).to_pylist()):
                for g in G.quad_split(G.from_wkb(w), threshold) if w is not None else []:
                    if not g.empty:
                        take.append(i)
                        parts.append(g)
            rest = b.take(pa.array(take, pa.int64()))
            columns = {n: rest.column(n) for n in names}
            columns["geom"] = pa.array([G.to_wkb(g) for g in parts], pa.binary())
            for n, v in zip(BOX, zip(*(g.box() for g in parts)) if parts else [[]] * 4):
                columns[n] = pa.array(list(v), pa.float64())
            yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    if keep_whole:
        df = df.withColumn("__whole", F.col("geom"))
    at, names = df.columns.index("geom"), df.columns
    return df.mapInArrow(run, df.schema)


# Local joins within a cell


def sweep_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Plane sweep: index pairs of boxes (x0, y0, x1, y1) that meet, each once.

    Of two boxes the one that starts first finds the other among those that start before it ends.
    """
    out_i, out_j = [], []
    oa, ob = np.argsort(a[:, 0], kind="stable"), np.argsort(b[:, 0], kind="stable")
    xa, xb = a[oa], b[ob]
    for first, then, first_order, then_order, side, flip in ((xa, xb, oa, ob, "left", False), (xb, xa, ob, oa, "right", True)):
        lo = np.searchsorted(then[:, 0], first[:, 0], side=side)
        hi = np.searchsorted(then[:, 0], first[:, 2], side="right")
        n = np.maximum(hi - lo, 0)
        for s in range(0, len(first), 2048):
            k = n[s : s + 2048]
            i = np.repeat(np.arange(s, s + len(k)), k)
            j = np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k) + np.repeat(lo[s : s + 2048], k)
            ok = (first[i, 1] <= then[j, 3]) & (first[i, 3] >= then[j, 1])
            p, q = first_order[i[ok]], then_order[j[ok]]
            out_i.append(q if flip else p)
            out_j.append(p if flip else q)
    return np.concatenate(out_i), np.concatenate(out_j)


def loop_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    out = [[], []]
    for s in range(0, len(a), 512):
        p = a[s : s + 512, None]
        i, j = np.nonzero((p[..., 0] <= b[None, :, 2]) & (p[..., 2] >= b[None, :, 0]) & (p[..., 1] <= b[None, :, 3]) & (p[..., 3] >= b[None, :, 1]))
        out[0].append(i + s)
        out[1].append(j)
    return np.concatenate(out[0]) if out[0] else np.empty(0, int), np.concatenate(out[1]) if out[1] else np.empty(0, int)


class PackedTree:
    """An R-tree packed by sorting: arrays of node boxes by level, `fan` children a node."""

    def __init__(self, boxes: np.ndarray, fan: int = 16):
        self.fan = fan
        slabs = max(1, int(np.ceil(np.sqrt(len(boxes) / fan))))
        by_x = np.argsort(boxes[:, 0] + boxes[:, 2], kind="stable")
        size = max(1, -(-len(boxes) // slabs))
        self.order = np.concatenate([s[np.argsort(boxes[s, 1] + boxes[s, 3], kind="stable")] for s in np.split(by_x, range(size, len(by_x), size))]) if len(boxes) else by_x
        self.levels = [boxes[self.order]]
        while len(self.levels[-1]) > 1:
            low = self.levels[-1]
            cuts = np.arange(0, len(low), fan)
            self.levels.append(np.hstack((np.minimum.reduceat(low[:, :2], cuts), np.maximum.reduceat(low[:, 2:], cuts))))

    def probe(self, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(query, record) pairs that meet, by pairs of query and node level by level."""
        if not len(self.levels[0]):
            return np.empty(0, int), np.empty(0, int)
        who, node = np.arange(len(q)), np.zeros(len(q), int)
        for depth in range(len(self.levels) - 1, -1, -1):
            b = self.levels[depth][node]
            ok = (q[who, 0] <= b[:, 2]) & (q[who, 2] >= b[:, 0]) & (q[who, 1] <= b[:, 3]) & (q[who, 3] >= b[:, 1])
            who, node = who[ok], node[ok]
            if depth:
                child = node[:, None] * self.fan + np.arange(self.fan)[None]
                who = np.repeat(who, self.fan)
                real = child.ravel() < len(self.levels[depth - 1])
                who, node = who[real], child.ravel()[real]
        return who, self.order[node]


def local_pairs(local: str, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(a) or not len(b):
        return np.empty(0, int), np.empty(0, int)
    if local == "index":
        i, j = PackedTree(b).probe(a)
        return i, j
    return sweep_pairs(a, b) if local == "sweep" else loop_pairs(a, b)


@lru_cache(maxsize=10_000)
def point_test(wkb: bytes) -> G.PointTest:
    return G.PointTest(G.from_wkb(wkb))


@dataclass(frozen=True)
class PointRefine:
    """Geometries on the left against points on the right, tested where they meet: no geometry rides along with a pair.

    A cell's points are sorted once, and each geometry decoded once. Points within rounding of a
    boundary are settled by `edge(geometry's row, points' rows)`, if given, else by the plain test.
    A point lies in one cell, so pieces of a record (`pieces`) meet it in one group and count once.
    Where cells would hold too many points, `fine` cells part them, and the geometries with them.
    To count, points are not looked at but beside edges (`AreaCounts`), unless a geometry is of another kind.
    """

    pieces: bool = False
    count: bool = False
    edge: Callable[[dict, pa.Table], np.ndarray] | None = None
    fine: tuple[Box, int] | None = None

    def counts(self, a: pa.Table, b: pa.Table) -> pa.Table:
        """(l_fid, n) of the geometries or, of pieces, the records that meet points."""
        rec = np.arange(len(a))
        if self.pieces:
            rec = np.unique(pc.fill_null(a.column("l_fid").combine_chunks().dictionary_encode().indices, -1).to_numpy(zero_copy_only=False), return_inverse=True)[1]
        n = int(rec.max()) + 1
        rows = np.argsort(rec, kind="stable")
        first = np.searchsorted(rec[rows], np.arange(n + 1))

        def settle(r: int, at: np.ndarray) -> np.ndarray:
            own, points = rows[first[r] : first[r + 1]], b.take(pa.array(at))
            if self.edge is not None:
                return self.edge(a.slice(own[0], 1).to_pylist()[0], points)
            pts = np.stack([points.column(f"r_{c}").to_numpy().astype(float) for c in AXES], axis=1)
            return np.any([G.covered_points(pts, point_test(w).g) for w in a.column("l_geom").take(pa.array(own)).to_pylist()], axis=0)

        x, y = (b.column(f"r_{c}").to_numpy().astype(float) for c in AXES)
        found, others = AreaCounts(a.column("l_geom"), rec, n).count(x, y, settle)
        if len(others):
            own = np.flatnonzero(np.isin(rec, others))
            for row, at in self.hits(a.take(pa.array(own)).append_column("__rec", pa.array(rec[own])), b):
                found[row["__rec"]] = len(at)
        met = np.flatnonzero(found)
        return pa.table({"l_fid": a.column("l_fid").take(pa.array(rows[first[met]])), "n": pa.array(found[met])})

    def hits(self, a: pa.Table, b: pa.Table) -> Iterator[tuple[dict, np.ndarray]]:
        """(row of a geometry, places of its points), for each geometry or, of pieces, each record."""
        x, y = (b.column(f"r_{c}").to_numpy().astype(float) for c in AXES)
        order = np.argsort(x, kind="stable")
        pts = np.stack((x[order], y[order]), axis=1)
        rows: dict = {}
        for n, row in enumerate(a.to_pylist()):
            if row["l_geom"] is not None:
                rows.setdefault(row["l_fid"] if self.pieces else n, []).append(row)
        for own in rows.values():
            found = [self.covered(row, pts, order, b) for row in own]
            at = np.unique(np.concatenate(found)) if len(found) > 1 else found[0]
            if len(at):
                yield own[0], at

    def covered(self, row: dict, pts: np.ndarray, order: np.ndarray, b: pa.Table) -> np.ndarray:
        x0, y0, x1, y1 = (row[f"l_{c}"] for c in BOX)
        slack = G.PointTest.NEAR * max(1.0, *map(abs, (x0, y0, x1, y1)))
        lo, hi = np.searchsorted(pts[:, 0], x0 - slack), np.searchsorted(pts[:, 0], x1 + slack, side="right")
        at = lo + np.flatnonzero((pts[lo:hi, 1] >= y0 - slack) & (pts[lo:hi, 1] <= y1 + slack))
        if not len(at):
            return at
        test = point_test(row["l_geom"])
        inside, doubt = test(pts[at])
        if doubt.any():
            d = np.flatnonzero(doubt)
            inside[d] = G.covered_points(pts[at[d]], test.g) if self.edge is None else self.edge(row, b.take(pa.array(order[at[d]])))
        return order[at[inside]]


def refine_points(left: DataFrame, right: DataFrame, key: str, how: PointRefine) -> DataFrame:
    """Refined pairs of a cell's geometries and points, without geometries; to count, (l_fid, n) by cell."""
    if how.fine:
        left, right, key = keyed_by_fine_cells(left, right, key, how.fine)
    if how.count:  # a point's box says what x and y say
        right = right.drop(*[f"r_{c}" for c in BOX])
    left, right = spread_hot(left, right, key, CELL_ROWS, ("fid",))
    groups = [f"{{}}_{key}", "__i", "__j"]
    a_names = [c for c in left.columns if c not in ("l_geom", "l___whole", "__i", "__j")]
    b_names = [c for c in right.columns if c not in ("__i", "__j")]
    schema = T.StructType([*[left.schema[c] for c in a_names], *[right.schema[c] for c in b_names]])
    if how.count:
        schema = T.StructType([left.schema["l_fid"], T.StructField("n", T.LongType())])

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        if how.count:
            return how.counts(a, b) if len(a) and len(b) else pa.table({"l_fid": a.column("l_fid").slice(0, 0), "n": pa.array([], pa.int64())})
        found = list(how.hits(a, b)) if len(a) and len(b) else []
        rows = pa.Table.from_pylist([{c: r[c] for c in a_names} for r, _ in found], schema=pa.schema([a.schema.field(c) for c in a_names]))
        x = rows.take(pa.array(np.repeat(np.arange(len(found)), [len(at) for _, at in found]), pa.int64()))
        y = b.select(b_names).take(pa.array(np.concatenate([np.empty(0, int), *[at for _, at in found]]), pa.int64()))
        return pa.Table.from_arrays([*x.columns, *y.columns], names=[*a_names, *b_names])

    return left.groupBy(*[g.format("l") for g in groups]).cogroup(right.groupBy(*[g.format("r") for g in groups])).applyInArrow(run, schema)


@dataclass(frozen=True)
class PointSweep(PointRefine):
    """Ids of boxes on the left and of points on the right that meet: no box and no point rides along with a pair.

    A cell's points are ordered by bands of y and, within a band, by x; a box takes a run of each band
    that it meets.
    """

    def pairs(self, left: DataFrame, right: DataFrame, key: str) -> DataFrame:
        if self.fine:
            left, right, key = keyed_by_fine_cells(left, right, key, self.fine)
        left, right = spread_hot(left.select("l_fid", *[f"l_{c}" for c in BOX], f"l_{key}"), right.select("r_fid", "r_x", "r_y", f"r_{key}"), key, CELL_ROWS, ("fid",))

        def run(a: pa.Table, b: pa.Table) -> pa.Table:
            box, at = ([t.column(c).to_numpy().astype(float) for c in names] for t, names in ((a, [f"l_{c}" for c in BOX]), (b, ["r_x", "r_y"])))
            i, j = band_pairs(*box, *at) if len(a) and len(b) else (np.empty(0, int),) * 2
            return pa.table({"l_fid": a.column("l_fid").take(pa.array(i)), "r_fid": b.column("r_fid").take(pa.array(j))})

        schema = T.StructType([left.schema["l_fid"], right.schema["r_fid"]])
        return left.groupBy(f"l_{key}", "__i", "__j").cogroup(right.groupBy(f"r_{key}", "__i", "__j")).applyInArrow(run, schema)


def band_pairs(x0, y0, x1, y1, x, y) -> tuple[np.ndarray, np.ndarray]:
    """(box, point) for all points that lie in boxes, edges included."""
    none, out_i, out_j = np.empty(0, int), [], []
    keep = np.flatnonzero(~(np.isnan(x) | np.isnan(y)))
    if not len(keep):
        return none, none
    keep = keep[np.argsort(x[keep], kind="stable")]
    x, y = x[keep], y[keep]
    low, high = y.min(), y.max()
    own = np.flatnonzero((y0 <= high) & (y1 >= low) & (x0 <= x[-1]) & (x1 >= x[0]))
    if not len(own):
        return none, none
    bottom, top = np.maximum(y0[own], low), np.minimum(y1[own], high)
    height = max(float((top - bottom).mean()), float(high - low) / 1024) or 1.0
    band = lambda v: np.floor((v - low) / height).astype(int)
    first, n, wide = band(bottom), band(top) - band(bottom) + 1, len(x) + 1
    place = band(y) * wide + np.arange(len(x))
    order = np.argsort(place, kind="stable")
    place = place[order]
    i = np.repeat(np.arange(len(own)), n)
    row = (first[i] + np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n)) * wide
    lo, hi = (np.searchsorted(place, row + np.searchsorted(x, v[own], side=side)[i]) for v, side in ((x0, "left"), (x1, "right")))
    k = np.maximum(hi - lo, 0)
    cuts = np.unique([0, *np.searchsorted(np.cumsum(k), np.arange(1 << 21, k.sum(), 1 << 21)).tolist(), len(k)])
    for s, e in zip(cuts[:-1], cuts[1:]):
        m = k[s:e]
        box = np.repeat(own[i[s:e]], m)
        at = order[np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m) + np.repeat(lo[s:e], m)]
        ok = (y[at] >= y0[box]) & (y[at] <= y1[box])
        out_i.append(box[ok])
        out_j.append(keep[at[ok]])
    return np.concatenate([none, *out_i]), np.concatenate([none, *out_j])


def spread_hot(left: DataFrame, right: DataFrame, key: str, most: int, by: tuple[str, ...] = ("fid", *BOX)) -> tuple[DataFrame, DataFrame]:
    """Both sides with `__i` and `__j`: cells of more than `most` rows on a side are dealt into blocks,
    and each block of one side meets each of the other, so that a task holds one block of each. Such cells are
    broadcast: a cell has `most` rows, so that there are no more of them than rows by `most`."""
    n = left.groupBy(F.col(f"l_{key}").alias("__hot")).agg(F.count(F.lit(1)).alias("__n"), F.lit(0).cast("long").alias("__m"))
    m = right.groupBy(F.col(f"r_{key}").alias("__hot")).agg(F.lit(0).cast("long").alias("__n"), F.count(F.lit(1)).alias("__m"))
    blocks = n.union(m).groupBy("__hot").agg(*[F.ceil(F.sum(c) / most).cast("int").alias(c) for c in ("__n", "__m")])
    hot = blocks.where("(__n > 1 AND __m > 0) OR (__m > 1 AND __n > 0)").select("__hot", F.greatest("__n", F.lit(1)).alias("__n"), F.greatest("__m", F.lit(1)).alias("__m"))
    out = []
    for df, side, own, other, i, j in ((left, "l", "__n", "__m", "__i", "__j"), (right, "r", "__m", "__n", "__j", "__i")):
        d = df.join(F.broadcast(hot), F.col(f"{side}_{key}") == F.col("__hot"), "left")
        d = d.withColumn(i, F.pmod(F.xxhash64(*[f"{side}_{c}" for c in by]), F.coalesce(own, F.lit(1))).cast("int"))
        out.append(d.withColumn(j, F.explode(F.sequence(F.lit(0), F.coalesce(other, F.lit(1)) - 1))).drop("__hot", "__n", "__m"))
    return out[0], out[1]


def join_cost(sums: tuple[Summary, Summary], box: Box, n: tuple[int, int]) -> float:
    """Box tests that a grid of n cells costs, copies counted as tests, where records lie evenly."""
    copies = [s.n * math.prod(1 + m * k / (w or 1.0) for m, k, w in zip(s.mean_sides, n, box.sides)) for s in sums]
    return COPY_TESTS * sum(copies) + copies[0] * copies[1] / math.prod(n)


def fine_grid(sums: tuple[Summary, Summary], box: Box, cells: int = 1) -> tuple[Box, int] | None:
    """Cells within cells: the square grid of least cost over the box, or None where `cells` parts already do.

    A cell of a join may hold so many records of both sides that their pairs are the work; those of
    one fine cell alone are tested.
    """
    best = min((1 << k for k in range(FINE_MOST.bit_length())), key=lambda k: join_cost(sums, box, (k, k)))
    side = max(1, math.isqrt(cells))
    return (box, best) if best > side and 2 * join_cost(sums, box, (best, best)) < join_cost(sums, box, (side, side)) else None


def in_fine_cells(df: DataFrame, side: str, fine: tuple[Box, int], slack: float) -> DataFrame:
    """The rows, once for each fine cell that they meet: `f0 f1` is their first cell, `c0 c1` the row's own."""
    box, n = fine
    for k, (a, lo, width) in enumerate(zip(AXES, box.lo, box.sides)):
        ends = (F.nanvl(v.cast("double"), F.lit(math.inf)) for v in (F.col(f"{side}_{a}0") - slack, F.col(f"{side}_{a}1") + slack))  # what is no number is above all
        first, last = (cell(v, lo, (width / n) or 1.0, n) for v in ends)
        point = f"{side}_{a}" in df.columns and not slack
        df = df.withColumn(f"{side}__f{k}", first).withColumn(f"{side}__c{k}", first if point else F.explode(F.sequence(first, last)))
    return df


def keyed_by_fine_cells(left: DataFrame, right: DataFrame, key: str, fine: tuple[Box, int]) -> tuple[DataFrame, DataFrame, str]:
    """Both sides by fine cells within the cells of a key, and the name of that finer key; points on the right have no copies."""
    sides = [in_fine_cells(df, s, fine, 0.0).withColumn(f"{s}___fine", F.xxhash64(f"{s}_{key}", f"{s}__c0", f"{s}__c1")).drop(*[f"{s}__{c}{k}" for c in "fc" for k in (0, 1)]) for df, s in ((left, "l"), (right, "r"))]
    return *sides, "__fine"


def pair_in_cells(left: DataFrame, right: DataFrame, key: str, local: str | PointRefine, slack: float, small: int | None = None, fine: tuple[Box, int] | None = None) -> DataFrame:
    """Pairs of rows whose boxes meet and whose cell is the same; `small` names a side (0 or 1) to broadcast.

    With `fine`, only rows of the same fine cell are compared, and a pair is taken in the fine cell
    of the lower corner of its overlap.
    """
    if isinstance(local, PointSweep):
        return local.pairs(left, right, key)
    if isinstance(local, PointRefine):
        return refine_points(left, right, key, local)
    if fine and small is None:
        width = len(left.columns), len(right.columns)
        left, right = in_fine_cells(left, "l", fine, 0.0), in_fine_cells(right, "r", fine, slack)
        first = [(F.col(f"l__c{k}") == F.greatest(f"l__f{k}", f"r__f{k}")) for k in (0, 1)]
        if local == "column":
            same = [F.col(f"l_{c}") == F.col(f"r_{c}") for c in (key, "_c0", "_c1")]
            # Spark guesses a side's size without its copies, and would send what it takes for small to the driver whole
            pairs = left.hint("merge").join(right.hint("merge"), same[0] & same[1] & same[2] & first[0] & first[1] & boxes_touch(slack))
        else:
            joint = lambda side: F.xxhash64(*[f"{side}_{c}" for c in (key, "_c0", "_c1")])
            pairs = pair_in_cells(left.withColumn("l___fine", joint("l")), right.withColumn("r___fine", joint("r")), "__fine", local, slack)
            pairs = pairs.where((F.col(f"l_{key}") == F.col(f"r_{key}")) & (F.col("l__c0") == F.col("r__c0")) & (F.col("l__c1") == F.col("r__c1")) & first[0] & first[1])
        return pairs.select(*[F.col(c) for c in (*left.columns[: width[0]], *right.columns[: width[1]])])
    if local == "column" or small is not None:
        left, right = (F.broadcast(d) if small == k else d for k, d in enumerate((left, right)))
        return left.join(right, (F.col(f"l_{key}") == F.col(f"r_{key}")) & boxes_touch(slack))
    left, right = spread_hot(left, right, key, CELL_ROWS)
    schema = T.StructType([*left.schema.fields, *right.drop("__i", "__j").schema.fields])
    names, width = schema.fieldNames(), len(right.columns) - 2

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        p = np.stack([a.column(f"l_{c}").to_numpy() for c in BOX], axis=1)
        q = np.stack([b.column(f"r_{c}").to_numpy() for c in BOX], axis=1) + np.array([-slack, -slack, slack, slack])
        i, j = local_pairs(local, p, q)
        x, y = a.take(pa.array(i)), b.take(pa.array(j))
        return pa.Table.from_arrays([*x.columns, *y.columns[:width]], names=names)

    own = [right[c] for c in right.columns if c not in ("__i", "__j")]
    right = right.select(*own, "__i", "__j")
    return left.groupBy(f"l_{key}", "__i", "__j").cogroup(right.groupBy(f"r_{key}", "__i", "__j")).applyInArrow(run, schema).drop("__i", "__j")


# The join


def partition_pairs(a: Layout, b: Layout) -> list[tuple[int, int]]:
    """Partitions of two layouts whose true boxes meet."""
    lo_a, hi_a = np.array([p.lo for p in a.parts]), np.array([p.hi for p in a.parts])
    lo_b, hi_b = np.array([p.lo for p in b.parts]), np.array([p.hi for p in b.parts])
    if not len(lo_a) or not len(lo_b):
        return []
    i, j = sweep_pairs(np.hstack((lo_a[:, :2], hi_a[:, :2])), np.hstack((lo_b[:, :2], hi_b[:, :2])))
    return sorted((a.parts[m].pid, b.parts[n].pid) for m, n in zip(i.tolist(), j.tolist()))


def replicated(layout: Layout | Partitioner, df: DataFrame) -> bool:
    """Whether records of a layout can have copies: boxes in disjoint cells."""
    return layout.disjoint and layout.kind not in ("hash", "zorder", "hilbert") and (isinstance(layout, Partitioner) or "x" not in df.columns)


def join_spatial(left: DataFrame, right: DataFrame, predicate: str = "intersects", *, strategy: str = "auto", layout_left: Layout | None = None, layout_right: Layout | None = None, refine: str = "auto", local: str = "column",
                 dedup: str = "auto", distance: float = 0.0, grid: tuple[int, int] | None = None, threshold: int = 100, prefilter: bool = False, summaries: tuple[Summary, Summary] | None = None, box: Box | None = None, box_only: bool | None = None, keep_geom: bool = True, edge: Callable | None = None, count: bool = False, ids: bool = False, broadcast_bytes: int = BROADCAST_BYTES, skew_bytes: int = 1 << 30) -> DataFrame:
    """Pairs of records: columns l_* and r_*.

    Both inputs have fid and a box (or x, y). A `geom` column on both sides brings the exact test;
    without it, or with box_only, boxes decide. `dwithin` takes `distance`. Inputs with a layout carry
    its pid. `disjoint` is an anti-join of `intersects` for whoever wants it: `join_anti`.

    Summaries are taken from the caller or by a scan of both sides. With a named strategy, `box` (an
    extent that holds every meeting point, such as that of one side) spares the scans.

    Geometries on the left that meet points on the right are refined within cells (`PointRefine`, with
    its `edge`; with `count` as (l_fid, n) by cell) unless keep_geom asks for geometries with each pair.

    With `ids`, (l_fid, r_fid) alone is wanted: boxes on the left and points on the right are then swept within cells (`PointSweep`).
    """
    slack = distance * (1 + 1e-9) if predicate == "dwithin" else 0.0  # a hair more for candidates: sums round otherwise than differences
    a, b = box_columns(left), box_columns(right)
    if summaries is None and box is not None and strategy not in ("auto", "broadcast"):
        summaries = (Summary(1, box, 0, 1, (0.0, 0.0)),) * 2
    sums = summaries or (summarize(a), summarize(b))
    skew = None
    if strategy == "auto" and not (layout_left or layout_right) and min(s.nbytes for s in sums) > skew_bytes:
        h = histogram(a, (64, 64), sums[0].box).agg(F.max("w") / F.avg("w")).first()
        skew = float(h[0] or 1.0)
    plan = plan_join(*sums, layout_left, layout_right, strategy=strategy, refine=refine, skew=skew, grid=grid, broadcast_bytes=broadcast_bytes, predicate=predicate, slack=slack)
    has_geom = "geom" in a.columns or "geom" in b.columns
    if box_only is None:
        box_only = not has_geom
    if not box_only and not keep_geom and predicate in ("intersects", "covers") and "geom" in a.columns and "x" in b.columns and "geom" not in b.columns and plan.strategy in ("grid", "repartition", "index"):
        if plan.quadsplit[0]:
            a = split_pieces(a, threshold, False)
        return run_plan(plan, a, b, layout_left, layout_right, PointRefine(plan.quadsplit[0], count, edge, cells_of_points(plan, sums[1].n, layout_left, layout_right)), slack, prefilter, dedup, sums)
    if not box_only:
        a, b = (d if "geom" in d.columns else d.withColumn("geom", st("ST_Point", "x", "y") if "x" in d.columns else st("ST_MakeBox", *BOX)) for d in (a, b))
    if ids and box_only and not slack and predicate in ("intersects", "covers") and "x0" in left.columns and "x0" not in right.columns and plan.strategy in ("grid", "repartition", "index"):
        return run_plan(plan, a, b, layout_left, layout_right, PointSweep(fine=cells_of_points(plan, sums[1].n, layout_left, layout_right)), slack, prefilter, dedup, sums).select("l_fid", "r_fid")
    pieces = False
    if not box_only:
        for side, wanted in enumerate(plan.quadsplit):
            if wanted:
                a, b = (split_pieces(a, threshold, keep_geom), b) if side == 0 else (a, split_pieces(b, threshold, keep_geom))
                pieces = True
    pairs = run_plan(plan, a, b, layout_left, layout_right, local, slack, prefilter, dedup, sums)
    if not box_only:
        pairs = pairs.where(exact(predicate, distance))
    if predicate == "dwithin" and box_only:
        dx = F.greatest(F.col("l_x0") - F.col("r_x1"), F.col("r_x0") - F.col("l_x1"), F.lit(0.0))
        dy = F.greatest(F.col("l_y0") - F.col("r_y1"), F.col("r_y0") - F.col("l_y1"), F.lit(0.0))
        pairs = pairs.where(dx * dx + dy * dy <= F.lit(distance * distance))
    once = plan.strategy not in ("index", "repartition") and ("x0" not in left.columns or ("x0" not in right.columns and not slack))
    if pieces or (dedup == "distinct" and not once):  # a point lies in one cell, where each of its pairs is met once
        pairs = pairs.dropDuplicates(["l_fid", "r_fid"])
        for side in ("l", "r"):
            if f"{side}___whole" in pairs.columns:
                pairs = pairs.withColumn(f"{side}_geom", F.col(f"{side}___whole")).drop(f"{side}___whole")
    return pairs


def cells_of_points(plan: JoinPlan, points: int, la: Layout | None, lb: Layout | None) -> tuple[Box, int] | None:
    """Fine cells of about CELL_ROWS points, or None where the cells of the plan are as many."""
    cells = {"index": lambda: len(la.parts), "repartition": lambda: len((la or lb).parts), "grid": lambda: math.prod(plan.grid)}[plan.strategy]()
    side = 1 << max(0, math.ceil(math.log2(max(1.0, points / CELL_ROWS)) / 2))
    return (plan.box, min(side, FINE_MOST)) if side * side > cells else None


def run_plan(plan: JoinPlan, a: DataFrame, b: DataFrame, la: Layout | None, lb: Layout | None, local: str, slack: float, prefilter: bool, dedup: str, sums: tuple[Summary, Summary]) -> DataFrame:
    once = dedup != "distinct"
    if plan.strategy == "empty":
        return prefixed(a, "l_").limit(0).crossJoin(prefixed(b, "r_").limit(0))
    if plan.strategy == "nested":
        return nested_join(prefixed(a, "l_"), prefixed(b, "r_"), slack, fine_grid(sums, plan.box))
    if plan.strategy == "index":
        return index_join(a, b, la, lb, local, slack, once, fine_grid(sums, plan.box, min(len(la.parts), len(lb.parts))))
    if plan.strategy == "repartition":
        return repartition_join(a, b, la, lb, local, slack, once, fine_grid(sums, plan.box, len((la or lb).parts)))
    wide = Box(tuple(v - slack for v in plan.box.lo), tuple(v + slack for v in plan.box.hi))
    if plan.strategy == "quadtree_rtree":
        cells = build_partitioner(a, "quadtree", num_parts=max(16, plan.grid[0] * plan.grid[1]), box=wide)
        local = "index"
    elif plan.cells == "rstar":
        cells = build_partitioner(a, "rstar", num_parts=max(16, plan.grid[0] * plan.grid[1]), box=wide)
    else:
        n = broadcast_grid(min(sums, key=lambda x: x.nbytes), wide) if plan.strategy == "broadcast" else plan.grid
        cells = Partitioner("grid", wide, AXES, True, n[0] * n[1], grid=tuple(n))
    small = None if plan.strategy != "broadcast" else int(sums[1].nbytes < sums[0].nbytes)
    return merge_join(a, b, cells, local, slack, once, prefilter, small=small, fine=fine_grid(sums, wide, cells.parts))


def nested_join(left: DataFrame, right: DataFrame, slack: float, fine: tuple[Box, int] | None) -> DataFrame:
    """Every record against every other; where that is more work than copies in fine cells, those of the same fine cell alone."""
    if fine is None:
        return left.crossJoin(right).where(boxes_touch(slack))
    whole = [F.lit(0).alias("l_pid"), F.lit(0).alias("r_pid")]
    return pair_in_cells(left.select("*", whole[0]), right.select("*", whole[1]), "pid", "column", slack, fine=fine).drop("l_pid", "r_pid")


def broadcast_grid(small: Summary, box: Box) -> tuple[int, int]:
    """Cells for a broadcast side: about one a record, but so large that its records are copied twice each at most."""
    side = max(1, min(256, math.isqrt(max(1, small.n))))
    while side > 1 and math.prod(1 + s * side / (w or 1.0) for s, w in zip(small.mean_sides, box.sides)) > 2:
        side //= 2
    return side, side


def place(df: DataFrame, cells: Partitioner, slack: float, inside: bool = True) -> DataFrame:
    if not slack:
        return assign(df.drop("pid"), cells, only_inside=inside)
    keep = df.drop("pid").withColumns({f"__k{c}": F.col(c) for c in BOX})
    keep = keep.withColumns({"x0": F.col("x0") - slack, "y0": F.col("y0") - slack, "x1": F.col("x1") + slack, "y1": F.col("y1") + slack})
    out = assign(keep, cells, only_inside=inside)
    return out.withColumns({c: F.col(f"__k{c}") for c in BOX}).drop(*[f"__k{c}" for c in BOX])


def merge_join(a: DataFrame, b: DataFrame, cells: Partitioner, local: str, slack: float, once: bool, prefilter: bool = False, small: int | None = None, fine: tuple[Box, int] | None = None) -> DataFrame:
    """Both sides in one set of disjoint cells; records outside the common extent go first."""
    p, q = place(a, cells, 0.0), place(b, cells, slack)
    if prefilter:  # a Bloom filter of the cells that the other side uses; its size follows the number of cells
        p = bloom_probe(p, "pid", bloom_build(q.select("pid").distinct(), "pid", max(1, cells.parts)))
    p, q = prefixed(p, "l_"), prefixed(q, "r_")
    pairs = pair_in_cells(p, q, "pid", local, slack, small, fine)
    if once and not isinstance(local, PointRefine):  # there a point lies in its own cell alone
        pairs = in_cell(pairs, cells, "l_pid", reference(slack))
    return pairs.drop("l_pid", "r_pid")


def index_join(a: DataFrame, b: DataFrame, la: Layout, lb: Layout, local: str, slack: float, once: bool, fine: tuple[Box, int] | None = None) -> DataFrame:
    """Both sides laid out: each partition meets the partitions its box meets.

    Layouts of one partitioner meet by their cell alone.
    """
    p, q = prefixed(a, "l_"), prefixed(b, "r_")
    if la.partitioner == lb.partitioner and not slack and la.disjoint and la.kind not in ("hash", "zorder", "hilbert"):
        pairs = pair_in_cells(p, q, "pid", local, slack, fine=fine)
        return in_cell(pairs, la, "l_pid", reference()).drop("l_pid", "r_pid") if once and not isinstance(local, PointRefine) else pairs.drop("l_pid", "r_pid")
    spark = a.sparkSession
    grown = widened(lb, slack)
    found = partition_pairs(la, grown)
    ends = {x.pid: (*map(float, x.lo[:2]), *map(float, x.hi[:2])) for x in grown.parts}
    meet = spark.createDataFrame([(i, j, n, *ends[j]) for n, (i, j) in enumerate(found)], "i int, j int, task int, " + ", ".join(f"__{c} double" for c in BOX))
    hint = F.broadcast if len(found) <= PAIR_ROWS else (lambda d: d)
    p = p.join(hint(meet.select(F.col("i").alias("l_pid"), F.col("task").alias("l_task"), *[f"__{c}" for c in BOX])), "l_pid")
    p = p.where("l_x0 <= __x1 AND l_x1 >= __x0 AND l_y0 <= __y1 AND l_y1 >= __y0").drop(*[f"__{c}" for c in BOX])  # only where some right record may be met
    q = q.join(hint(meet.select(F.col("j").alias("r_pid"), F.col("task").alias("r_task"))), "r_pid")
    if isinstance(local, PointRefine) and replicated(la, a):  # a point goes on in the one left partition whose cell holds it
        at = hint(meet.select(F.col("i").alias("__at"), F.col("task").alias("__task")))
        q = in_cell(q.join(at, F.col("r_task") == F.col("__task")).drop("__task"), la, "__at", {v: F.col(f"r_{v}") for v in AXES}).drop("__at")
        return pair_in_cells(p, q, "task", local, slack).drop("l_pid", "r_pid", "l_task", "r_task")
    pairs = pair_in_cells(p, q, "task", local, slack, fine=fine)
    if once and slack:  # the widened overlap need not lie in a cell of the right side
        return pairs.drop("l_pid", "r_pid", "l_task", "r_task").dropDuplicates(["l_fid", "r_fid"])
    if once:  # on every side that has copies
        if replicated(la, a):
            pairs = in_cell(pairs, la, "l_pid", reference(slack))
        if replicated(lb, b):
            pairs = in_cell(pairs, lb, "r_pid", reference(slack))
    return pairs.drop("l_pid", "r_pid", "l_task", "r_task")


def repartition_join(a: DataFrame, b: DataFrame, la: Layout | None, lb: Layout | None, local: str, slack: float, once: bool, fine: tuple[Box, int] | None = None) -> DataFrame:
    """One side laid out: the other is placed in its cells."""
    known = la or lb
    cells = partitioner_of(known)
    if not cells.disjoint or cells.kind in ("hash", "zorder", "hilbert"):
        raise ValueError("a repartition join needs a layout of disjoint cells")
    if la:
        p, q = a, place(b, cells, slack, inside=False)
    else:
        p, q = place(a, cells, slack, inside=False), b
    pairs = pair_in_cells(prefixed(p, "l_"), prefixed(q, "r_"), "pid", local, slack, fine=fine)
    ref = reference(slack) if la else {"x": F.greatest(F.col("l_x0") - slack, "r_x0"), "y": F.greatest(F.col("l_y0") - slack, "r_y0")}
    return (in_cell(pairs, cells, "l_pid", ref) if once and not isinstance(local, PointRefine) else pairs).drop("l_pid", "r_pid")


def join_datasets(spark: SparkSession, left: str, right: str, predicate: str = "intersects", **options) -> DataFrame:
    """An index join of two saved datasets that opens only the files of partitions that meet.

    The pairs of partitions come from the manifests alone; rows of a pair meet in one task.
    """
    la, lb = read_layout(spark, left), read_layout(spark, right)
    slack = options.get("distance", 0.0) if predicate == "dwithin" else 0.0
    found = partition_pairs(la, widened(lb, slack))
    a, b = (open_parts(spark, path, sorted({x[k] for x in found})) for k, path in enumerate((left, right)))
    sums = tuple(Summary(x.n, x.box, x.nbytes, x.n, summarize(box_columns(d)).mean_sides) for x, d in ((la, a), (lb, b)))
    return join_spatial(a, b, predicate, strategy="index", layout_left=la, layout_right=lb, **{"summaries": sums, **options})


def widened(layout: Layout, slack: float) -> Layout:
    if not slack:
        return layout
    parts = tuple(type(x)(x.pid, tuple(v - slack for v in x.lo), tuple(v + slack for v in x.hi), x.n, x.nbytes, x.cell_lo, x.cell_hi) for x in layout.parts)
    return Layout(layout.kind, layout.dims, layout.disjoint, parts, layout.partitioner)


# Forms of the join


def join_count(left: DataFrame, right: DataFrame, **options) -> DataFrame:
    """(l_fid, n): how many right records each left record meets (those that meet some)."""
    options.setdefault("keep_geom", False)  # whole geometries would ride along with every pair
    pairs = join_spatial(left, right, count=True, **options)
    return pairs.groupBy("l_fid").agg((F.sum("n") if pairs.columns == ["l_fid", "n"] else F.count(F.lit(1))).alias("n"))


def join_left_count(left: DataFrame, right: DataFrame, **options) -> DataFrame:
    """(fid, n) for every left record, with 0 where none is met."""
    n = join_count(left, right, **options)
    return left.select("fid").join(n, F.col("fid") == F.col("l_fid"), "left").select("fid", F.coalesce("n", F.lit(0)).alias("n"))


def join_semi(left: DataFrame, right: DataFrame, **options) -> DataFrame:
    return left.join(met(left, right, **options), F.col("fid") == F.col("__m"), "left_semi")


def join_anti(left: DataFrame, right: DataFrame, **options) -> DataFrame:
    return left.join(met(left, right, **options), F.col("fid") == F.col("__m"), "left_anti")


def met(left: DataFrame, right: DataFrame, **options) -> DataFrame:
    """(__m): ids of left records that meet some right one, repeats included."""
    return join_spatial(left, right, count=True, **{"keep_geom": False, **options}).select(F.col("l_fid").alias("__m"))


def join_self(df: DataFrame, **options) -> DataFrame:
    return join_spatial(df, df, **options).where("l_fid < r_fid")


def observe_join(pairs: DataFrame, name: str = "join"):
    """The pairs, with their number observed as they pass: candidates before a refinement, results after it."""
    from pyspark.sql import Observation

    seen = Observation(name)
    return pairs.observe(seen, F.count(F.lit(1)).alias("pairs")), seen


def join_work(left: DataFrame, right: DataFrame, predicate: str = "intersects", **options) -> DataFrame:
    """One row: candidates (pairs whose boxes meet, after duplicates are gone), tested, vertices of what is
    tested (both sides, for each pair) and results. Geometries must be there on the left."""
    edge = options.pop("edge", None)
    boxes = join_spatial(left.drop("geom"), right, predicate, box_only=True, **options)
    points = [F.col(f"{s}_npts") if f"{s}_npts" in boxes.columns else F.lit(1) for s in ("l", "r")]
    results = join_count(left, right, predicate=predicate, edge=edge, **options)
    out = boxes.agg(F.count(F.lit(1)).alias("candidates"), F.sum(points[0] + points[1]).cast("long").alias("vertices"))
    return out.crossJoin(results.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("results")))


def duplicates_avoided(left: DataFrame, right: DataFrame, cells: Partitioner) -> DataFrame:
    """One row: pairs met in cells with their repeats, and pairs kept by the reference point."""
    a, b = box_columns(left), box_columns(right)
    fine = fine_grid((summarize(a), summarize(b)), cells.box, cells.parts)
    met = pair_in_cells(prefixed(place(a, cells, 0.0), "l_"), prefixed(place(b, cells, 0.0), "r_"), "pid", "column", 0.0, fine=fine)
    if cells.kind == "grid":  # one pass for both numbers
        return met.agg(F.count(F.lit(1)).alias("met"), F.count_if(own_cell(cells, reference()) == F.col("l_pid")).alias("kept"))
    kept = in_cell(met, cells, "l_pid", reference())
    return met.agg(F.count(F.lit(1)).alias("met")).crossJoin(kept.agg(F.count(F.lit(1)).alias("kept")))


def replication_factor(df: DataFrame, cells: Partitioner) -> float:
    n = df.count()
    return assign(box_columns(df), cells).count() / n if n else 1.0


def cells_in_reach(n: dict[tuple[int, int], tuple[int, int]], grid: int, fine: int, k: int, w: float) -> pa.Table:
    """For each fine cell of a grid (`fine` by `fine` in a cell, each w wide): its number, a bound of the distance of the
    k nearest of a point in it, and the numbers of the cells with points that may hold one of them.

    `n` has the points of a fine cell and, of those, the ones within the grid's box: those of a ring
    with k of them give the bound. The result has as many rows as the grid has fine cells.
    """
    size = grid * fine
    inner, filled = np.zeros((size + 1, size + 1), np.int64), np.zeros((grid, grid), bool)
    for (x, y), (_, m) in n.items():
        inner[x + 1, y + 1] = m
        filled[x // fine, y // fine] = True
    inner, at = inner.cumsum(axis=0).cumsum(axis=1), np.arange(size)
    rings = np.full((size, size), np.inf)
    for ring in [size, *[1 << e for e in range(size.bit_length() - 1, -1, -1)], 0]:
        a, b = np.maximum(0, at - ring), np.minimum(size, at + ring + 1)
        found = inner[np.ix_(b, b)] - inner[np.ix_(a, b)] - inner[np.ix_(b, a)] + inner[np.ix_(a, a)]
        rings[found >= k] = ring
    cells = np.argwhere(filled)
    gap = [np.maximum(np.maximum(cells[:, i] * fine - at[:, None] - 1, at[:, None] - (cells[:, i] + 1) * fine), 0) for i in (0, 1)]  # fine cells that lie between
    number, to, many = (cells @ (grid, 1)).astype(np.int32), [np.empty(0, np.int32)], []
    for x in range(size):
        near = gap[0][x] ** 2 + gap[1] ** 2 <= 2 * (rings[x][:, None] + 1) ** 2
        to.append(np.broadcast_to(number, near.shape)[near])
        many.append(near.sum(axis=1))
    lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(np.concatenate(many))]), pa.int32()), pa.array(np.concatenate(to)))
    return pa.table({"__own": pa.array(np.arange(size * size, dtype=np.int32)), "l_within": math.sqrt(2) * (rings.ravel() + 1) * w * (1 + 1e-9), "__to": lists})


def nearest(q: np.ndarray, p: np.ndarray, ids: np.ndarray, k: int, within: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of q, row of p, squared distance) of the k nearest points of each, ties by id: rings of small cells widen around q.

    Points farther than `within` need not be found.
    """
    lo, hi = p.min(axis=0), p.max(axis=0)
    cells, flat = max(1, len(p) // (2 * k)), hi <= lo
    side = np.where(flat, 1, cells if flat.any() else math.isqrt(cells))
    w = np.where(flat, 1.0, (hi - lo) / side)
    at = lambda v: np.clip((v - lo) / w, 0, side - 1).astype(int)
    home = at(p) @ (side[1], 1)
    order = np.argsort(home, kind="stable")
    start = np.searchsorted(home[order], np.arange(side.prod() + 1))
    todo, own, ring, out = np.arange(len(q)), at(q), 1, []
    while len(todo):
        left, few = [], max(1, (1 << 18) // min(2 * ring + 1, side[0]))
        for s in range(0, len(todo), few):
            part = todo[s : s + few]
            a, b = np.maximum(own[part] - ring, 0), np.minimum(own[part] + ring, side - 1)
            rows = b[:, 0] - a[:, 0] + 1
            i = np.repeat(np.arange(len(part)), rows)
            row = (np.arange(len(i)) - np.repeat(np.cumsum(rows) - rows, rows) + a[i, 0]) * side[1]
            first, last = start[row + a[i, 1]], start[row + b[i, 1] + 1]
            total = np.cumsum(np.bincount(i, last - first, len(part)))
            cuts = np.unique([0, *np.searchsorted(total, np.arange(1 << 21, total[-1], 1 << 21)).tolist(), len(part)])
            for c, d in zip(cuts[:-1], cuts[1:]):
                f, t = np.searchsorted(i, (c, d))
                m = last[f:t] - first[f:t]
                who = np.repeat(i[f:t], m)
                j = order[np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m) + np.repeat(first[f:t], m)]
                x, y = (q[part[who]] - p[j]).T
                d2 = x * x + y * y
                best = np.lexsort((ids[j], d2, who))
                who, j, d2 = who[best], j[best], d2[best]
                place = np.arange(len(who)) - np.searchsorted(who, who)
                who, j, d2, place = (v[place < k] for v in (who, j, d2, place))
                far = within[part] ** 2
                far[who[place == k - 1]] = np.minimum(far[who], d2)[place == k - 1]
                # what lies beyond a side of the ring, if points do, is as far as that side and, across, as the points
                gap = np.maximum(np.maximum(lo - q[part], q[part] - hi), 0)[:, ::-1]
                low, high = (np.where(e, np.inf, np.maximum(g, 0) ** 2 + gap * gap) for e, g in ((a == 0, q[part] - (lo + a * w)), (b == side - 1, lo + (b + 1) * w - q[part])))
                done = far <= np.minimum(low, high).min(axis=1) * (1 - 1e-9) - 1e-9 * np.abs((lo, hi)).max() ** 2
                keep = done[who]
                out.append((part[who[keep]], j[keep], d2[keep]))
                left.append(part[c:d][~done[c:d]])
        todo, ring = np.concatenate(left), ring * 2
    return tuple(np.concatenate(v) for v in zip(*out)) if out else (np.empty(0, int), np.empty(0, int), np.empty(0))


def knn(left: DataFrame, right: DataFrame, k: int, *, box: Box, grid: int = 64, ties: str = "fid") -> DataFrame:
    """(l_fid, r_fid, rank, d2): the k nearest right points of each left point, ties by id.

    Points are counted by cell, so that each left point knows the cells that may hold its neighbours and
    goes there; a cell gives its k nearest alone, and the k nearest of all cells are kept. The cells at the
    sides of the grid hold what lies beyond; left points beyond the box go to every cell.
    """
    from pyspark.sql import Window

    fine = 1 << max(0, (KNN_CELLS // grid).bit_length() - 1)
    size, w = grid * fine, max(box.sides) / (grid * fine) or 1.0
    inside = lambda x, y: (x >= box.lo[0]) & (x <= box.hi[0]) & (y >= box.lo[1]) & (y <= box.hi[1])
    placed = []
    for df, s in ((left, "l"), (right, "r")):
        d = df.select(F.col("fid").alias(f"{s}_fid"), *[F.col(c).cast("double").alias(f"{s}_{c}") for c in AXES]).where(" AND ".join(f"{s}_{c} IS NOT NULL AND NOT isnan({s}_{c})" for c in AXES))
        placed.append(d.withColumns({f"{s}__c{i}": cell(F.col(f"{s}_{c}"), box.lo[i], w, size) for i, c in enumerate(AXES)}))
    a, b = placed
    counts = b.groupBy("r__c0", "r__c1").agg(F.count(F.lit(1)).alias("n"), F.count_if(inside(F.col("r_x"), F.col("r_y"))).alias("m")).collect()  # no more rows than cells
    table = a.sparkSession.createDataFrame(cells_in_reach({(r[0], r[1]): (r.n, r.m) for r in counts}, grid, fine, k, w))
    everywhere = F.array(*[F.lit(c) for c in sorted({r[0] // fine * grid + r[1] // fine for r in counts})]).cast("array<int>")
    a = a.join(F.broadcast(table), F.col("l__c0") * size + F.col("l__c1") == F.col("__own"))  # a row for each fine cell of the grid
    here = inside(F.col("l_x"), F.col("l_y"))
    a = a.withColumn("l_within", F.when(here, F.col("l_within")).otherwise(math.inf)).withColumn("l_cell", F.explode(F.when(here, F.col("__to")).otherwise(everywhere)))
    a = a.select("l_fid", "l_x", "l_y", "l_within", "l_cell")
    b = b.select("r_fid", "r_x", "r_y", (F.floor(F.col("r__c0") / fine) * grid + F.floor(F.col("r__c1") / fine)).cast("int").alias("r_cell"))
    a, b = spread_hot(a, b, "cell", CELL_ROWS, ("fid",))
    schema = T.StructType([a.schema["l_fid"], b.schema["r_fid"], T.StructField("d2", T.DoubleType())])

    def run(p: pa.Table, q: pa.Table) -> pa.Table:
        at = [np.stack([t.column(f"{s}_{c}").to_numpy() for c in AXES], axis=1) for t, s in ((p, "l"), (q, "r"))]
        ids = q.column("r_fid").to_numpy()
        i, j, d2 = nearest(*at, ids, k, p.column("l_within").to_numpy()) if len(p) and len(q) else (np.empty(0, int), np.empty(0, int), np.empty(0))
        return pa.table({"l_fid": p.column("l_fid").take(pa.array(i)), "r_fid": q.column("r_fid").take(pa.array(j)), "d2": d2})

    found = a.groupBy("l_cell", "__i", "__j").cogroup(b.groupBy("r_cell", "__i", "__j")).applyInArrow(run, schema)
    return found.withColumn("rank", F.row_number().over(Window.partitionBy("l_fid").orderBy("d2", "r_fid"))).where(F.col("rank") <= k).select("l_fid", "r_fid", "rank", "d2")
