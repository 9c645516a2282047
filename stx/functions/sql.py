"""Geometry functions as Columns and under SQL names.

Points and boxes are served by plain columns wherever possible; what needs coordinates runs as Arrow
UDFs over WKB.
"""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from stx.functions import geometry as G


def _arrow(kind, f, *nullable: int):
    """A Pandas UDF of f on Python values; null in, null out."""

    def run(*columns: pd.Series) -> pd.Series:
        return pd.Series([None if any(v is None or (isinstance(v, float) and np.isnan(v)) for v in row) else f(*row) for row in zip(*columns)], dtype=object)

    names = f.__code__.co_varnames[: f.__code__.co_argcount] if hasattr(f, "__code__") else ("a",)
    src = f"lambda {', '.join(names)}: run({', '.join(names)})"
    g = eval(src, {"run": run})  # noqa: S307  a fixed arity, which Spark reads from the signature
    g.__annotations__ = {n: pd.Series for n in names} | {"return": pd.Series}
    return F.pandas_udf(g, kind)


def make_lines(xs: pa.Array, ys: pa.Array) -> pa.Array:
    """WKB lines of lists of coordinates; a batch of segments is written as one array."""
    n = len(xs)
    plain = n and not xs.null_count and not ys.null_count and all((np.diff(v.offsets.to_numpy()) == 2).all() and not v.flatten().null_count for v in (xs, ys))
    if not plain:
        one = FUNCTIONS["ST_MakeLine"][1]
        return pa.array([None if x is None or y is None else one(np.array(x, float), np.array(y, float)) for x, y in zip(xs.to_pylist(), ys.to_pylist())], pa.binary())
    size, head = G.SEGMENT
    out = np.empty((n, size), np.uint8)
    out[:, : len(head)] = np.frombuffer(head, np.uint8)
    out[:, len(head) :] = np.stack([v.flatten().to_numpy().astype("<f8") for v in (xs, ys)], axis=1).view(np.uint8).reshape(n, -1)
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(np.arange(0, (n + 1) * size, size, dtype=np.int32)), pa.py_buffer(out)])


make_lines.__annotations__ = {"xs": pa.Array, "ys": pa.Array, "return": pa.Array}


def make_polygons(xs: pa.Array, ys: pa.Array) -> pa.Array:
    """WKB polygons of rings as lists of coordinates; a batch of closed rings of as many vertices is written as one array."""
    n = len(xs)
    sizes = [np.diff(v.offsets.to_numpy()) for v in (xs, ys)]
    m = int(sizes[0][0]) if n else 0
    plain = m > 3 and all((s == m).all() and not v.null_count and not v.flatten().null_count for s, v in zip(sizes, (xs, ys)))
    rings = np.stack([v.flatten().to_numpy().astype("<f8").reshape(n, m) for v in (xs, ys)], axis=2) if plain else None
    if not plain or (rings[:, 0] != rings[:, -1]).any():
        one = FUNCTIONS["ST_MakePolygon"][1]
        return pa.array([None if x is None or y is None else one(np.array(x, float), np.array(y, float)) for x, y in zip(xs.to_pylist(), ys.to_pylist())], pa.binary())
    head = b"\1\3\0\0\0\1\0\0\0" + m.to_bytes(4, "little")
    out = np.empty((n, len(head) + 16 * m), np.uint8)
    out[:, : len(head)] = np.frombuffer(head, np.uint8)
    out[:, len(head) :] = rings.reshape(n, -1).view(np.uint8)
    return pa.array([r.tobytes() for r in out], pa.binary())


make_polygons.__annotations__ = {"xs": pa.Array, "ys": pa.Array, "return": pa.Array}


def _wkb(g: G.Geom) -> bytes:
    return G.to_wkb(g)


def _pred(name):
    p = G.PREDICATES[name]
    return lambda a, b: bool(p(G.from_wkb(a), G.from_wkb(b)))


def _pt(c):
    return None if c is None else G.to_wkb(G.Geom("Point", points=[np.array(c)]))


def _box(g, k):
    b = g.box()
    return None if b is None else float(b[k])


def _collect(items):
    out = G.Geom("GeometryCollection")
    for w in items:
        g = G.from_wkb(w)
        out.points, out.lines, out.polys = out.points + g.points, out.lines + g.lines, out.polys + g.polys
    return G.to_wkb(out)


BINARY, DOUBLE, STRING, BOOL, INT = T.BinaryType(), T.DoubleType(), T.StringType(), T.BooleanType(), T.IntegerType()
FUNCTIONS = {
    "ST_Point": (BINARY, lambda x, y: G.to_wkb(G.Geom("Point", points=[np.array([x, y])]))),
    "ST_MakeBox": (BINARY, lambda x0, y0, x1, y1: G.to_wkb(G.box_geom(x0, y0, x1, y1))),
    "ST_MakeLine": (BINARY, lambda xs, ys: G.to_wkb(G.Geom("LineString", lines=[np.stack((xs, ys), axis=1)]))),
    "ST_MakePolygon": (BINARY, lambda xs, ys: G.to_wkb(G.Geom("Polygon", polys=[[G.closed(np.stack((xs, ys), axis=1))]]))),
    "ST_GeomFromWKT": (BINARY, lambda s: G.to_wkb(G.from_wkt(s))),
    "ST_GeomFromGeoJSON": (BINARY, lambda s: G.to_wkb(G.from_geojson(__import__("json").loads(s)))),
    "ST_GeomFromWKB": (BINARY, lambda g: G.to_wkb(G.from_wkb(g))),
    "ST_Collect": (BINARY, lambda items: _collect(items)),
    "ST_AsText": (STRING, lambda g: G.to_wkt(G.from_wkb(g))),
    "ST_AsGeoJSON": (STRING, lambda g: G.geojson_text(G.from_wkb(g))),
    "ST_AsBinary": (BINARY, lambda g: bytes(g)),
    "ST_X": (DOUBLE, lambda g: _box(G.from_wkb(g), 0)),
    "ST_Y": (DOUBLE, lambda g: _box(G.from_wkb(g), 1)),
    "ST_XMin": (DOUBLE, lambda g: _box(G.from_wkb(g), 0)),
    "ST_YMin": (DOUBLE, lambda g: _box(G.from_wkb(g), 1)),
    "ST_XMax": (DOUBLE, lambda g: _box(G.from_wkb(g), 2)),
    "ST_YMax": (DOUBLE, lambda g: _box(G.from_wkb(g), 3)),
    "ST_Envelope": (BINARY, lambda g: None if (b := G.from_wkb(g).box()) is None else G.to_wkb(G.box_geom(*b))),
    "ST_NumPoints": (INT, lambda g: G.from_wkb(g).npoints()),
    "ST_GeometryType": (STRING, lambda g: "ST_" + G.from_wkb(g).kind),
    "ST_IsEmpty": (BOOL, lambda g: G.from_wkb(g).empty),
    "ST_SRID": (INT, lambda g: 0),
    "ST_Area": (DOUBLE, lambda g: float(G.area(G.from_wkb(g)))),
    "ST_Length": (DOUBLE, lambda g: G.length(G.from_wkb(g))),
    "ST_Perimeter": (DOUBLE, lambda g: G.perimeter(G.from_wkb(g))),
    "ST_Centroid": (BINARY, lambda g: _pt(G.centroid(G.from_wkb(g)))),
    "ST_Distance": (DOUBLE, lambda a, b: G.distance(G.from_wkb(a), G.from_wkb(b))),
    "ST_DWithin": (BOOL, lambda a, b, d: G.distance(G.from_wkb(a), G.from_wkb(b)) <= d),
    "ST_BoxIntersects": (BOOL, lambda a, b: G.boxes_meet(G.from_wkb(a), G.from_wkb(b))),
    "ST_Intersection": (BINARY, lambda g, x0, y0, x1, y1: G.to_wkb(G.clip(G.from_wkb(g), x0, y0, x1, y1))),
    "ST_QuadSplit": (T.ArrayType(BINARY), lambda g, n: [G.to_wkb(p) for p in G.quad_split(G.from_wkb(g), n)]),
    "ST_ConvexHull": (BINARY, lambda g: G.to_wkb(G.convex_hull(G.from_wkb(g)))),
    "ST_Simplify": (BINARY, lambda g, d: G.to_wkb(G.simplify(G.from_wkb(g), d))),
    "ST_FlipCoordinates": (BINARY, lambda g: G.to_wkb(G.mapped(G.from_wkb(g), lambda a: a[:, ::-1]))),
    "ST_Transform": (BINARY, lambda g, to: G.to_wkb(G.mapped(G.from_wkb(g), G.to_mercator if to == 3857 else G.from_mercator))),
    **{f"ST_{n}": (BOOL, _pred(k)) for n, k in (("Intersects", "intersects"), ("Contains", "contains"), ("Within", "within"), ("Covers", "covers"), ("Touches", "touches"), ("Overlaps", "overlaps"), ("Crosses", "crosses"), ("Disjoint", "disjoint"), ("Equals", "equals"))},
}
_made: dict = {}


def st(name: str, *columns: Column | str) -> Column:
    """The function of that SQL name, on columns."""
    kind, f = FUNCTIONS[name]
    by_batch = {"ST_MakeLine": make_lines, "ST_MakePolygon": make_polygons}
    return (F.arrow_udf(by_batch[name], kind) if name in by_batch else _arrow(kind, f))(*columns)


def polygon_from_rings(xs: Column, ys: Column) -> Column:
    return st("ST_MakePolygon", xs, ys)


def register_sql(spark: SparkSession) -> None:
    """All functions under their SQL names, and the table functions."""
    for name, (kind, f) in FUNCTIONS.items():
        spark.udf.register(name, _arrow(kind, f))
    spark.udtf.register("quad_split", F.udtf(QuadSplit, returnType="piece int, geom binary"))
    spark.udtf.register("dump_points", F.udtf(DumpPoints, returnType="i int, x double, y double"))
    spark.udtf.register("tiles_of", F.udtf(TilesOf, returnType="x int, y int"))


class QuadSplit:
    def eval(self, geom: bytes, threshold: int):
        for i, p in enumerate(G.quad_split(G.from_wkb(geom), threshold)):
            yield i, G.to_wkb(p)


class DumpPoints:
    def eval(self, geom: bytes):
        for i, (x, y) in enumerate(G.from_wkb(geom).coords.tolist()):
            yield i, x, y


class TilesOf:
    """Tiles of a zoom level that a box in the unit square meets."""

    def eval(self, x0: float, y0: float, x1: float, y1: float, zoom: int):
        n = 1 << zoom
        for x in range(max(0, int(x0 * n)), min(n - 1, int(x1 * n)) + 1):
            for y in range(max(0, int(y0 * n)), min(n - 1, int(y1 * n)) + 1):
                yield x, y


# Columns on cells


def cell(v: Column, lo: float, width: float, n: int) -> Column:
    """Half-open cell of a coordinate, the last one closed at the outer edge."""
    return F.least(F.greatest(F.floor((v - F.lit(lo)) / F.lit(width)), F.lit(0)), F.lit(n - 1)).cast("int")


def zorder(cx: Column, cy: Column, bits: int = 16) -> Column:
    out = F.lit(0).cast("long")
    for b in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(cx.cast("long"), b).bitwiseAND(1), 2 * b)).bitwiseOR(F.shiftleft(F.shiftright(cy.cast("long"), b).bitwiseAND(1), 2 * b + 1))
    return out


def hilbert_steps() -> list[int]:
    """For each orientation of the curve (swapped, flipped) and each cell of 4 x 4: its place among the 16, times
    four, plus the orientation within it; worked out from two halvings of the square."""
    out = []
    for state, qx, qy in itertools.product(range(4), range(4), range(4)):
        swap, flip, d = state >> 1, state & 1, 0
        for bit in (1, 0):
            x, y = (qx >> bit & 1) ^ flip, (qy >> bit & 1) ^ flip
            x, y = (y, x) if swap else (x, y)
            d = 4 * d + ((3 * x) ^ y)
            if not y:
                swap, flip = swap ^ 1, flip ^ x
        out.append(4 * d + 2 * swap + flip)
    return out


def hilbert(cx: Column, cy: Column, bits: int = 8) -> Column:
    """Place on a Hilbert curve over 2^bits x 2^bits cells, by one look at a small table for two bits of each axis."""
    steps, state, d = F.lit(hilbert_steps()), F.lit(0), F.lit(0).cast("long")
    x, y = cx.cast("int"), cy.cast("int")
    for shift in range((bits + 1) // 2 * 2 - 2, -2, -2):
        cell_no = F.shiftright(x, shift).bitwiseAND(3) * 4 + F.shiftright(y, shift).bitwiseAND(3)
        seen = F.get(steps, state * 16 + cell_no)
        state, d = seen.bitwiseAND(3), d * 16 + F.shiftright(seen, 2)
    return d


def tile_xy(x: Column, y: Column, zoom: int) -> tuple[Column, Column]:
    """Tile of a point in the unit square."""
    n = 1 << zoom
    return cell(x, 0.0, 1.0 / n, n), cell(y, 0.0, 1.0 / n, n)
