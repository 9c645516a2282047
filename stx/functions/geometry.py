"""Geometries as WKB bytes outside and NumPy arrays inside: parsing, measures, predicates, clipping.

Inside, a geometry is `Geom(kind, points, lines, polys)`: loose points, polylines, and polygons as
lists of rings (the first is the shell). Multi-geometries and collections hold several of each, so
one set of kernels serves all kinds.
"""

from __future__ import annotations

import json
import re
import struct
from dataclasses import dataclass, field

import numpy as np

KINDS = {1: "Point", 2: "LineString", 3: "Polygon", 4: "MultiPoint", 5: "MultiLineString", 6: "MultiPolygon", 7: "GeometryCollection"}
CODES = {v: k for k, v in KINDS.items()}
Array = np.ndarray


@dataclass
class Geom:
    kind: str
    points: list[Array] = field(default_factory=list)  # each (2,)
    lines: list[Array] = field(default_factory=list)  # each (n, 2)
    polys: list[list[Array]] = field(default_factory=list)  # rings, closed

    @property
    def coords(self) -> Array:
        parts = [np.reshape(p, (1, 2)) for p in self.points] + self.lines + [r for p in self.polys for r in p]
        return np.concatenate(parts) if parts else np.empty((0, 2))

    @property
    def edges(self) -> Array:
        """(m, 4): ends of all segments."""
        parts = [np.hstack((a[:-1], a[1:])) for a in self.lines + [r for p in self.polys for r in p] if len(a) > 1]
        return np.concatenate(parts) if parts else np.empty((0, 4))

    @property
    def empty(self) -> bool:
        return not (self.points or self.lines or self.polys)

    def npoints(self) -> int:
        return len(self.points) + sum(map(len, self.lines)) + sum(max(1, len(r) - 1) for p in self.polys for r in p)

    def box(self) -> tuple[float, float, float, float] | None:
        c = self.coords
        return (*c.min(axis=0).tolist(), *c.max(axis=0).tolist()) if len(c) else None


def closed(ring) -> Array:
    a = np.asarray(ring, float).reshape(-1, 2)
    return np.vstack((a, a[:1])) if len(a) and (a[0] != a[-1]).any() else a


def box_geom(x0, y0, x1, y1) -> Geom:
    return Geom("Polygon", polys=[[np.array([[x0, y0], [x1, y0], [x1, y1], [x0, y1], [x0, y0]], float)]])


# WKB


def to_wkb(g: Geom) -> bytes:
    def ring(a: Array) -> bytes:
        return struct.pack("<I", len(a)) + np.ascontiguousarray(a, "<f8").tobytes()

    def one(kind: str, body: bytes) -> bytes:
        return b"\x01" + struct.pack("<I", CODES[kind]) + body

    parts = [one("Point", np.asarray(p, "<f8").tobytes()) for p in g.points]
    parts += [one("LineString", ring(a)) for a in g.lines]
    parts += [one("Polygon", struct.pack("<I", len(p)) + b"".join(map(ring, p))) for p in g.polys]
    if g.kind in ("Point", "LineString", "Polygon") and len(parts) == 1:
        return parts[0]
    kind = g.kind if g.kind.startswith(("Multi", "Geom")) else {"Point": "MultiPoint", "LineString": "MultiLineString"}.get(g.kind, "MultiPolygon")
    return one(kind, struct.pack("<I", len(parts)) + b"".join(parts))


def from_wkb(data: bytes) -> Geom:
    g, _ = _read(memoryview(data), 0)
    return g


def _read(m: memoryview, at: int) -> tuple[Geom, int]:
    e = "<" if m[at] == 1 else ">"
    (code,) = struct.unpack_from(f"{e}I", m, at + 1)
    at, kind = at + 5, KINDS[code & 0xFF]
    if kind == "Point":
        p = np.frombuffer(m, f"{e}f8", 2, at).astype(float)
        return Geom(kind, points=[] if np.isnan(p).any() else [p]), at + 16

    def ring(at: int) -> tuple[Array, int]:
        (n,) = struct.unpack_from(f"{e}I", m, at)
        return np.frombuffer(m, f"{e}f8", 2 * n, at + 4).astype(float).reshape(n, 2), at + 4 + 16 * n

    if kind == "LineString":
        a, at = ring(at)
        return Geom(kind, lines=[a] if len(a) else []), at
    (n,) = struct.unpack_from(f"{e}I", m, at)
    at += 4
    if kind == "Polygon":
        rings = []
        for _ in range(n):
            a, at = ring(at)
            rings.append(closed(a))
        return Geom(kind, polys=[rings] if rings else []), at
    out = Geom(kind)
    for _ in range(n):
        g, at = _read(m, at)
        out.points += g.points
        out.lines += g.lines
        out.polys += g.polys
    return out, at


# WKT


def from_wkt(text: str) -> Geom:
    words = re.findall(r"[A-Za-z]+|[-+0-9.eE]+|[(),]", text)
    g, rest = _wkt(words, 0)
    if rest != len(words):
        raise ValueError(f"text after the geometry: {text[:80]!r}")
    return g


def _wkt(words: list[str], at: int) -> tuple[Geom, int]:
    kind = {k.upper(): k for k in CODES}[words[at].upper()]
    at += 1
    while at < len(words) and words[at].upper() in ("Z", "M", "ZM"):
        at += 1
    if words[at].upper() == "EMPTY":
        return Geom(kind), at + 1
    if kind == "GeometryCollection":
        out = Geom(kind)
        while words[at] != ")":
            g, at = _wkt(words, at + 1)
            out.points, out.lines, out.polys = out.points + g.points, out.lines + g.lines, out.polys + g.polys
        return out, at + 1

    def nested(at: int):
        items, numbers = [], []
        at += 1
        while True:
            if words[at] == "(":
                item, at = nested(at)
                items.append(item)
            elif words[at] in ",)":
                if numbers:
                    items.append(numbers)
                    numbers = []
                at += 1
                if words[at - 1] == ")":
                    return items, at
            else:
                numbers.append(float(words[at]))
                at += 1

    value, at = nested(at)
    return from_lists(kind, value), at


def flat2(pts) -> Array:
    return np.array([p[:2] for p in pts], float).reshape(-1, 2)


def from_lists(kind: str, v) -> Geom:
    """From nested coordinate lists; a point of WKT comes as a list of one position."""
    if kind == "Point":
        p = v[0] if v and isinstance(v[0], list) else v
        return Geom(kind, points=[np.array(p[:2], float)] if p else [])
    if kind == "MultiPoint":
        return Geom(kind, points=[np.array((p[0] if isinstance(p[0], list) else p)[:2], float) for p in v])
    if kind == "LineString":
        return Geom(kind, lines=[flat2(v)] if v else [])
    if kind == "MultiLineString":
        return Geom(kind, lines=[flat2(x) for x in v])
    if kind == "Polygon":
        return Geom(kind, polys=[[closed(flat2(r)) for r in v]] if v else [])
    return Geom(kind, polys=[[closed(flat2(r)) for r in p] for p in v])


def num(x: float) -> str:
    return repr(int(x)) if x == int(x) and abs(x) < 1e15 else repr(float(x))


def to_wkt(g: Geom) -> str:
    def pts(a) -> str:
        return "(" + ", ".join(f"{num(x)} {num(y)}" for x, y in np.reshape(a, (-1, 2))) + ")"

    def poly(p) -> str:
        return "(" + ", ".join(map(pts, p)) + ")"

    if g.empty:
        return f"{g.kind.upper()} EMPTY"
    single = {"Point": lambda: pts(g.points[0]), "LineString": lambda: pts(g.lines[0]), "Polygon": lambda: poly(g.polys[0])}
    many = {"MultiPoint": lambda: "(" + ", ".join(map(pts, g.points)) + ")", "MultiLineString": lambda: "(" + ", ".join(map(pts, g.lines)) + ")", "MultiPolygon": lambda: "(" + ", ".join(map(poly, g.polys)) + ")"}
    if g.kind == "GeometryCollection":
        return "GEOMETRYCOLLECTION (" + ", ".join(to_wkt(x) for x in members(g)) + ")"
    return f"{g.kind.upper()} {(single | many)[g.kind]()}"


def members(g: Geom) -> list[Geom]:
    return [Geom("Point", points=[p]) for p in g.points] + [Geom("LineString", lines=[a]) for a in g.lines] + [Geom("Polygon", polys=[p]) for p in g.polys]


# GeoJSON


def from_geojson(d: dict | None) -> Geom | None:
    if d is None:
        return None
    if d["type"] == "GeometryCollection":
        out = Geom(d["type"])
        for x in d["geometries"]:
            g = from_geojson(x)
            out.points, out.lines, out.polys = out.points + g.points, out.lines + g.lines, out.polys + g.polys
        return out
    return from_lists(d["type"], d.get("coordinates") or [])


def to_geojson(g: Geom | None) -> dict | None:
    if g is None:
        return None
    if g.kind == "GeometryCollection":
        return {"type": g.kind, "geometries": [to_geojson(x) for x in members(g)]}
    poly = [[r.tolist() for r in p] for p in g.polys]
    value = {"Point": lambda: g.points[0].tolist() if g.points else [], "MultiPoint": lambda: [p.tolist() for p in g.points], "LineString": lambda: g.lines[0].tolist() if g.lines else [],
             "MultiLineString": lambda: [a.tolist() for a in g.lines], "Polygon": lambda: poly[0] if poly else [], "MultiPolygon": lambda: poly}[g.kind]()
    return {"type": g.kind, "coordinates": value}


def geojson_text(g: Geom | None) -> str:
    return json.dumps(to_geojson(g), separators=(",", ":"))


# Measures


def ring_area(a: Array) -> float:
    x, y = a[:, 0] - a[0, 0], a[:, 1] - a[0, 1]
    return float(np.dot(x[:-1], y[1:]) - np.dot(x[1:], y[:-1])) / 2


def area(g: Geom) -> float:
    return sum(abs(ring_area(p[0])) - sum(abs(ring_area(h)) for h in p[1:]) for p in g.polys if len(p[0]))


def length(g: Geom) -> float:
    return float(sum(np.hypot(*np.diff(a, axis=0).T).sum() for a in g.lines))


def perimeter(g: Geom) -> float:
    return float(sum(np.hypot(*np.diff(r, axis=0).T).sum() for p in g.polys for r in p))


def centroid(g: Geom) -> tuple[float, float] | None:
    if g.polys and area(g):
        sx = sy = sw = 0.0
        for p in g.polys:
            for k, r in enumerate(p):
                c = r[:-1, 0] * r[1:, 1] - r[1:, 0] * r[:-1, 1]
                w = ring_area(r)
                if w:
                    s = (1 if k == 0 else -1) * np.sign(w)
                    sx, sy, sw = sx + s * ((r[:-1, 0] + r[1:, 0]) * c).sum() / 6, sy + s * ((r[:-1, 1] + r[1:, 1]) * c).sum() / 6, sw + s * w
        return float(sx / sw), float(sy / sw)
    e = g.edges
    if len(e):
        w = np.hypot(e[:, 2] - e[:, 0], e[:, 3] - e[:, 1])
        if w.sum():
            return float(((e[:, 0] + e[:, 2]) / 2 * w).sum() / w.sum()), float(((e[:, 1] + e[:, 3]) / 2 * w).sum() / w.sum())
    c = g.coords
    return tuple(c.mean(axis=0).tolist()) if len(c) else None


# Points against polygons and segments


def inside(pts: Array, polys: list[list[Array]]) -> Array:
    """Even-odd, half-open: of an edge shared by two polygons, points belong to one."""
    out = np.zeros(len(pts), bool)
    for p in polys:
        odd = np.zeros(len(pts), bool)
        for r in p:
            a, b = r[:-1], r[1:]
            for lo in range(0, len(a), 4096):
                x0, y0, x1, y1 = a[lo : lo + 4096, 0], a[lo : lo + 4096, 1], b[lo : lo + 4096, 0], b[lo : lo + 4096, 1]
                up = (y0[None] <= pts[:, 1:]) != (y1[None] <= pts[:, 1:])
                with np.errstate(divide="ignore", invalid="ignore"):
                    cross = x0[None] + (pts[:, 1:] - y0[None]) * (x1 - x0)[None] / (y1 - y0)[None]
                odd ^= ((up & (pts[:, :1] < cross)).sum(axis=1) & 1).astype(bool)
        out |= odd
    return out


def on_edges(pts: Array, e: Array) -> Array:
    """Whether each point lies on some segment."""
    out = np.zeros(len(pts), bool)
    for lo in range(0, len(e), 4096):
        s = e[lo : lo + 4096]
        px, py = pts[:, :1], pts[:, 1:]
        cross = (s[:, 2] - s[:, 0])[None] * (py - s[:, 1][None]) - (s[:, 3] - s[:, 1])[None] * (px - s[:, 0][None])
        within = (px >= np.minimum(s[:, 0], s[:, 2])) & (px <= np.maximum(s[:, 0], s[:, 2])) & (py >= np.minimum(s[:, 1], s[:, 3])) & (py <= np.maximum(s[:, 1], s[:, 3]))
        out |= ((cross == 0) & within).any(axis=1)
    return out


def poly_edges(g: Geom) -> Array:
    return Geom("Polygon", polys=g.polys).edges


def covered_points(pts: Array, g: Geom) -> Array:
    """Whether each point is in the closed set g."""
    out = inside(pts, g.polys) | on_edges(pts, g.edges)
    for p in g.points:
        out |= (pts == p).all(axis=1)
    return out


class PointTest:
    """Many points against one geometry: a polygon is cut into slabs between its vertices, and a point meets only the edges of its slab.

    Points within rounding of the boundary are told apart, so that the caller may settle them by an exact rule.
    """

    NEAR, AT = 1e-9, 1e-6

    def __init__(self, g: Geom):
        self.g, e = g, g.edges
        dx, dy = (e[:, 2] - e[:, 0], e[:, 3] - e[:, 1]) if len(e) else (np.empty(0),) * 2
        rises = dy != 0
        self.slabbed = len(g.polys) == 1 and not g.lines and not g.points and bool(rises.any()) and bool((np.abs(dy) >= 1e-6 * np.abs(dx))[rises].all())
        if not self.slabbed:
            return
        self.size = max(1.0, float(np.abs(e).max()))
        flat, e, dx, dy = e[~rises], e[rises], dx[rises], dy[rises]
        self.ys = np.unique(np.concatenate((e[:, 1], e[:, 3], flat[:, 1])))
        self.start, self.slope, self.sine = e[:, :2], dx / dy, np.abs(dy) / np.hypot(dx, dy)
        first, last = (np.searchsorted(self.ys, f(e[:, 1], e[:, 3])) for f in (np.minimum, np.maximum))
        n = last - first
        edge = np.repeat(np.arange(len(e)), n)
        self.slab = self._rows(first[edge] + np.arange(len(edge)) - np.repeat(np.cumsum(n) - n, n), edge)
        # at the height of each vertex: runs of x that are boundary there, flat edges and the vertices themselves
        runs = np.vstack((e[:, [0, 0, 1]], e[:, [2, 2, 3]], np.stack((np.minimum(flat[:, 0], flat[:, 2]), np.maximum(flat[:, 0], flat[:, 2]), flat[:, 1]), axis=1)))
        self.runs = np.unique(runs, axis=0)
        self.level = self._rows(np.searchsorted(self.ys, self.runs[:, 2]), np.arange(len(self.runs)))

    def _rows(self, at: Array, what: Array) -> Array:
        """A table with a row for each height: the numbers that belong there, then -1."""
        order = np.argsort(at, kind="stable")
        at, what = at[order], what[order]
        n = np.bincount(at, minlength=len(self.ys))
        out = np.full((len(self.ys), n.max()), -1)
        out[at, np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)] = what
        return out

    def __call__(self, pts: Array) -> tuple[Array, Array]:
        """Which points are inside, and which are so near the boundary that rounding decides."""
        if not self.slabbed:
            return np.zeros(len(pts), bool), np.ones(len(pts), bool)
        x, y = pts[:, 0], pts[:, 1]
        near, at = self.NEAR * self.size, self.AT * self.size
        s = np.clip(np.searchsorted(self.ys, y, side="right") - 1, 0, len(self.ys) - 1)
        within = (y >= self.ys[0]) & (y < self.ys[-1])
        odd, doubt = np.zeros(len(pts), bool), np.zeros(len(pts), bool)
        for k in range(self.slab.shape[1]):
            e = self.slab[s, k]
            away = x - (self.start[e, 0] + (y - self.start[e, 1]) * self.slope[e])
            real = (e >= 0) & within
            odd ^= real & (away < 0)
            doubt |= real & (np.abs(away) * self.sine[e] <= near)
        for level in (s, np.minimum(s + 1, len(self.ys) - 1)):
            close = np.flatnonzero(np.abs(y - self.ys[level]) <= at)
            for k in range(self.level.shape[1]) if len(close) else ():
                r = self.level[level[close], k]
                doubt[close] |= (r >= 0) & (x[close] >= self.runs[r, 0] - at) & (x[close] <= self.runs[r, 1] + at)
        return odd & ~doubt, doubt


def interior_points(pts: Array, g: Geom) -> Array:
    """Whether each point is in the interior of g (ends of lines are their boundary)."""
    b = poly_edges(g)
    out = inside(pts, g.polys) & ~on_edges(pts, b)
    if g.lines:
        ends = np.concatenate([a[[0, -1]] for a in g.lines if (a[0] != a[-1]).any()] or [np.empty((0, 2))])
        at_end = (pts[:, None] == ends[None]).all(axis=2).any(axis=1) if len(ends) else np.zeros(len(pts), bool)
        out |= on_edges(pts, Geom("LineString", lines=g.lines).edges) & ~at_end
    for p in g.points:
        out |= (pts == p).all(axis=1)
    return out


def crossings(e: Array, f: Array) -> tuple[Array, Array, Array]:
    """Pairs of segments that meet (closed) by index, with a point of each meeting."""
    at_i, at_j, pts = [], [], []
    for lo in range(0, len(e), 512):
        a = e[lo : lo + 512]
        hit = (np.minimum(a[:, 0], a[:, 2])[:, None] <= np.maximum(f[:, 0], f[:, 2])[None]) & (np.maximum(a[:, 0], a[:, 2])[:, None] >= np.minimum(f[:, 0], f[:, 2])[None])
        hit &= (np.minimum(a[:, 1], a[:, 3])[:, None] <= np.maximum(f[:, 1], f[:, 3])[None]) & (np.maximum(a[:, 1], a[:, 3])[:, None] >= np.minimum(f[:, 1], f[:, 3])[None])
        i, j = np.nonzero(hit)
        if not len(i):
            continue
        p, q = a[i], f[j]

        def side(s, x, y):
            return np.sign((s[:, 2] - s[:, 0]) * (y - s[:, 1]) - (s[:, 3] - s[:, 1]) * (x - s[:, 0]))

        d1, d2, d3, d4 = side(q, p[:, 0], p[:, 1]), side(q, p[:, 2], p[:, 3]), side(p, q[:, 0], q[:, 1]), side(p, q[:, 2], q[:, 3])
        meet = (d1 * d2 <= 0) & (d3 * d4 <= 0)
        i, j, p, q = i[meet], j[meet], p[meet], q[meet]
        den = (p[:, 2] - p[:, 0]) * (q[:, 3] - q[:, 1]) - (p[:, 3] - p[:, 1]) * (q[:, 2] - q[:, 0])
        with np.errstate(divide="ignore", invalid="ignore"):
            t = ((q[:, 0] - p[:, 0]) * (q[:, 3] - q[:, 1]) - (q[:, 1] - p[:, 1]) * (q[:, 2] - q[:, 0])) / den
        x = np.stack((p[:, 0] + t * (p[:, 2] - p[:, 0]), p[:, 1] + t * (p[:, 3] - p[:, 1])), axis=1)
        at_i.append(i + lo)
        at_j.append(j)
        pts.append(x)
        for s in (p[:, :2], p[:, 2:], q[:, :2], q[:, 2:]):  # of collinear pairs, the ends
            flat = den == 0
            at_i.append(i[flat] + lo)
            at_j.append(j[flat])
            pts.append(s[flat])
    if not at_i:
        return np.empty(0, int), np.empty(0, int), np.empty((0, 2))
    return np.concatenate(at_i), np.concatenate(at_j), np.concatenate(pts)


def probes(g: Geom, h: Geom) -> Array:
    """Middles of the pieces of g's edges between meetings with h's edges: each lies wholly in the
    interior, boundary or exterior of h."""
    e, f = g.edges, h.edges
    if not len(e):
        return np.empty((0, 2))
    i, _, x = crossings(e, f) if len(f) else (np.empty(0, int), 0, np.empty((0, 2)))
    d = e[:, 2:] - e[:, :2]
    size = np.maximum((d * d).sum(axis=1), 1e-300)
    t = ((x - e[i, :2]) * d[i]).sum(axis=1) / size[i] if len(i) else np.empty(0)
    good = np.isfinite(t)
    k = np.concatenate((np.arange(len(e)), np.arange(len(e)), i[good]))
    t = np.concatenate((np.zeros(len(e)), np.ones(len(e)), np.clip(t[good], 0, 1)))
    order = np.lexsort((t, k))
    k, t = k[order], t[order]
    same = (k[1:] == k[:-1]) & (t[1:] > t[:-1])
    mid, k = (t[1:][same] + t[:-1][same]) / 2, k[1:][same]
    return e[k, :2] + mid[:, None] * d[k]


def inner_point(rings: list[Array]) -> Array | None:
    """A point inside a polygon: on a horizontal line between two vertex heights."""
    ys = np.unique(np.concatenate(rings)[:, 1])
    for y in (ys[1:] + ys[:-1]) / 2 if len(ys) > 1 else []:
        e = np.concatenate([np.hstack((r[:-1], r[1:])) for r in rings])
        e = e[(e[:, 1] <= y) != (e[:, 3] <= y)]
        xs = np.sort(e[:, 0] + (y - e[:, 1]) * (e[:, 2] - e[:, 0]) / (e[:, 3] - e[:, 1]))
        w = xs[1::2] - xs[: len(xs) // 2 * 2 : 2]
        if len(w) and w.max() > 0:
            k = int(np.argmax(w))
            return np.array([(xs[2 * k] + xs[2 * k + 1]) / 2, y])
    return None


# Predicates


def boxes_meet(a: Geom, b: Geom) -> bool:
    p, q = a.box(), b.box()
    return bool(p and q and p[0] <= q[2] and q[0] <= p[2] and p[1] <= q[3] and q[1] <= p[3])


def intersects(a: Geom, b: Geom) -> bool:
    if not boxes_meet(a, b):
        return False
    if len(a.edges) and len(b.edges) and len(crossings(a.edges, b.edges)[0]):
        return True
    one = [x[:1] for x in a.lines + [p[0] for p in a.polys]] + [np.reshape(p, (1, 2)) for p in a.points]
    two = [x[:1] for x in b.lines + [p[0] for p in b.polys]] + [np.reshape(p, (1, 2)) for p in b.points]
    return bool(covered_points(np.concatenate(one), b).any() or covered_points(np.concatenate(two), a).any())


def samples(g: Geom, h: Geom) -> Array:
    """Points that stand for every part of g against h: edge pieces, loose points, inner points."""
    parts = [probes(g, h)] + [np.reshape(p, (1, 2)) for p in g.points]
    parts += [np.reshape(x, (1, 2)) for p in g.polys if (x := inner_point(p)) is not None]
    return np.concatenate(parts)


def covers(a: Geom, b: Geom) -> bool:
    """No point of b outside a."""
    if b.empty or not boxes_meet(a, b) or not covered_points(samples(b, a), a).all() or not covered_points(b.coords, a).all():
        return False
    if b.polys and a.polys:  # a hole of a inside b leaves a point of b uncovered
        holes = [x for p in a.polys for h in p[1:] if (x := inner_point([h])) is not None]
        if holes and interior_points(np.array(holes), b).any():
            return False
    return True


def interiors_meet(a: Geom, b: Geom) -> bool:
    """A part of one within the open area of the other, or a point in both interiors."""
    if not boxes_meet(a, b):
        return False
    p, q = samples(a, b), samples(b, a)
    for pts, g in ((p, b), (q, a)):
        if g.polys and len(pts) and (inside(pts, g.polys) & ~on_edges(pts, poly_edges(g))).any():
            return True
    both = np.concatenate((p, q, meeting(a, b)))
    return bool(len(both) and (interior_points(both, a) & interior_points(both, b)).any())


def meeting(a: Geom, b: Geom) -> Array:
    x = crossings(a.edges, b.edges)[2] if len(a.edges) and len(b.edges) else np.empty((0, 2))
    return x[np.isfinite(x).all(axis=1)]


def dimension(g: Geom) -> int:
    return 2 if g.polys else 1 if g.lines else 0


def contains(a: Geom, b: Geom) -> bool:
    return covers(a, b) and interiors_meet(a, b)


def touches(a: Geom, b: Geom) -> bool:
    return intersects(a, b) and not interiors_meet(a, b)


def overlaps(a: Geom, b: Geom) -> bool:
    return dimension(a) == dimension(b) and interiors_meet(a, b) and not covers(a, b) and not covers(b, a)


def crosses(a: Geom, b: Geom) -> bool:
    if dimension(a) == dimension(b):
        return dimension(a) == 1 and interiors_meet(a, b) and not covers(a, b) and not covers(b, a)
    low, high = (a, b) if dimension(a) < dimension(b) else (b, a)
    return interiors_meet(a, b) and not covers(high, low)


#: Size and head of the WKB of a segment, and of a polygon of one ring of four vertices.
SEGMENT, FOUR = (41, b"\1\2\0\0\0\2\0\0\0"), (93, b"\1\3\0\0\0\1\0\0\0\5\0\0\0")


def of_shape(column, shape: tuple[int, bytes]) -> tuple[Array, Array]:
    """Which values of an Arrow binary column have that size and head, and the coordinates of those."""
    import pyarrow as pa
    import pyarrow.compute as pc

    size, head = shape
    fits = np.flatnonzero(pc.fill_null(pc.equal(pc.binary_length(column), size), False).to_numpy(zero_copy_only=False))
    raw = np.frombuffer(b"".join(column.take(pa.array(fits)).to_pylist()), np.uint8).reshape(-1, size)
    like = (raw[:, : len(head)] == np.frombuffer(head, np.uint8)).all(axis=1)
    out = np.zeros(len(column), bool)
    out[fits[like]] = True
    return out, np.ascontiguousarray(raw[like, len(head) :]).view("<f8")


def segments_cross(a, b) -> tuple[Array, Array]:
    """`crosses` for the pairs of two Arrow WKB columns that are a segment and an upright rectangle: (settled, crosses).

    Pairs of other shapes, and those so near a touch that rounding decides, are left unsettled.
    """
    sure, out = np.zeros(len(a), bool), np.zeros(len(a), bool)
    for low, high in ((a, b), (b, a)):
        is_line, line = of_shape(low, SEGMENT)
        is_four, four = of_shape(high, FOUR)
        both = is_line & is_four
        if not both.any():
            continue
        ax, ay, bx, by = line[both[is_line]].T
        x, y = four[both[is_four]].reshape(-1, 5, 2).transpose(2, 1, 0)
        upright = [(p[0] == p[1]) & (q[1] == q[2]) & (p[2] == p[3]) & (q[3] == q[0]) for p, q in ((x, y), (y, x))]
        x0, x1, y0, y1 = x.min(axis=0), x.max(axis=0), y.min(axis=0), y.max(axis=0)
        size = np.maximum.reduce([np.ones(len(ax)), *map(np.abs, (ax, ay, bx, by, x0, y0, x1, y1))])
        plain = (upright[0] | upright[1]) & (x[0] == x[4]) & (y[0] == y[4]) & (x0 < x1) & (y0 < y1) & np.isfinite(size)
        near = PointTest.NEAR * size
        doubt, apart, within = np.zeros(len(ax), bool), np.zeros(len(ax), bool), np.ones(len(ax), bool)
        for p, q, lo, hi in ((ax, bx, x0, x1), (ay, by, y0, y1)):
            for v in (p, q):
                doubt |= (np.abs(v - lo) <= near) | (np.abs(v - hi) <= near)
            first, last = np.minimum(p, q), np.maximum(p, q)
            apart |= (last < lo - near) | (first > hi + near)
            within &= (first > lo) & (last < hi)
        dx, dy = bx - ax, by - ay
        side = [dx * (v - ay) - dy * (u - ax) for u in (x0, x1) for v in (y0, y1)]
        low_side, high_side, slack = np.minimum.reduce(side), np.maximum.reduce(side), near * (np.abs(dx) + np.abs(dy))
        off = (low_side > slack) | (high_side < -slack)
        through = (low_side < -slack) & (high_side > slack)
        rows = np.flatnonzero(both)
        sure[rows] = plain & (apart | (~doubt & (within | off | through)))
        out[rows] = through & ~within & ~apart & sure[rows]
    return sure, out


def equals(a: Geom, b: Geom) -> bool:
    return (a.empty and b.empty) or (covers(a, b) and covers(b, a))


def distance(a: Geom, b: Geom) -> float:
    if a.empty or b.empty:
        return float("inf")
    if intersects(a, b):
        return 0.0
    return min(_to_edges(a.coords, b), _to_edges(b.coords, a))


def _to_edges(pts: Array, g: Geom) -> float:
    best, e = float("inf"), g.edges
    if len(g.points):
        q = np.array(g.points)
        best = float(np.hypot(pts[:, None, 0] - q[None, :, 0], pts[:, None, 1] - q[None, :, 1]).min())
    for lo in range(0, len(e), 1024):
        s = e[lo : lo + 1024]
        d = s[:, 2:] - s[:, :2]
        t = np.clip(((pts[:, None] - s[None, :, :2]) * d[None]).sum(axis=2) / np.maximum((d * d).sum(axis=1), 1e-300)[None], 0, 1)
        foot = s[None, :, :2] + t[..., None] * d[None]
        best = min(best, float(np.hypot(*(pts[:, None] - foot).transpose(2, 0, 1)).min()))
    return best


PREDICATES = {"intersects": intersects, "contains": contains, "within": lambda a, b: contains(b, a), "covers": covers, "covered_by": lambda a, b: covers(b, a), "touches": touches,
              "overlaps": overlaps, "crosses": crosses, "equals": equals, "disjoint": lambda a, b: not intersects(a, b)}


# Processing


def clip_ring(a: Array, axis: int, at: float, keep_low: bool) -> Array:
    """A ring's part on one side of a line across an axis."""
    if not len(a):
        return a
    side = a[:, axis] <= at if keep_low else a[:, axis] >= at
    if side.all():
        return a
    kept, cut = np.flatnonzero(side[:-1]), np.flatnonzero(side[:-1] != side[1:])
    p, q = a[cut], a[cut + 1]
    x = p + ((at - p[:, axis]) / (q[:, axis] - p[:, axis]))[:, None] * (q - p)
    x[:, axis] = at
    out = np.concatenate((a[kept], x))[np.argsort(np.concatenate((2 * kept, 2 * cut + 1)), kind="stable")]
    return closed(out) if len(out) >= 3 else np.empty((0, 2))


def clip_line(a: Array, axis: int, at: float, keep_low: bool) -> list[Array]:
    out, now = [], []
    for p, q in zip(a[:-1], a[1:]):
        s, t = ((p[axis] <= at, q[axis] <= at) if keep_low else (p[axis] >= at, q[axis] >= at))
        x = None
        if s != t:
            x = p + (at - p[axis]) / (q[axis] - p[axis]) * (q - p)
            x[axis] = at
        if s:
            now = now or [p]
        if s and t:
            now.append(q)
        elif s:
            out.append(np.array([*now, x]))
            now = []
        elif t:
            now = [x, q]
    if len(now) > 1:
        out.append(np.array(now))
    return out


def clip_half(g: Geom, axis: int, at: float, keep_low: bool) -> Geom:
    polys = []
    for p in g.polys:
        shell = clip_ring(p[0], axis, at, keep_low)
        if len(shell) >= 4 and abs(ring_area(shell)) > 0:
            polys.append([shell, *(c for r in p[1:] if len(c := clip_ring(r, axis, at, keep_low)) >= 4 and abs(ring_area(c)) > 0)])
    points = [p for p in g.points if (p[axis] <= at if keep_low else p[axis] >= at)]
    return Geom(g.kind, points, [x for a in g.lines for x in clip_line(a, axis, at, keep_low)], polys)


def clip(g: Geom, x0: float, y0: float, x1: float, y1: float) -> Geom:
    for axis, at, low in ((0, x0, False), (0, x1, True), (1, y0, False), (1, y1, True)):
        g = clip_half(g, axis, at, low)
    return g


def quad_split(g: Geom, threshold: int = 100, depth: int = 16) -> list[Geom]:
    """Pieces of at most `threshold` vertices from recursive quartering; the whole is their union."""
    if g.npoints() <= threshold or not depth or not (g.polys or g.lines):
        return [g]
    x0, y0, x1, y1 = g.box()
    mx, my = (x0 + x1) / 2, (y0 + y1) / 2
    out = []
    for low_x in (True, False):
        half = clip_half(g, 0, mx, low_x)
        for low_y in (True, False):
            piece = clip_half(half, 1, my, low_y)
            if not piece.empty:
                out += quad_split(piece, threshold, depth - 1)
    return out or [g]


def convex_hull(g: Geom) -> Geom:
    pts = np.unique(g.coords, axis=0)
    if len(pts) < 3:
        return Geom("LineString", lines=[pts]) if len(pts) == 2 else Geom("Point", points=list(pts))

    def half(seq):
        out = []
        for p in seq:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) - (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]) <= 0:
                out.pop()
            out.append(p)
        return out

    lower, upper = half(pts), half(pts[::-1])
    if len(lower) + len(upper) < 5:
        return Geom("LineString", lines=[np.array([lower[0], lower[-1]])])
    return Geom("Polygon", polys=[[closed(lower[:-1] + upper[:-1])]])


def simplify_line(a: Array, tolerance: float) -> Array:
    """Keeps the points that lie farther than the tolerance from the chord, outermost first."""
    keep, todo = np.zeros(len(a), bool), [(0, len(a) - 1)]
    keep[[0, -1]] = True
    while todo:
        i, j = todo.pop()
        if j - i < 2:
            continue
        d, p = a[j] - a[i], a[i + 1 : j] - a[i]
        n = np.hypot(*d)
        far = np.abs(d[0] * p[:, 1] - d[1] * p[:, 0]) / n if n else np.hypot(p[:, 0], p[:, 1])
        k = int(np.argmax(far))
        if far[k] > tolerance:
            keep[i + 1 + k] = True
            todo += [(i, i + 1 + k), (i + 1 + k, j)]
    return a[keep]


def simplify(g: Geom, tolerance: float) -> Geom:
    polys = [[s if len(s := simplify_line(r, tolerance)) >= 4 else r for r in p] for p in g.polys]
    return Geom(g.kind, g.points, [simplify_line(a, tolerance) for a in g.lines], polys)


def mapped(g: Geom, f) -> Geom:
    """f on (n, 2) arrays, applied to every coordinate."""
    return Geom(g.kind, [f(np.reshape(p, (1, 2)))[0] for p in g.points], [f(a) for a in g.lines], [[f(r) for r in p] for p in g.polys])


EARTH = 6378137.0


def to_mercator(a: Array) -> Array:
    lat = np.clip(a[:, 1], -85.05112877980659, 85.05112877980659)
    return np.stack((np.radians(a[:, 0]) * EARTH, np.log(np.tan(np.pi / 4 + np.radians(lat) / 2)) * EARTH), axis=1)


def from_mercator(a: Array) -> Array:
    return np.stack((np.degrees(a[:, 0] / EARTH), np.degrees(2 * np.arctan(np.exp(a[:, 1] / EARTH)) - np.pi / 2)), axis=1)
