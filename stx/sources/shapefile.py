"""Shapefiles: any number of them in one call, in parallel, zipped or not; and their writer."""

from __future__ import annotations

import io
import itertools
import struct
import zipfile

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition

from stx.functions import geometry as G
from stx.sources.bytesplit import Reader, list_files, locate
from stx.sources.geojson import FEATURE, Written, box_tests, passes, record_batches

RECORDS = 100_000  # of one file in one task
KIND = {1: "Point", 3: "LineString", 5: "Polygon", 8: "MultiPoint"}
LIMIT = 2_000_000_000  # a file's own bound
NOWHERE = struct.pack("<2d", float("nan"), float("nan"))  # an empty point


class Part(InputPartition):
    def __init__(self, path: str, first: int, last: int):
        self.path, self.first, self.last = path, first, last


def members(path: str) -> tuple[bytes, bytes, bytes] | None:
    """shp, shx and dbf of a zip."""
    r = Reader(path)
    with zipfile.ZipFile(io.BytesIO(r.at(0, r.size))) as z:
        names = {n.lower().rpartition(".")[2]: n for n in z.namelist()}
        return tuple(z.read(names[k]) if k in names else b"" for k in ("shp", "shx", "dbf")) if "shp" in names else None


def parse_shape(b: bytes) -> G.Geom | None:
    (kind,) = struct.unpack_from("<i", b, 0)
    kind %= 10
    if kind == 0:
        return None
    if kind == 1:
        return G.Geom("Point", points=[np.frombuffer(b, "<f8", 2, 4).astype(float)])
    if kind == 8:
        (n,) = struct.unpack_from("<i", b, 36)
        return G.Geom("MultiPoint", points=list(np.frombuffer(b, "<f8", 2 * n, 40).astype(float).reshape(n, 2)))
    parts, n = struct.unpack_from("<ii", b, 36)
    starts = [*struct.unpack_from(f"<{parts}i", b, 44), n]
    pts = np.frombuffer(b, "<f8", 2 * n, 44 + 4 * parts).astype(float).reshape(n, 2)
    rings = [pts[s:e] for s, e in zip(starts, starts[1:])]
    if kind == 3:
        return G.Geom("LineString" if parts == 1 else "MultiLineString", lines=rings)
    polys: list[list] = []
    for r in map(G.closed, rings):
        if G.ring_area(r) <= 0 or not polys:  # shells run clockwise
            polys.append([r])
        else:
            home = next((p for p in polys if G.inside(r[:1], [[p[0]]])[0]), polys[-1])
            home.append(r)
    return G.Geom("Polygon" if len(polys) == 1 else "MultiPolygon", polys=polys)


def dbf_fields(b: bytes) -> tuple[int, int, int, list[tuple[str, str, int, int]]]:
    n, head, size = struct.unpack_from("<IHH", b, 4)
    fields, at = [], 32
    while at < head - 1 and b[at] != 0x0D:
        fields.append((b[at : at + 11].split(b"\0")[0].decode("latin-1"), chr(b[at + 11]), b[at + 16], b[at + 17]))
        at += 32
    return n, head, size, fields


class ShapefileSource(DataSource):
    @classmethod
    def name(cls):
        return "stx_shapefile"

    def schema(self):
        return FEATURE

    def reader(self, schema):
        return PushedShapefileReader(self.options["path"]) if self.options.get("pushdown") == "true" else ShapefileReader(self.options["path"])

    def writer(self, schema, overwrite):
        return ShapefileWriter(self.options, schema)


class ShapefileReader(DataSourceReader):
    def __init__(self, path):
        self.path = path

    def partitions(self):
        parts = []
        for f, size in list_files(self.path, (".shp", ".zip")):
            if f.endswith(".zip"):
                parts.append(Part(f, 0, -1))
                continue
            n = (Reader(f[:-3] + "shx").size - 100) // 8
            parts += [Part(f, k, min(k + RECORDS, n)) for k in range(0, n, RECORDS)]
        return parts or [Part("", 0, 0)]

    tests: list = []

    def read(self, part):
        return record_batches(self.rows(part))

    def rows(self, part):
        if not part.path:
            return
        if part.path.endswith(".zip"):
            found = members(part.path)
            if not found:
                return
            shp, shx, dbf = found
            read_shp, read_dbf = (lambda lo, n: shp[lo : lo + n]), (lambda lo, n: dbf[lo : lo + n])
            last = (len(shx) - 100) // 8
            index = shx[100:]
        else:
            base = part.path[:-3]
            a, last = Reader(part.path), part.last
            index = Reader(base + "shx").at(100 + 8 * part.first, 8 * (last - part.first))
            read_shp = a.at
            try:
                read_dbf = Reader(base + "dbf").at
            except FileNotFoundError:
                read_dbf = lambda lo, n: b""
        head = read_dbf(0, 32)
        fields, start, size = [], 0, 0
        if len(head) == 32:
            (start,) = struct.unpack_from("<H", head, 8)
            _, start, size, fields = dbf_fields(read_dbf(0, start))
        where = np.frombuffer(index, ">i4").reshape(-1, 2) * 2
        step = 2000
        for k in range(0, len(where), step):
            w = where[k : k + step]
            lo, hi = int(w[0, 0]), int(w[-1, 0] + w[-1, 1] + 8)
            block = read_shp(lo, hi - lo)
            rows = read_dbf(start + (part.first + k) * size, size * len(w)) if size else b""
            props = dbf_rows(rows, fields, size) if size else [{}] * len(w)
            for (at, n), own in zip(w.tolist(), props):
                shape = wkb_of(block[at - lo + 8 : at - lo + 8 + n])
                if passes(shape, self.tests):
                    yield (*shape, own)


class PushedShapefileReader(ShapefileReader):
    """Drops records outside a pushed box by the box that each carries; the filters stay in the plan as well.

    Spark takes a reader of this kind only where spark.sql.python.filterPushdown.enabled is set.
    """

    def pushFilters(self, filters):  # noqa: N802
        filters = list(filters)
        self.tests = box_tests(filters)
        yield from filters


def wkb_of(b: bytes) -> tuple:
    """(geom, x0, y0, x1, y1, npts) of a record; points and single lines keep their bytes as they are."""
    kind = struct.unpack_from("<i", b, 0)[0] if len(b) >= 4 else 0
    if kind == 1:
        x, y = struct.unpack_from("<2d", b, 4)
        return b"\x01\x01\x00\x00\x00" + b[4:20], x, y, x, y, 1
    if kind == 3:
        parts, n = struct.unpack_from("<ii", b, 36)
        if parts == 1:
            return b"\x01\x02\x00\x00\x00" + b[40:44] + b[48 : 48 + 16 * n], *struct.unpack_from("<4d", b, 4), n
    g = parse_shape(b) if kind else None
    if g is None:
        return None, None, None, None, None, 0
    return G.to_wkb(g), *(g.box() or (None,) * 4), g.npoints()


def dbf_rows(b: bytes, fields, size: int) -> list[dict[str, str]]:
    """Attributes of records, column by column; empty values are left out."""
    offsets = np.cumsum([1, *(f[2] for f in fields[:-1])]).tolist()
    table = np.frombuffer(b, np.dtype({"names": [str(i) for i in range(len(fields))], "formats": [f"S{f[2]}" for f in fields], "offsets": offsets, "itemsize": size}), len(b) // size) if fields else None
    out: list[dict[str, str]] = [{} for _ in range(len(b) // size)]
    for i, (name, *_) in enumerate(fields):
        for own, v in zip(out, table[str(i)].tolist()):
            if text := v.decode("utf-8", "replace").strip(" \0"):
                own[name] = text
    return out


def shape_bytes(g: G.Geom | None) -> tuple[int, bytes]:
    if g is None or g.empty:
        return 0, struct.pack("<i", 0)
    if g.points and not (g.lines or g.polys):
        if len(g.points) == 1 and g.kind == "Point":
            return 1, struct.pack("<i", 1) + np.asarray(g.points[0], "<f8").tobytes()
        return 8, struct.pack("<i4di", 8, *g.box(), len(g.points)) + np.array(g.points, "<f8").tobytes()
    if g.polys:
        rings = [r[::-1] if (G.ring_area(r) > 0) == (i == 0) else r for p in g.polys for i, r in enumerate(p)]
        kind = 5
    else:
        rings, kind = g.lines, 3
    starts = np.cumsum([0, *(len(r) for r in rings)])
    return kind, struct.pack("<i4dii", kind, *g.box(), len(rings), int(starts[-1])) + starts[:-1].astype("<i4").tobytes() + np.concatenate(rings).astype("<f8").tobytes()


def shape_of(wkb: bytes | None) -> tuple[int, bytes]:
    """Kind and body of a record; points and lines in little-endian form keep their bytes as they are."""
    if wkb is not None and len(wkb) == 21 and wkb[:5] == b"\x01\x01\x00\x00\x00" and wkb[5:] != NOWHERE:
        return 1, b"\x01\x00\x00\x00" + wkb[5:]
    if wkb is not None and wkb[:5] == b"\x01\x02\x00\x00\x00" and len(wkb) > 9:
        n = struct.unpack_from("<I", wkb, 5)[0]
        xy = np.frombuffer(wkb, "<f8", 2 * n, 9)
        return 3, struct.pack("<i4dii", 3, xy[0::2].min(), xy[1::2].min(), xy[0::2].max(), xy[1::2].max(), 1, n) + b"\x00\x00\x00\x00" + wkb[9:]
    return shape_bytes(None if wkb is None else G.from_wkb(wkb))


class ShapefileWriter(DataSourceArrowWriter):
    """One set of files for each partition and geometry kind, begun anew before a file's bound."""

    def __init__(self, options, schema):
        self.path, self.zipped = options["path"], options.get("zipped", "false") == "true"
        self.fields = [(f.name, f.dataType.typeName()) for f in schema.fields]

    def write(self, batches):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        at = [n for n, _ in self.fields].index("geom")
        attrs = [(i, n, t) for i, (n, t) in enumerate(self.fields) if i != at and t not in ("map", "binary")]
        sets: dict[int, list] = {}
        done = []
        rows = (r for b in batches for r in zip(b.column(at).to_pylist(), zip(*(b.column(i).to_pylist() for i, _, _ in attrs)) if attrs else itertools.repeat(())))
        for wkb, values in rows:
            kind, body = shape_of(wkb)
            own = sets.setdefault(kind, [[], [], 0])
            own[0].append(body)
            own[1].append(values)
            own[2] += len(body) + 8
            if own[2] > LIMIT // 4:
                done.append(self.flush(part, len(done), kind, *sets.pop(kind)[:2], attrs))
        for kind, own in sets.items():
            done.append(self.flush(part, len(done), kind, *own[:2], attrs))
        return Written([n for d in done for n in d], None)

    def flush(self, part, n, kind, bodies, values, attrs):
        boxes = [struct.unpack_from("<4d", b, 4) if kind != 1 else (*struct.unpack_from("<2d", b, 4),) * 2 for b in bodies if kind]
        box = (min(b[0] for b in boxes), min(b[1] for b in boxes), max(b[2] for b in boxes), max(b[3] for b in boxes)) if boxes else (0.0,) * 4
        shp, shx, offset = bytearray(), bytearray(), 100
        for i, b in enumerate(bodies):
            shx += struct.pack(">ii", offset // 2, len(b) // 2)
            shp += struct.pack(">ii", i + 1, len(b) // 2) + b
            offset += 8 + len(b)

        def head(size):
            return struct.pack(">7i", 9994, 0, 0, 0, 0, 0, size // 2) + struct.pack("<2i8d", 1000, kind, *box, 0, 0, 0, 0)

        parts = {"shp": head(100 + len(shp)) + shp, "shx": head(100 + len(shx)) + shx, "dbf": dbf_bytes([(n, t) for _, n, t in attrs], values), "cpg": b"UTF-8"}
        name = f"part-{part:05d}-{n:03d}"
        if self.zipped:
            out = io.BytesIO()
            with zipfile.ZipFile(out, "w", zipfile.ZIP_DEFLATED) as z:
                for k, v in parts.items():
                    z.writestr(f"{name}.{k}", bytes(v))
            parts = {"zip": out.getvalue()}
        system, p = locate(self.path)
        system.create_dir(p, recursive=True)
        import uuid

        tag, out = uuid.uuid4().hex, []
        for k, v in parts.items():
            hidden = f"{p}/.{name}.{k}.{tag}"
            with system.open_output_stream(hidden) as f:
                f.write(bytes(v))
            out.append((hidden, f"{name}.{k}"))
        return out

    def commit(self, messages):
        system, p = locate(self.path)
        for m in messages:
            for hidden, name in m.name if m else []:
                system.move(hidden, f"{p}/{name}")

    def abort(self, messages):
        system, _ = locate(self.path)
        for m in messages:
            for hidden, _ in m.name if m else []:
                system.delete_file(hidden)


def dbf_bytes(fields, rows) -> bytes:
    def text(v, t):
        return "" if v is None else ("T" if v else "F") if t == "boolean" else repr(float(v)) if t in ("double", "float") else str(v)

    kinds = {"long": "N", "integer": "N", "short": "N", "byte": "N", "double": "F", "float": "F", "boolean": "L", "decimal": "N"}
    cells = [[text(v, t).encode() for v, (_, t) in zip(r, fields)] for r in rows]
    sizes = [min(254, max([1, *(len(r[i]) for r in cells)])) for i in range(len(fields))]
    head = 33 + 32 * len(fields)
    out = bytearray(struct.pack("<4BIHH20x", 3, 124, 1, 1, len(rows), head, 1 + sum(sizes)))
    names: set[str] = set()
    for (name, t), size in zip(fields, sizes):
        short, k = name[:10], 1
        while short in names:
            short = f"{name[:8]}_{k}"
            k += 1
        names.add(short)
        out += short.encode("latin-1", "replace").ljust(11, b"\0") + kinds.get(t, "C").encode() + b"\0" * 4 + bytes((size, 0)) + b"\0" * 14
    out += b"\r"
    for r in cells:
        out += b" " + b"".join(c[:s].ljust(s) for c, s in zip(r, sizes))
    return bytes(out + b"\x1a")


def read_shapefile(spark: SparkSession, path: str) -> DataFrame:
    """All Shapefiles below a path, plain or zipped, in one DataFrame."""
    spark.dataSource.register(ShapefileSource)
    pushed = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")
    return spark.read.format("stx_shapefile").option("path", path).option("pushdown", pushed).load()


def write_shapefile(df: DataFrame, path: str, zipped: bool = False) -> None:
    df.sparkSession.dataSource.register(ShapefileSource)
    df.write.format("stx_shapefile").option("path", path).option("zipped", str(zipped).lower()).mode("append").save()
