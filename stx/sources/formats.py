"""CSV, WKT, GPX, KML, GeoTIFF, HDF, the reader by format name, and the converter."""

from __future__ import annotations

import html
import io
import struct
import xml.etree.ElementTree as ET
import zipfile
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.functions import geometry as G
from stx.functions.sql import st
from stx.sources.bytesplit import list_files, locate, whole
from stx.sources.geojson import read_geojson, write_geojson
from stx.sources.shapefile import read_shapefile, write_shapefile

TASK_BYTES = 64 << 20
TILES = "layer string, tile_id long, col0 int, row0 int, width int, height int, dx double, dy double, nodata double, x_origin double, y_origin double, pixels array<float>"


def read_csv_points(spark: SparkSession, path: str, x: str, y: str, sep: str = ",", header: bool = True, schema: str | None = None) -> DataFrame:
    """Points of delimited text (bzip2 files split by block), with the other columns as they are."""
    reader = spark.read.option("sep", sep).option("header", header)
    df = reader.schema(schema).csv(path) if schema else reader.option("inferSchema", True).csv(path)
    return df.withColumn("x", F.col(x).cast("double")).withColumn("y", F.col(y).cast("double"))


def read_wkt(spark: SparkSession, path: str, geom_col: str, sep: str = "\t", header: bool = True, schema: str | None = None) -> DataFrame:
    reader = spark.read.option("sep", sep).option("header", header)
    df = reader.schema(schema).csv(path) if schema else reader.csv(path)
    return with_boxes(df.withColumn("geom", st("ST_GeomFromWKT", geom_col)))


def with_boxes(df: DataFrame) -> DataFrame:
    """Box columns and npts from geom, decoding each geometry once."""
    kind = "struct<x0:double,y0:double,x1:double,y1:double,npts:int>"

    def run(g: pa.Array) -> pa.Array:
        rows = [None if w is None else G.from_wkb(w) for w in g.to_pylist()]
        return pa.array([None if x is None else dict(zip(("x0", "y0", "x1", "y1"), x.box() or (None,) * 4), npts=x.npoints()) for x in rows], pa.struct([("x0", pa.float64()), ("y0", pa.float64()), ("x1", pa.float64()), ("y1", pa.float64()), ("npts", pa.int32())]))

    run.__annotations__ = {"g": pa.Array, "return": pa.Array}
    return df.withColumn("__b", F.arrow_udf(run, kind)("geom")).select(*df.columns, "__b.*")


def write_wkt(df: DataFrame, path: str, sep: str = "\t", compression: str | None = None) -> None:
    out = df.withColumn("geom", st("ST_AsText", "geom")).drop("x0", "y0", "x1", "y1", "npts")
    out.write.option("sep", sep).option("header", True).option("compression", compression or "none").mode("overwrite").csv(path)


def write_csv_points(df: DataFrame, path: str, sep: str = ",", compression: str | None = None) -> None:
    df.write.option("sep", sep).option("header", True).option("compression", compression or "none").mode("overwrite").csv(path)


def per_file(spark: SparkSession, path: str, suffixes: tuple[str, ...], parse, schema: str) -> DataFrame:
    """Rows that `parse(path)` yields; tasks get files of about TASK_BYTES together, whatever their number."""
    found = list_files(path, suffixes)
    files, wide = [f for f, _ in found], 2 * spark.sparkContext.defaultParallelism
    tasks = max(1, min(len(files), max(wide, -(-sum(size for _, size in found) // TASK_BYTES))))
    names = [c.split()[0] for c in schema.split(", ")]
    kinds = spark.createDataFrame([], schema).toArrow().schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for f in b.column(0).to_pylist():
                held = []
                for r in parse(f):
                    held.append(r)
                    if len(held) == 10_000:
                        yield pa.record_batch([pa.array(list(c), kinds.field(i).type) for i, c in enumerate(zip(*held))], names=names)
                        held = []
                if held:
                    yield pa.record_batch([pa.array(list(c), kinds.field(i).type) for i, c in enumerate(zip(*held))], names=names)

    paths = spark.createDataFrame([(f,) for f in files], "path string").repartition(tasks)
    return paths.mapInArrow(run, schema)


def gpx_points(path: str) -> Iterator[tuple]:
    """Points of tracks, routes and waypoints as the file streams by."""
    track = segment = -1
    for event, e in ET.iterparse(io.BytesIO(whole(path)), events=("start", "end")):
        tag = e.tag.rpartition("}")[2]
        if event == "start":
            track += tag in ("trk", "rte")
            segment += tag == "trkseg"
        elif tag in ("trkpt", "rtept", "wpt"):
            inner = {c.tag.rpartition("}")[2]: c.text for c in e}
            yield path.rpartition("/")[2], max(track, 0), max(segment, 0), float(e.get("lon")), float(e.get("lat")), inner.get("time"), float(inner["ele"]) if inner.get("ele") else None
            e.clear()


def read_gpx(spark: SparkSession, path: str) -> DataFrame:
    df = per_file(spark, path, (".gpx", ".gpx.gz"), gpx_points, "file string, track int, segment int, x double, y double, time string, ele double")
    return df.withColumn("t", F.to_timestamp("time")).drop("time")


# KML


def kml_geometry(g: G.Geom) -> str:
    def c(a) -> str:
        return "<coordinates>" + " ".join(f"{G.num(x)},{G.num(y)}" for x, y in np.reshape(a, (-1, 2))) + "</coordinates>"

    parts = [f"<Point>{c(p)}</Point>" for p in g.points] + [f"<LineString>{c(a)}</LineString>" for a in g.lines]
    for p in g.polys:
        holes = "".join(f"<innerBoundaryIs><LinearRing>{c(h)}</LinearRing></innerBoundaryIs>" for h in p[1:])
        parts.append(f"<Polygon><outerBoundaryIs><LinearRing>{c(p[0])}</LinearRing></outerBoundaryIs>{holes}</Polygon>")
    return parts[0] if len(parts) == 1 else f"<MultiGeometry>{''.join(parts)}</MultiGeometry>"


def write_files(df: DataFrame, path: str, render, suffix: str) -> list[str]:
    """One file for each partition that has rows: a task writes under a hidden name, and names of
    finished tasks alone are moved into place."""
    names = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        data = render((dict(zip(names, r)) for b in batches for r in zip(*(c.to_pylist() for c in b.columns))))
        if data is not None:
            name = f"part-{TaskContext.get().partitionId():05d}.{suffix}"
            system, p = locate(path)
            system.create_dir(p, recursive=True)
            hidden = f"{p}/.{name}.{uuid.uuid4().hex}"
            with system.open_output_stream(hidden) as f:
                f.write(data)
            yield pa.record_batch([pa.array([hidden]), pa.array([name])], names=["hidden", "name"])

    done = df.mapInArrow(run, "hidden string, name string").collect()  # one row a file
    system, p = locate(path)
    for r in done:
        system.move(r.hidden, f"{p}/{r.name}")
    return sorted(r.name for r in done)


def write_kml(df: DataFrame, path: str, zipped: bool = False) -> list[str]:
    def render(rows):
        marks = []
        for r in rows:
            data = "".join(f'<Data name="{html.escape(k)}"><value>{html.escape(str(v))}</value></Data>' for k, v in r.items() if k != "geom" and v is not None)
            marks.append(f"<Placemark><ExtendedData>{data}</ExtendedData>{kml_geometry(G.from_wkb(r['geom'])) if r['geom'] else ''}</Placemark>")
        if not marks:
            return None
        text = ('<?xml version="1.0" encoding="UTF-8"?><kml xmlns="http://www.opengis.net/kml/2.2"><Document>' + "".join(marks) + "</Document></kml>").encode()
        if not zipped:
            return text
        out = io.BytesIO()
        with zipfile.ZipFile(out, "w", zipfile.ZIP_DEFLATED) as z:
            z.writestr("doc.kml", text)
        return out.getvalue()

    return write_files(df, path, render, "kmz" if zipped else "kml")


# GeoTIFF

SIZES = {1: 1, 2: 1, 3: 2, 4: 4, 5: 8, 11: 4, 12: 8, 16: 8}
CODE = {1: "B", 3: "H", 4: "I", 11: "f", 12: "d", 16: "Q"}


def tiff_tags(b: bytes) -> tuple[str, dict[int, tuple]]:
    e = "<" if b[:2] == b"II" else ">"
    (at,) = struct.unpack_from(f"{e}I", b, 4)
    (n,) = struct.unpack_from(f"{e}H", b, at)
    tags = {}
    for i in range(n):
        tag, kind, count = struct.unpack_from(f"{e}HHI", b, at + 2 + 12 * i)
        size = SIZES.get(kind, 1) * count
        place = at + 10 + 12 * i if size <= 4 else struct.unpack_from(f"{e}I", b, at + 10 + 12 * i)[0]
        tags[tag] = (b[place : place + count].rstrip(b"\0"),) if kind == 2 else struct.unpack_from(f"{e}{count}{CODE[kind]}", b, place) if kind in CODE else ()
    return e, tags


def lzw(data: bytes) -> bytes:
    """TIFF's variable-width codes, most significant bit first."""
    out, table, width, acc, have, prev = bytearray(), None, 9, 0, 0, None
    for byte in data:
        acc, have = (acc << 8) | byte, have + 8
        while have >= width:
            code = (acc >> (have - width)) & ((1 << width) - 1)
            have -= width
            acc &= (1 << have) - 1
            if code == 256:
                table, width, prev = [bytes((i,)) for i in range(256)] + [b"", b""], 9, None
                continue
            if code == 257 or table is None:
                return bytes(out)
            entry = table[code] if code < len(table) else prev + prev[:1]
            out += entry
            if prev is not None:
                table.append(prev + entry[:1])
            prev = entry
            if len(table) + 1 >= 1 << width and width < 12:
                width += 1
    return bytes(out)


def tiff_tiles(path: str) -> Iterator[tuple]:
    b = whole(path)
    e, t = tiff_tags(b)
    w, h = t[256][0], t[257][0]
    bits, form, packed = t.get(258, (8,))[0], t.get(339, (1,))[0], t.get(259, (1,))[0]
    kind = np.dtype(f"{e}{ {1: 'u', 2: 'i', 3: 'f'}[form] }{bits // 8}")
    tw, th = (t[322][0], t[323][0]) if 322 in t else (w, t.get(278, (h,))[0])
    offsets, counts = (t[324], t[325]) if 324 in t else (t[273], t[279])
    scale, tie = t.get(33550, (1.0, 1.0, 0.0)), t.get(33922, (0.0,) * 6)
    nodata = float(t[42113][0]) if 42113 in t and t[42113][0] else None
    across = -(-w // tw)
    for i, (o, n) in enumerate(zip(offsets, counts)):
        raw = b[o : o + n]
        raw = zlib.decompress(raw) if packed in (8, 32946) else lzw(raw) if packed == 5 else raw
        rows = len(raw) // (tw * kind.itemsize)
        v = np.frombuffer(raw, kind, rows * tw).reshape(rows, tw)
        if t.get(317, (1,))[0] == 2:
            v = np.cumsum(v, axis=1, dtype=v.dtype)
        c, r = (i % across) * tw, (i // across) * th
        v = v[: h - r, : w - c]
        yield path.rpartition("/")[2], i, c, r, v.shape[1], v.shape[0], float(scale[0]), float(scale[1]), nodata, float(tie[3]), float(tie[4]), v.astype(float).ravel().tolist()


def read_geotiff(spark: SparkSession, path: str) -> DataFrame:
    """Tiles or strips of all GeoTIFFs below a path; rows count downward from the origin."""
    return per_file(spark, path, (".tif", ".tiff"), tiff_tiles, TILES)


def geotiff_bytes(v: np.ndarray, dx: float, dy: float, x: float, y: float, nodata: float | None = None, compress: bool = False, strip: int = 64) -> bytes:
    v = np.ascontiguousarray(v, "<f4")
    h, w = v.shape
    strips = [v[r : r + strip].tobytes() for r in range(0, h, strip)]
    strips = [zlib.compress(s) for s in strips] if compress else strips
    tags = [(256, 3, (w,)), (257, 3, (h,)), (258, 3, (32,)), (259, 3, (8 if compress else 1,)), (262, 3, (1,)), (273, 4, None), (277, 3, (1,)), (278, 3, (min(strip, h),)), (279, 4, tuple(map(len, strips))), (339, 3, (3,)), (33550, 12, (dx, dy, 0.0)), (33922, 12, (0.0, 0.0, 0.0, x, y, 0.0))]
    if nodata is not None:
        tags.append((42113, 2, repr(nodata).encode() + b"\0"))
    head = 8 + 2 + 12 * len(tags) + 4
    extra, entries = bytearray(), []
    sizes = sum(len(v) if k == 2 else SIZES[k] * len(v or strips) for _, k, v in tags if (len(v) if k == 2 else SIZES[k] * len(v or strips)) > 4)
    offsets = tuple(int(o) for o in head + sizes + np.cumsum([0, *map(len, strips[:-1])]))
    for tag, k, value in tags:
        value = offsets if value is None else value
        body = value if k == 2 else struct.pack(f"<{len(value)}{CODE[k]}", *value)
        if len(body) > 4:
            entries.append(struct.pack("<HHII", tag, k, len(value), head + len(extra)))
            extra += body
        else:
            entries.append(struct.pack("<HHI", tag, k, len(value)) + body.ljust(4, b"\0"))
    return b"II*\0" + struct.pack("<IH", 8, len(tags)) + b"".join(entries) + b"\0" * 4 + bytes(extra) + b"".join(strips)


def write_geotiff(tiles: DataFrame, path: str, compress: bool = False) -> list[str]:
    """One file for each tile's partition row: `layer`, tile size and origin are the tile's own."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, p = locate(path)
        system.create_dir(p, recursive=True)
        for b in batches:
            names = []
            for r in b.to_pylist():
                v = np.array(r["pixels"], float).reshape(r["height"], r["width"])
                name = f"tile-{r['tile_id']:08d}.tif"
                with system.open_output_stream(f"{p}/{name}") as f:
                    f.write(geotiff_bytes(v, r["dx"], r["dy"], r["col0"] * r["dx"], r["row0"] * r["dy"], r.get("nodata"), compress))
                names.append(name)
            yield pa.record_batch([pa.array(names, pa.string())], names=["name"])

    return sorted(r.name for r in tiles.mapInArrow(rows, "name string").collect())


def read_hdf(spark: SparkSession, path: str, dataset: str) -> DataFrame:
    """Tiles of an HDF dataset; needs h5py, which is not part of every installation."""
    try:
        import h5py  # noqa: F401
    except ImportError as e:
        raise NotImplementedError("reading HDF needs the h5py library, which is not installed here") from e

    def parse(f: str) -> Iterator[tuple]:
        import h5py

        with h5py.File(io.BytesIO(whole(f))) as h:
            v = np.asarray(h[dataset], float)
            yield f.rpartition("/")[2], 0, 0, 0, v.shape[1], v.shape[0], 1.0, 1.0, None, 0.0, 0.0, v.ravel().tolist()

    return per_file(spark, path, (".h5", ".hdf", ".hdf5"), parse, TILES)


# By name

READERS = {"geojson": read_geojson, "shapefile": read_shapefile, "gpx": read_gpx, "geotiff": read_geotiff, "csv": read_csv_points, "wkt": read_wkt, "hdf": read_hdf}
WRITERS = {"geojson": write_geojson, "shapefile": write_shapefile, "kml": write_kml, "wkt": write_wkt, "csv": write_csv_points, "geotiff": write_geotiff}


def read_spatial(spark: SparkSession, path: str, fmt: str, **options) -> DataFrame:
    if fmt not in READERS:
        raise ValueError(f"formats are {', '.join(READERS)}")
    return READERS[fmt](spark, path, **options)


def convert(spark: SparkSession, src: str, src_fmt: str, dst: str, dst_fmt: str, read: dict | None = None, write: dict | None = None, parts: int | None = None) -> None:
    """Reads, decompresses, converts and writes in one stage; `parts=1` is the sequential baseline."""
    df = read_spatial(spark, src, src_fmt, **(read or {}))
    if "geom" not in df.columns and dst_fmt != "csv":
        df = df.withColumn("geom", st("ST_Point", "x", "y"))
    WRITERS[dst_fmt](df.coalesce(parts) if parts else df, dst, **(write or {}))
