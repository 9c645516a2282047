"""Map images: single-level, full pyramids, and an index that stores only costly tiles.

The adaptive index counts records on the finest grid that is asked for, rolls the counts up, and
classifies: an *image* tile holds at least `threshold` records and is stored as a picture; a *data*
tile holds fewer but its parent is an image, so it is drawn on request from the laid-out records, of
which it needs fewer than `threshold`; below a data tile everything is *shallow*; a tile without
records is *empty*. Counts are sparse rows, so deep levels cost what the data costs, not 4^z.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.functions.sql import cell
from stx.types import Box, box_columns

TILE = 256
#: Levels that one aggregation rolls up, and wanted tiles that are broadcast at most.
STEPS, HEAVY_ROWS = 3, 200_000
#: Records of a file of the laid-out data at least; a request reads the row groups that its box meets.
PART_ROWS = 50_000
LIMIT = 85.05112877980659


def png(gray: np.ndarray) -> bytes:
    """An 8-bit grey image with transparency from a 2-d array of 0..255, row 0 on top."""
    h, w = gray.shape
    rows = np.zeros((h, 1 + 2 * w), np.uint8)
    rows[:, 1::2], rows[:, 2::2] = 255 - gray, np.where(gray > 0, 255, 0)

    def chunk(kind: bytes, data: bytes) -> bytes:
        return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))

    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", w, h, 8, 4, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(rows.tobytes())) + chunk(b"IEND", b"")


def shade(counts: np.ndarray, style: str = "heat") -> np.ndarray:
    """Grey levels of counts: logarithmic, or plain marks."""
    if style == "marks":
        return np.where(counts > 0, 255, 0).astype(np.uint8)
    top = np.log1p(counts.max()) or 1.0
    return np.where(counts > 0, 40 + 215 * np.log1p(counts) / top, 0).astype(np.uint8)


def pixel_counts(df: DataFrame, w: int, h: int, box: Box) -> DataFrame:
    """(px, py, n) of points, in columns alone."""
    inside = (F.col("x") >= box.lo[0]) & (F.col("x") <= box.hi[0]) & (F.col("y") >= box.lo[1]) & (F.col("y") <= box.hi[1])
    px, py = cell(F.col("x"), box.lo[0], box.sides[0] / w, w), cell(F.col("y"), box.lo[1], box.sides[1] / h, h)
    return df.where(inside).groupBy(px.alias("px"), py.alias("py")).agg(F.count(F.lit(1)).alias("n"))


def shape_counts(df: DataFrame, w: int, h: int, box: Box) -> DataFrame:
    """(px, py, n) of geometries' outlines: each task draws on one canvas, canvases add up by pixel."""
    from stx.functions import geometry as G

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        canvas = np.zeros((w, h), np.int64)
        for b in batches:
            for wkb in b.column(0).to_pylist():
                if wkb is not None:
                    g = G.from_wkb(wkb)
                    px = [draw(e, w, h, box) for e in g.edges] + [draw(np.concatenate((p, p)), w, h, box) for p in g.points]
                    if px:
                        at = np.unique(np.concatenate(px), axis=0)
                        np.add.at(canvas, (at[:, 0], at[:, 1]), 1)
        x, y = np.nonzero(canvas)
        yield pa.record_batch([pa.array(x.astype(np.int32)), pa.array(y.astype(np.int32)), pa.array(canvas[x, y])], names=["px", "py", "n"])

    return df.select("geom").mapInArrow(run, "px int, py int, n long").groupBy("px", "py").agg(F.sum("n").alias("n"))


def draw(e: np.ndarray, w: int, h: int, box: Box) -> np.ndarray:
    """Pixels of a segment."""
    a = (e.reshape(2, 2) - box.lo) / np.array(box.sides) * (w, h)
    n = int(np.ceil(np.abs(a[1] - a[0]).max())) + 1
    p = np.floor(a[0] + np.linspace(0, 1, n + 1)[:, None] * (a[1] - a[0])).astype(int)
    p = np.where(p == (w, h), p - 1, p)
    return p[(p[:, 0] >= 0) & (p[:, 0] < w) & (p[:, 1] >= 0) & (p[:, 1] < h)]


def plot_image(df: DataFrame, w: int, h: int, path: str | None = None, box: Box | None = None, style: str = "heat") -> bytes:
    """One picture of the whole dataset, or of a box; what reaches the driver has w * h rows at most."""
    if box is None:
        r = box_columns(df).agg(F.min("x0"), F.min("y0"), F.max("x1"), F.max("y1")).first()
        box = Box.of(*r) if r[0] is not None else Box.of(0, 0, 1, 1)
    table = (pixel_counts(df, w, h, box) if "geom" not in df.columns else shape_counts(df, w, h, box)).toArrow()
    canvas = np.zeros((h, w))
    canvas[h - 1 - table["py"].to_numpy(), table["px"].to_numpy()] = table["n"].to_numpy()
    out = png(shade(canvas, style))
    if path:
        with open(path, "wb") as f:
            f.write(out)
    return out


def drawn_pixels(image: bytes) -> int:
    """How many pixels of one of our pictures are not transparent."""
    w, h = struct.unpack(">II", image[16:24])
    n = struct.unpack(">I", image[33:37])[0]
    rows = np.frombuffer(zlib.decompress(image[41 : 41 + n]), np.uint8).reshape(h, 1 + 2 * w)
    return int((rows[:, 2::2] > 0).sum())


def client_features(df: DataFrame, limit: int = 10_000) -> list[str]:
    """A small result as JSON lines for a browser to draw."""
    return df.limit(limit).toJSON().collect()


# Pyramids


def unit(df: DataFrame, box: Box, mercator: bool = False) -> DataFrame:
    """Points with u, v in the unit square; v grows downward, as tiles count."""
    if mercator:
        lat = F.radians("y")
        v = F.round((F.lit(1.0) - F.ln(F.tan(lat / 2 + F.lit(np.pi / 4))) / F.lit(np.pi)) / 2, 12)  # a tile edge is an edge whatever the last digits of tan and ln
        return df.where((F.abs("y") <= LIMIT) & (F.abs("x") <= 180.0)).withColumns({"u": (F.col("x") + 180.0) / 360.0, "v": v})
    return df.withColumns({"u": (F.col("x") - box.lo[0]) / box.sides[0], "v": (F.col("y") - box.lo[1]) / box.sides[1]}).where("u >= 0 AND u <= 1 AND v >= 0 AND v <= 1")


def tile_counts(df: DataFrame, zoom: int, box: Box, mercator: bool = False) -> DataFrame:
    """(z, x, y, n) of all tiles with records, levels 0 to zoom: one scan, then roll-ups by four."""
    n = 1 << zoom
    u = unit(df, box, mercator)
    base = u.groupBy(cell(F.col("u"), 0.0, 1.0 / n, n).alias("x"), cell(F.col("v"), 0.0, 1.0 / n, n).alias("y")).agg(F.count(F.lit(1)).alias("n"))
    levels = base.withColumn("z", F.explode(F.sequence(F.lit(0), F.lit(zoom))))
    shift = F.lit(zoom) - F.col("z")
    return levels.groupBy("z", F.call_function("shiftright", F.col("x"), shift).alias("x"), F.call_function("shiftright", F.col("y"), shift).alias("y")).agg(F.sum("n").alias("n"))


def tile_classes(counts: DataFrame, threshold: int) -> DataFrame:
    """(z, x, y, n, class) for tiles with records."""
    parents = counts.select((F.col("z") + 1).alias("z"), F.col("x").alias("px"), F.col("y").alias("py"), F.col("n").alias("pn")).where(F.col("pn") >= threshold)
    c = counts.withColumns({"px": F.shiftright("x", 1), "py": F.shiftright("y", 1)})
    c = c.join(parents, ["z", "px", "py"], "left")
    kind = F.when(F.col("n") >= threshold, "image").when((F.col("z") == 0) | F.col("pn").isNotNull(), "data").otherwise("shallow")
    return c.select("z", "x", "y", "n", kind.alias("class"))


def places(u: DataFrame, heavy: DataFrame, top: int, most: int = HEAVY_ROWS) -> DataFrame:
    """The points with `d`, the deepest level whose tile of them is wanted; points of no such tile go.

    Wanted tiles nest, so one look at each level settles it: a broadcast join of that level's tiles
    where their counted number allows, else one shuffle join of the points' tiles at the deepest level.
    """
    n = 1 << top
    at = u.withColumns({"tx": cell(F.col("u"), 0.0, 1.0 / n, n), "ty": cell(F.col("v"), 0.0, 1.0 / n, n)})
    if heavy.count() <= most:
        at = at.withColumn("d", F.lit(-1))
        for z in range(top + 1):
            level = heavy.where(F.col("z") == z).select(F.col("x").alias("hx"), F.col("y").alias("hy"))
            here = (F.shiftright("tx", top - z) == F.col("hx")) & (F.shiftright("ty", top - z) == F.col("hy"))
            at = at.join(F.broadcast(level), here, "left").withColumn("d", F.when(F.col("hx").isNotNull(), z).otherwise(F.col("d"))).drop("hx", "hy")
        return at.where("d >= 0").drop("tx", "ty")
    shift = F.lit(top) - F.col("z")
    tiles = at.select("tx", "ty").distinct().withColumn("z", F.explode(F.sequence(F.lit(0), F.lit(top))))
    tiles = tiles.withColumns({"x": F.call_function("shiftright", F.col("tx"), shift), "y": F.call_function("shiftright", F.col("ty"), shift)})
    deep = tiles.join(heavy.select("z", "x", "y"), ["z", "x", "y"], "left_semi").groupBy("tx", "ty").agg(F.max("z").alias("d"))
    return at.join(deep, ["tx", "ty"]).drop("tx", "ty")


def pixels(placed: DataFrame, zooms: int, size: int = TILE) -> DataFrame:
    """(z, gx, gy, n): records by pixel of each level from 0 to each record's own depth `d`.

    Each record is counted once, at its depth; STEPS levels at a time, counts then roll up by four, so
    that the work above the deepest level is a fraction of it.
    """
    side = F.call_function("shiftleft", F.lit(size), F.col("d"))
    gx, gy = (F.least(F.floor(F.col(c) * side), side - 1).cast("int") for c in ("u", "v"))
    base = placed.groupBy("d", gx.alias("gx"), gy.alias("gy")).agg(F.count(F.lit(1)).alias("n"))
    out, carry, high = [], None, zooms
    while high >= 0:
        low = max(0, high - STEPS + 1)
        rows = base.where(F.col("d").between(low, high))
        rows = rows if carry is None else rows.union(carry.select(F.lit(high).alias("d"), F.shiftright("gx", 1).alias("gx"), F.shiftright("gy", 1).alias("gy"), "n"))
        rows = rows.withColumn("z", F.explode(F.sequence(F.lit(low), F.col("d"))))
        up = F.col("d") - F.col("z")
        rows = rows.groupBy("z", F.call_function("shiftright", F.col("gx"), up).alias("gx"), F.call_function("shiftright", F.col("gy"), up).alias("gy")).agg(F.sum("n").alias("n"))
        out.append(rows)
        carry, high = rows.where(F.col("z") == low), low - 1
    whole = out[0]
    for rows in out[1:]:
        whole = whole.union(rows)
    return whole


def render(df: DataFrame, wanted: DataFrame | None, zooms: int, box: Box, mercator: bool = False, style: str = "heat", size: int = TILE) -> DataFrame:
    """(z, x, y, png) of the wanted tiles (all with records, if none are named).

    Wanted tiles must nest: the parent of each is wanted too. Records are counted by pixel before
    tiles are put together, so that a tile's task reads size * size rows at most, however many
    records it holds.
    """
    u = unit(df, box, mercator)
    placed = u.withColumn("d", F.lit(zooms)) if wanted is None else places(u, wanted, zooms)
    px = pixels(placed, zooms, size).select("z", F.floor(F.col("gx") / size).cast("int").alias("x"), F.floor(F.col("gy") / size).cast("int").alias("y"), (F.col("gx") % size).alias("i"), (F.col("gy") % size).alias("j"), "n")

    def run(key, t):
        canvas = np.zeros((size, size))
        canvas[t["j"].to_numpy(), t["i"].to_numpy()] = t["n"].to_numpy()
        return pa.table({"z": [key[0].as_py()], "x": [key[1].as_py()], "y": [key[2].as_py()], "png": [png(shade(canvas, style))]}, schema=pa.schema([("z", pa.int32()), ("x", pa.int32()), ("y", pa.int32()), ("png", pa.binary())]))

    return px.groupBy("z", "x", "y").applyInArrow(run, "z int, x int, y int, png binary")


def pyramid_full(df: DataFrame, zooms: int, box: Box, mercator: bool = False) -> DataFrame:
    """Baseline: every tile of every level that has records."""
    return render(df, None, zooms, box, mercator)


def build_tiles(df: DataFrame, zooms: int, folder: str, box: Box, threshold: int = 10_000, mercator: bool = False) -> dict[str, int]:
    """The adaptive index: pictures of image tiles, and the records laid out for all others.

    Classes are written once (shallow tiles are only counted); levels below the deepest image tile
    cost nothing more, and a record is counted at its own deepest image tile alone.
    """
    from pyspark.sql import Observation

    from stx.operators.dataset import save_dataset
    from stx.operators.partition import build_partitioner

    spark, seen = df.sparkSession, Observation("tiles")
    kinds = ("image", "data", "shallow")
    classes = tile_classes(tile_counts(df, zooms, box, mercator), threshold)
    classes = classes.observe(seen, *[F.count_if(F.col("class") == k).alias(k) for k in kinds])
    classes.where("class <> 'shallow'").write.mode("overwrite").parquet(f"{folder}/classes")
    heavy = spark.read.schema(classes.schema).parquet(f"{folder}/classes").where("class = 'image'").select("z", "x", "y")
    top = heavy.agg(F.max("z")).first()[0]
    render(df if top is not None else df.limit(0), heavy, top or 0, box, mercator).write.mode("overwrite").parquet(f"{folder}/images")
    laid = unit(df, box, mercator)
    part = build_partitioner(laid, "rstar", num_parts=max(1, min(4096, laid.count() // max(PART_ROWS, threshold))), dims=("u", "v"))
    save_dataset(laid, part, f"{folder}/data")
    return {k: n for k, n in seen.get.items() if n}


def get_tile(spark: SparkSession, folder: str, z: int, x: int, y: int, size: int = TILE) -> bytes | None:
    """A stored picture, or one drawn from the few records that its box holds; None if it is empty."""
    stored = spark.read.parquet(f"{folder}/images").where((F.col("z") == z) & (F.col("x") == x) & (F.col("y") == y)).select("png").first()
    return bytes(stored.png) if stored else draw_tile(spark, f"{folder}/data", z, x, y, size)


def draw_tile(spark: SparkSession, path: str, z: int, x: int, y: int, size: int = TILE) -> bytes | None:
    from stx.operators.range import range_dataset

    n = 1 << z
    rows = range_dataset(spark, path, Box((x / n, y / n), ((x + 1) / n, (y + 1) / n)), ("u", "v"))
    return picture(rows, z, x, y, size)


def picture(rows: DataFrame, z: int, x: int, y: int, size: int = TILE) -> bytes | None:
    side = size << z
    gx, gy = (F.least(F.floor(F.col(c) * side), F.lit(side - 1)) for c in ("u", "v"))
    px = rows.select(gx.alias("gx"), gy.alias("gy")).where((F.floor(F.col("gx") / size) == x) & (F.floor(F.col("gy") / size) == y))
    t = px.groupBy("gx", "gy").agg(F.count(F.lit(1)).alias("n")).toArrow()  # size * size rows at most
    if not t.num_rows:
        return None
    canvas = np.zeros((size, size))
    canvas[t["gy"].to_numpy() - y * size, t["gx"].to_numpy() - x * size] = t["n"].to_numpy()
    return png(shade(canvas))


def tile_on_demand(df: DataFrame, box: Box, z: int, x: int, y: int, mercator: bool = False) -> bytes | None:
    """Baseline: nothing is stored; each request scans the (cached) records."""
    n = 1 << z
    u = unit(df, box, mercator).where((F.col("u") >= x / n) & (F.col("u") <= (x + 1) / n) & (F.col("v") >= y / n) & (F.col("v") <= (y + 1) / n))
    return picture(u, z, x, y)


def write_viewer(path: str, dataset: str, zooms: int) -> None:
    """A page that shows the tiles of a server, without any library."""
    page = """<!doctype html><meta charset=utf-8><title>{name}</title><style>img{{position:absolute;width:256px;height:256px}}</style>
<div id=m style="position:relative;width:1024px;height:768px;overflow:hidden"></div><p>+ and - zoom, arrow keys move</p><script>
let z=0,cx=0,cy=0;const m=document.getElementById('m');
function show(){{m.innerHTML='';for(let i=0;i<4;i++)for(let j=0;j<3;j++){{const x=cx+i,y=cy+j;if(x<2**z&&y<2**z){{const t=new Image();t.src=`/tiles/{name}/${{z}}/${{x}}/${{y}}.png`;t.style.left=256*i+'px';t.style.top=256*j+'px';m.append(t)}}}}}}
onkeydown=e=>{{const k=e.key;if(k=='+'&&z<{zooms}){{z++;cx*=2;cy*=2}}if(k=='-'&&z){{z--;cx>>=1;cy>>=1}}if(k=='ArrowLeft'&&cx)cx--;if(k=='ArrowRight')cx++;if(k=='ArrowUp'&&cy)cy--;if(k=='ArrowDown')cy++;show()}};show()</script>"""
    with open(path, "w") as f:
        f.write(page.format(name=dataset, zooms=zooms))


def zip_tiles(tiles: DataFrame, path: str) -> int:
    """Pictures as z/x/y.png in one archive, streamed through the driver a tile at a time."""
    import zipfile

    n = 0
    with zipfile.ZipFile(path, "w") as z:
        for r in tiles.toLocalIterator():
            z.writestr(f"{r.z}/{r.x}/{r.y}.png", bytes(r.png))
            n += 1
    return n
