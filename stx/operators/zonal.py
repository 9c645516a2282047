"""Zonal statistics: min, max, sum and count of the pixels whose centre lies in each zone.

Zones are brought to the raster tiles that their boxes meet; a scan line runs over the rows of each tile
that a zone meets, and only partial results of (zone, tile) are shuffled. Two baselines give the same answer:
a point-in-polygon join of exploded pixels, and a mask of every tile.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stx.functions import geometry as G
from stx.functions.sql import st
from stx.operators.join import broadcast_grid, join_spatial, merge_join, prefixed
from stx.operators.partition import Partitioner
from stx.operators.synopsis import summarize
from stx.plans.planner import BROADCAST_BYTES
from stx.types import BOX

PARTIAL = "zid long, mn double, mx double, sm double, sq double, cnt long"


def tile_boxes(tiles: DataFrame) -> DataFrame:
    """Tiles with fid and outer boxes, from column, row and pixel sizes."""
    return tiles.withColumns({"fid": F.col("tile_id").cast("long"), "x0": F.col("col0") * F.col("dx"), "y0": F.col("row0") * F.col("dy"), "x1": (F.col("col0") + F.col("width")) * F.col("dx"), "y1": (F.col("row0") + F.col("height")) * F.col("dy")})


def scan_runs(polys: list[list[np.ndarray]], x0: float, y0: float, dx: float, dy: float, width: int, height: int) -> Iterator[tuple[int, int, int]]:
    """(row, from, to) runs of pixels whose centres lie inside, even-odd and half-open."""
    ys = y0 + (np.arange(height) + 0.5) * dy
    for rings in polys:
        e = np.concatenate([np.hstack((r[:-1], r[1:])) for r in rings])
        up = (e[:, 1][None] <= ys[:, None]) != (e[:, 3][None] <= ys[:, None])
        row, k = np.nonzero(up)
        if not len(row):
            continue
        s = e[k]
        x = s[:, 0] + (ys[row] - s[:, 1]) * (s[:, 2] - s[:, 0]) / (s[:, 3] - s[:, 1])
        order = np.lexsort((x, row))
        row, x = row[order], x[order]
        a = np.clip(np.ceil((x[0::2] - x0) / dx - 0.5), 0, width).astype(int)
        b = np.clip(np.ceil((x[1::2] - x0) / dx - 0.5), 0, width).astype(int)
        for r, lo, hi in zip(row[0::2].tolist(), a.tolist(), b.tolist()):
            if lo < hi:
                yield r, lo, hi


def mask_of(polys, x0, y0, dx, dy, width, height) -> np.ndarray:
    """Baseline: every pixel centre of the tile tested."""
    gx, gy = np.meshgrid(x0 + (np.arange(width) + 0.5) * dx, y0 + (np.arange(height) + 0.5) * dy)
    return G.inside(np.stack((gx.ravel(), gy.ravel()), axis=1), polys).reshape(height, width)


def partials(strategy: str, all_touched: bool = False):
    """Partial results of (zone, tile) rows; pixels stay flat arrays, and zones are parsed once in a batch."""
    names = [c.split()[0] for c in PARTIAL.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, known = [], {}
            pixels = b.column(9)
            flat = pixels.flatten().to_numpy(zero_copy_only=False)  # nulls come as NaN
            ends = np.cumsum(np.concatenate(([0], pc.fill_null(pc.list_value_length(pixels), 0).to_numpy(zero_copy_only=False))))
            for n, (zid, wkb, x0, y0, dx, dy, w, h, nodata) in enumerate(zip(*(c.to_pylist() for c in b.columns[:9]))):
                if ends[n + 1] - ends[n] != w * h:
                    continue  # a tile without pixels
                v = flat[ends[n] : ends[n + 1]].reshape(h, w)
                zone = known[wkb] if wkb in known else known.setdefault(wkb, G.from_wkb(wkb))
                if all_touched:
                    hit = np.array([[G.intersects(zone, G.box_geom(x0 + c * dx, y0 + r * dy, x0 + (c + 1) * dx, y0 + (r + 1) * dy)) for c in range(w)] for r in range(h)])
                    x = v[hit]
                elif strategy == "mask":
                    x = v[mask_of(zone.polys, x0, y0, dx, dy, w, h)]
                else:
                    runs = [v[r, lo:hi] for r, lo, hi in scan_runs(zone.polys, x0, y0, dx, dy, w, h)]
                    x = np.concatenate(runs) if runs else np.empty(0)
                x = x.astype(float)
                x = x[~np.isnan(x)] if nodata is None else x[(x != nodata) & ~np.isnan(x)]
                if len(x):
                    rows.append((zid, x.min(), x.max(), x.sum(), (x * x).sum(), len(x)))
            columns = list(zip(*rows)) if rows else [[]] * 6
            kinds = [pa.int64(), *[pa.float64()] * 4, pa.int64()]
            yield pa.record_batch([pa.array(list(c), t) for c, t in zip(columns, kinds)], names=names)

    return run


def zone_tiles(zones: DataFrame, tiles: DataFrame, most_bytes: int = BROADCAST_BYTES, **join) -> DataFrame:
    """Zones beside the tiles that their boxes meet, pixels included.

    Zones are brought to the tiles. Where their counted bytes allow, they are broadcast in cells and
    tiles stay where they are read. Otherwise boxes and ids alone meet, and the zones of a tile reach
    it by its id: each tile's pixels are then shuffled once, never a copy for each cell.
    """
    z, t = zones.select("fid", "geom", *BOX), tiles.select("fid", *BOX, "dx", "dy", "width", "height", "nodata", "pixels")
    size = summarize(z)
    if size.box is None:
        return prefixed(z, "l_").join(prefixed(t, "r_"), F.lit(False))
    if size.nbytes + 64 * size.n <= most_bytes:
        n = broadcast_grid(size, size.box)
        cells = Partitioner("grid", size.box, ("x", "y"), True, n[0] * n[1], grid=n)
        return merge_join(z, t, cells, "column", 0.0, True, small=0)
    pairs = join_spatial(z.drop("geom"), t.select("fid", *BOX), box_only=True, box=size.box, **{"strategy": "grid", "grid": (64, 64), **join}).select(F.col("l_fid").alias("zone"), F.col("r_fid").alias("tile"))
    met = pairs.join(prefixed(z, "l_"), F.col("zone") == F.col("l_fid"))
    return prefixed(t, "r_").join(met, F.col("r_fid") == F.col("tile")).drop("zone", "tile")


def zonal_stats(zones: DataFrame, tiles: DataFrame, strategy: str = "scanline", *, keep_empty: bool = False, all_touched: bool = False, most_bytes: int = BROADCAST_BYTES, **join) -> DataFrame:
    """(zid, min, max, sum, cnt, avg, std) of the pixels in each zone.

    zones: fid, geom and box columns; tiles: tile columns (`nodata` optional). Zones without a pixel
    are left out, or come with count 0 if keep_empty.
    """
    t = tile_boxes(tiles)
    if "nodata" not in t.columns:
        t = t.withColumn("nodata", F.lit(None).cast("double"))
    if strategy == "pixels":
        px = t.select("nodata", "col0", "row0", "width", "dx", "dy", F.posexplode("pixels").alias("k", "v"))
        px = px.where(F.col("v").isNotNull() & ~F.isnan("v") & (F.col("nodata").isNull() | (F.col("v") != F.col("nodata"))))
        x = (F.col("col0") + F.col("k") % F.col("width") + F.lit(0.5)) * F.col("dx")
        y = (F.col("row0") + F.floor(F.col("k") / F.col("width")) + F.lit(0.5)) * F.col("dy")
        pts = px.select(F.monotonically_increasing_id().alias("fid"), x.alias("x"), y.alias("y"), F.col("v").cast("double").alias("v"))
        pairs = join_spatial(zones, pts, box_only=True, **join)
        zid, v = F.col("l_fid").alias("zid"), F.col("r_v")
        pairs = pairs.where(half_open())
        part = pairs.groupBy(zid).agg(F.min(v).alias("mn"), F.max(v).alias("mx"), F.sum(v).alias("sm"), F.sum(v * v).alias("sq"), F.count(F.lit(1)).alias("cnt"))
    else:
        pairs = zone_tiles(zones, t, most_bytes, **join)
        rows = pairs.select(F.col("l_fid"), "l_geom", "r_x0", "r_y0", "r_dx", "r_dy", "r_width", "r_height", "r_nodata", "r_pixels")
        part = rows.mapInArrow(partials(strategy, all_touched), PARTIAL)
    out = part.groupBy("zid").agg(F.min("mn").alias("min"), F.max("mx").alias("max"), F.sum("sm").alias("sum"), F.sum("sq").alias("sq"), F.sum("cnt").alias("cnt"))
    if keep_empty:
        out = zones.select(F.col("fid").cast("long").alias("z")).join(out, F.col("z") == F.col("zid"), "left").drop("zid").withColumnRenamed("z", "zid").fillna(0, ["cnt"])
    mean = F.col("sum") / F.when(F.col("cnt") > 0, F.col("cnt"))
    spread = F.sqrt(F.greatest(F.col("sq") / F.when(F.col("cnt") > 0, F.col("cnt")) - mean * mean, F.lit(0.0)))
    return out.select("zid", "min", "max", "sum", "cnt", mean.alias("avg"), spread.alias("std"))


def half_open():
    """Point in polygon, even-odd and half-open, on l_geom and r_x, r_y."""

    def run(g: pa.Array, x: pa.Array, y: pa.Array) -> pa.Array:
        px, out, own = np.stack((x.to_numpy(), y.to_numpy()), axis=1), np.zeros(len(g), bool), {}
        for i, w in enumerate(g.to_pylist()):
            own.setdefault(w, []).append(i)
        for w, rows in own.items():
            out[rows] = G.inside(px[rows], G.from_wkb(w).polys)
        return pa.array(out)

    run.__annotations__ = {"g": pa.Array, "x": pa.Array, "y": pa.Array, "return": pa.Array}
    return F.arrow_udf(run, "boolean")("l_geom", "r_x", "r_y")


def box_zones(df: DataFrame, id: str) -> DataFrame:
    """Boxes as zones: fid and geom added."""
    return df.withColumn("fid", F.col(id).cast("long")).withColumn("geom", st("ST_MakeBox", "x0", "y0", "x1", "y1"))
