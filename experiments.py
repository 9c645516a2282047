"""The experiments of the reference on the given tables, as ratios between methods.

the median of three runs after one that is not counted, unless a run takes longer than LONG seconds.
"""

from __future__ import annotations

import json
import os
import resource
import shutil
import statistics
import sys
import tempfile
import time

from pyspark.sql import functions as F

from stx.fixtures import diamonds, view
from stx.functions.sql import st
from stx.method_queries import big_tiles
from stx.operators import join, localindex, synopsis, zonal
from stx.operators import partition as P
from stx.operators import range as ranges
from stx.operators.dataset import save_dataset
from stx.queries import WORLD, lines
from stx.session import session
from stx.sources import formats, geojson, shapefile
from stx.types import Box
from stx.viz import tiles

LONG = 20.0


def once(f) -> float:
    t = time.time()
    f()
    return time.time() - t


def timed(f) -> float:
    first = once(f)
    return round(first if first > LONG else statistics.median(once(f) for _ in range(3)), 3)


def folder_bytes(path: str) -> tuple[int, int]:
    found = [os.path.join(d, f) for d, _, fs in os.walk(path) for f in fs if not f.startswith((".", "_"))]
    return len(found), sum(map(os.path.getsize, found))


def scans(spark, sf, tmp):
    """Load and count, plain and compressed, in million points a second."""
    pts, boxes, roads = view(spark, sf, "pts_l").select("l_orderkey", "x", "y"), view(spark, sf, "box_l"), lines(spark, sf)
    shapes = boxes.select(st("ST_MakeBox", "x0", "y0", "x1", "y1").alias("geom"))
    for codec in ("none", "bzip2"):
        formats.write_csv_points(pts.repartition(8), f"{tmp}/csv-{codec}", compression=codec)
        formats.write_wkt(shapes.repartition(8), f"{tmp}/wkt-{codec}", compression=codec)
    for zipped in (False, True):
        shapefile.write_shapefile(roads.select("fid", "geom").repartition(16), f"{tmp}/shp-{zipped}", zipped)
    geojson.write_geojson(view(spark, sf, "box_p").select("fid", st("ST_MakeBox", "x0", "y0", "x1", "y1").alias("geom")), f"{tmp}/geojson")
    n = pts.count()
    m, k = roads.count(), view(spark, sf, "box_p").count()
    out = {}
    for codec in ("none", "bzip2"):
        out[f"csv_{codec}"] = n / 1e6 / timed(lambda: formats.read_csv_points(spark, f"{tmp}/csv-{codec}", "x", "y", schema="l_orderkey long, x double, y double").agg(F.sum("x")).collect())
        out[f"wkt_{codec}"] = 4 * n / 1e6 / timed(lambda: formats.read_wkt(spark, f"{tmp}/wkt-{codec}", "geom", schema="geom string").agg(F.sum("npts")).collect())
    for zipped in (False, True):
        out["shapefile_zip" if zipped else "shapefile_none"] = 2 * m / 1e6 / timed(lambda: shapefile.read_shapefile(spark, f"{tmp}/shp-{zipped}").agg(F.sum("npts")).collect())
    for mode in ("speculative", "exact"):
        out[f"geojson_{mode}"] = 4 * k / 1e6 / timed(lambda: geojson.read_geojson(spark, f"{tmp}/geojson", split_bytes=1 << 20, mode=mode).agg(F.sum("npts")).collect())
    return {key: round(v, 3) for key, v in out.items()}


def indexing(spark, sf, tmp):
    """Partition, write and build the local trees of one to six batches, in seconds: balanced splitter with R*-like
    trees, quad-tree and hash with R-trees."""
    df = view(spark, sf, "box_l").withColumn("fid", F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"))
    out = {}
    for batches in range(1, 7):
        part = df.where(F.col("l_orderkey") % 6 < batches)
        for kind in ("rstar", "quadtree", "hash"):
            path = f"{tmp}/index-{kind}-{batches}"

            def build(path=path, kind=kind, part=part, batches=batches):
                save_dataset(part, P.build_partitioner(part, kind, num_parts=2 * batches), path)
                localindex.write_trees(spark, path)

            out[f"{kind}_{batches}"] = timed(build) if batches == 1 else round(once(build), 3)
    return out


def utilisation(spark, sf, tmp):
    """Share of each block that partitions of variable-size records fill."""
    df = view(spark, sf, "doc_w")
    size, out = synopsis.summarize(df).nbytes, {}
    for kind in ("rstar", "str", "kdtree", "grid", "quadtree", "rtree", "hash"):
        for weights in ("bytes", "count") if kind == "rstar" else ("count",):
            p = P.build_partitioner(df, kind, num_parts=40, weights=weights)
            q = P.partition_quality(P.layout_of(P.assign(df, p), p), int(size / 39))
            out[f"{kind}_{weights}"] = {k: round(q[k], 3) for k in ("parts", "utilisation", "share_over_95", "balance", "area", "margin", "overlap", "thinness", "std_n")}
    return out


def joins(spark, sf, tmp):
    """Points with buildings in five batches, end to end (files read, cells built, joined, saved), in million points a second."""
    view(spark, sf, "pts_o").select("fid", "x", "y", (F.col("o_custkey") % 5).alias("batch")).write.parquet(f"{tmp}/points")
    view(spark, sf, "box_p").select("fid", "x0", "y0", "x1", "y1", (F.col("fid") % 5).alias("batch")).write.parquet(f"{tmp}/boxes")
    ways = {"grid": {"strategy": "grid", "grid": (64, 64)}, "quadtree_rtree": {"strategy": "quadtree_rtree", "grid": (16, 16)}, "broadcast": {"strategy": "broadcast"}}
    out = {}
    for batches in range(1, 6):
        a, b = (spark.read.parquet(f"{tmp}/{n}").where(F.col("batch") < batches).drop("batch") for n in ("boxes", "points"))
        points = 4 * a.count() + b.count()
        for name, options in ways.items():
            run = lambda: join.join_spatial(a, b, **options).select("l_fid", "r_fid").write.mode("overwrite").parquet(f"{tmp}/joined")  # noqa: E731, B023
            out[f"{name}_{batches}"] = round(points / 1e6 / (timed(run) if batches == 1 else once(run)), 4)
    return out


def join_measures(spark, sf, tmp):
    """Predicate tests, results, replicas and duplicates of one join; share of a layout that a range query reads."""
    work = join.join_work(diamonds(spark, sf), view(spark, sf, "pts_o"), strategy="grid", grid=(32, 32), refine="none").first().asDict()
    df = view(spark, sf, "box_p").select("fid", "x0", "y0", "x1", "y1")
    out = {"work": work}
    for n in (8, 32, 64):
        cells = P.Partitioner("grid", WORLD, ("x", "y"), True, n * n, grid=(n, n))
        out[f"replication_{n}"] = round(join.replication_factor(df, cells), 3)
        out[f"pairs_{n}"] = join.duplicates_avoided(df, df, cells).first().asDict()
    for kind in ("rstar", "str", "grid", "hash"):
        pts = view(spark, sf, "pts_o")
        p = P.build_partitioner(pts, kind, num_parts=40)
        out[f"read_{kind}"] = {k: round(v, 3) for k, v in ranges.pruning(P.layout_of(P.assign(pts, p), p), Box.of(10, 20, 30, 40)).items()}
    return out


def zonals(spark, sf, tmp):
    """Zones of 400 vertices over rasters in 512 x 512 tiles, in seconds, by numbers of pixels."""
    z, out = diamonds(spark, sf, 400, shift=0.0125).where("zid < 100"), {}
    for across in (2, 4):
        t, n = big_tiles(spark, 512, across)
        t.withColumn("pixels", F.col("pixels").cast("array<float>")).write.option("parquet.block.size", 4 << 20).parquet(f"{tmp}/raster-{across}")
        t = spark.read.parquet(f"{tmp}/raster-{across}")
        for s in ("scanline", "mask", "pixels") if across == 2 else ("scanline", "mask"):
            out[f"{s}_{n * n}"] = timed(lambda: zonal.zonal_stats(z, t, s).collect())
            print(out, file=sys.stderr)
    return out


def pyramids(spark, sf, tmp):
    """Build seconds and size (pictures, bytes) of the adaptive index and of full pyramids, by zoom levels; full
    ones stop where a build takes longer than LONG."""
    df, out, full = view(spark, sf, "pts_l").select("x", "y"), {}, True
    tiles.build_tiles(df, 0, f"{tmp}/warm", WORLD, threshold=5000)
    for z in range(0, 15, 2):
        classes = {}
        out[f"adaptive_{z}"] = [round(once(lambda: classes.update(tiles.build_tiles(df, z, f"{tmp}/adaptive-{z}", WORLD, threshold=5000))), 2), classes.get("image", 0), folder_bytes(f"{tmp}/adaptive-{z}/images")[1]]
        if full:
            seconds = once(lambda: tiles.pyramid_full(df, z, WORLD).write.parquet(f"{tmp}/full-{z}"))
            out[f"full_{z}"] = [round(seconds, 2), spark.read.parquet(f"{tmp}/full-{z}").count(), folder_bytes(f"{tmp}/full-{z}")[1]]
            full = seconds <= LONG / 2
        print(out, file=sys.stderr)
    return out


def requests(spark, sf, tmp):
    """Seconds a tile request, stored and drawn, and the server's own memory in MB."""
    df, folder = view(spark, sf, "pts_l").select("x", "y"), f"{tmp}/served"
    tiles.build_tiles(df, 8, folder, WORLD, threshold=5000)
    kinds = {k: spark.read.parquet(f"{folder}/classes").where(F.col("class") == k).orderBy(F.desc("z"), "x", "y").first() for k in ("image", "data")}
    out = {f"{k}_tile": timed(lambda: tiles.get_tile(spark, folder, r.z, r.x, r.y)) for k, r in kinds.items() if r}
    r = kinds["data"] or kinds["image"]
    out["scan_on_demand"] = timed(lambda: tiles.tile_on_demand(df, WORLD, r.z, r.x, r.y))
    out["driver_python_mb"] = round(resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024)
    return out


def estimates(spark, sf, tmp):
    """Relative errors of range and join estimates by grid, false positives of Bloom filters, spread of clusters."""
    pts, q, out = view(spark, sf, "pts_l"), Box.of(12, 22, 61, 77), {}
    exact = ranges.range_query(pts, q).count()
    ask = spark.createDataFrame([(1, *q.lo, *q.hi)], "qid int, x0 double, y0 double, x1 double, y1 double")
    for n in (5, 20, 80):
        h = synopsis.histogram(pts, (n, n), WORLD)
        out[f"range_error_{n}"] = round(abs(synopsis.estimate_range(h, ask, (n, n), WORLD).first().est - exact) / exact, 4)
    for fpp in (0.1, 0.01, 0.001):
        keys = spark.range(20_000).select((F.col("id") * 2).alias("k"))
        bloom = synopsis.bloom_build(keys, "k", 20_000, fpp)
        out[f"bloom_false_{fpp}"] = round(synopsis.bloom_probe(spark.range(20_000).select((F.col("id") * 2 + 1).alias("k")), "k", bloom).count() / 20_000, 5)
    h = synopsis.histogram(pts, (20, 20), WORLD)
    for k in (1, 2, 5, 10):
        out[f"spread_{k}"] = round(synopsis.spread_of(h, [(x, y) for x, y, _ in synopsis.cluster(h, k)]))
    return out


EXPERIMENTS = (scans, indexing, utilisation, joins, join_measures, zonals, pyramids, requests, estimates)


def main() -> None:
    sf = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1"
    spark, tmp = session("experiments", **{"spark.master": "local[8]", "spark.sql.shuffle.partitions": "8", "spark.driver.memory": "8g", "spark.ui.enabled": "false"}), tempfile.mkdtemp(prefix="stx-")
    spark.sparkContext.setLogLevel("ERROR")
    try:
        for f in EXPERIMENTS:
            if not sys.argv[2:] or f.__name__ in sys.argv[2:]:
                print(json.dumps({f.__name__: f(spark, sf, tmp)}), flush=True)
    finally:
        shutil.rmtree(tmp, ignore_errors=True)


if __name__ == "__main__":
    main()
