"""python -m stx COMMAND: convert, index, summary, generate, range, join, zonal, plot, pyramid, serve, shell."""

from __future__ import annotations

import argparse
import json


def parser() -> argparse.ArgumentParser:
    p = argparse.ArgumentParser(prog="stx")
    sub = p.add_subparsers(dest="command", required=True)

    def add(name: str, *args: tuple) -> None:
        s = sub.add_parser(name)
        for flag, options in args:
            s.add_argument(flag, **options)

    fmt = {"choices": ["geojson", "shapefile", "gpx", "geotiff", "csv", "wkt", "hdf", "parquet"], "default": "parquet"}
    box = {"type": float, "nargs": 4, "metavar": ("X0", "Y0", "X1", "Y1")}
    add("convert", ("src", {}), ("dst", {}), ("--from", {"dest": "src_fmt", **fmt}), ("--to", {"dest": "dst_fmt", "default": "geojson"}), ("--x", {"default": "x"}), ("--y", {"default": "y"}))
    add("index", ("src", {}), ("dst", {}), ("--from", {"dest": "src_fmt", **fmt}), ("--kind", {"default": "rstar"}), ("--parts", {"type": int, "default": None}))
    add("summary", ("src", {}), ("--from", {"dest": "src_fmt", **fmt}))
    add("generate", ("dist", {}), ("n", {"type": int}), ("dst", {}), ("--seed", {"type": int, "default": None}))
    add("range", ("src", {}), ("dst", {}), ("--box", {**box, "required": True}))
    add("join", ("left", {}), ("right", {}), ("dst", {}), ("--predicate", {"default": "intersects"}), ("--from", {"dest": "src_fmt", **fmt}))
    add("zonal", ("zones", {}), ("raster", {}), ("dst", {}), ("--from", {"dest": "src_fmt", **fmt}))
    add("plot", ("src", {}), ("png", {}), ("--size", {"type": int, "nargs": 2, "default": [2000, 2000]}), ("--from", {"dest": "src_fmt", **fmt}))
    add("pyramid", ("src", {}), ("folder", {}), ("--zooms", {"type": int, "default": 10}), ("--threshold", {"type": int, "default": 10_000}), ("--mercator", {"action": "store_true"}), ("--from", {"dest": "src_fmt", **fmt}))
    add("serve", ("root", {}), ("--port", {"type": int, "default": 8080}))
    add("shell")
    return p


def load(spark, path: str, fmt: str, **options):
    from stx.sources.formats import read_spatial

    if fmt == "parquet":
        return spark.read.parquet(path)
    return read_spatial(spark, path, fmt, **options)


def main(argv: list[str] | None = None) -> int:
    a = parser().parse_args(argv)
    from stx.operators import join, partition, zonal
    from stx.operators import range as ranges
    from stx.operators.dataset import save_dataset
    from stx.operators.synopsis import summarize, summary_frame
    from stx.session import session
    from stx.sources import generate
    from stx.sources.formats import WRITERS
    from stx.types import Box
    from stx.viz import tiles

    spark = session()
    if a.command == "convert":
        from stx.functions.sql import st

        df = load(spark, a.src, a.src_fmt, **({"x": a.x, "y": a.y} if a.src_fmt == "csv" else {}))
        if "geom" not in df.columns and a.dst_fmt != "csv":
            df = df.withColumn("geom", st("ST_Point", "x", "y"))
        WRITERS[a.dst_fmt](df, a.dst)
    elif a.command == "index":
        df = load(spark, a.src, a.src_fmt)
        layout = save_dataset(df, partition.build_partitioner(df, a.kind, num_parts=a.parts), a.dst)
        print(json.dumps(partition.partition_quality(layout)))
    elif a.command == "summary":
        print(json.dumps(summary_frame(load(spark, a.src, a.src_fmt)).first().asDict()))
    elif a.command == "generate":
        generate.generate(spark, a.dist, a.n, seed=a.seed).write.mode("overwrite").parquet(a.dst)
    elif a.command == "range":
        ranges.range_dataset(spark, a.src, Box.of(*a.box)).write.mode("overwrite").parquet(a.dst)
    elif a.command == "join":
        join.join_spatial(load(spark, a.left, a.src_fmt), load(spark, a.right, a.src_fmt), a.predicate).write.mode("overwrite").parquet(a.dst)
    elif a.command == "zonal":
        zonal.zonal_stats(load(spark, a.zones, a.src_fmt), load(spark, a.raster, "geotiff")).write.mode("overwrite").parquet(a.dst)
    elif a.command == "plot":
        tiles.plot_image(load(spark, a.src, a.src_fmt), *a.size, a.png)
    elif a.command == "pyramid":
        df = load(spark, a.src, a.src_fmt)
        box = Box.of(-180, -90, 180, 90) if a.mercator else summarize(df).box
        print(json.dumps(tiles.build_tiles(df, a.zooms, a.folder, box, a.threshold, a.mercator)))
    elif a.command == "serve":
        from stx.server import serve

        serve(spark, a.root, a.port)
    else:
        import code

        import stx

        code.interact(local={"spark": spark, "stx": stx, "join": join, "partition": partition, "tiles": tiles, "Box": Box})
    return 0
