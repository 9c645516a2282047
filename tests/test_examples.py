"""Every example runs from start to end on small files, and the server and shell answer."""

import os
import runpy
import threading
import urllib.request

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from stx.functions.sql import st
from stx.queries import WORLD
from stx.sources import formats, geojson, shapefile
from stx.viz import tiles

HERE = os.path.join(os.path.dirname(os.path.abspath(__spark_entry__.__file__)), "examples")


@pytest.fixture(scope="module")
def files(spark, tmp_path_factory):
    at = tmp_path_factory.mktemp("examples")
    x, y = F.col("id") % 20 * 5.0 + 1, F.floor(F.col("id") / 20) * 5.0 + 1
    pts = spark.range(400).select(F.col("id").alias("fid"), x.alias("x"), y.alias("y"))
    pts.repartition(2).write.parquet(f"{at}/points")
    formats.write_csv_points(pts, f"{at}/csv")
    areas = spark.range(4).select(F.concat(F.lit("area "), F.col("id").cast("string")).alias("NAME"), st("ST_MakeBox", F.col("id") * 25.0, F.lit(0.0), F.col("id") * 25.0 + 25, F.lit(100.0)).alias("geom"))
    shapefile.write_shapefile(areas, f"{at}/areas")
    geojson.write_geojson(areas, f"{at}/geojson")
    os.makedirs(f"{at}/gpx")
    marks = "".join(f'<trkpt lat="{5 + i}" lon="{10 + i}"/>' for i in range(30))
    (at / "gpx" / "t.gpx").write_text(f'<?xml version="1.0"?><gpx xmlns="http://www.topografix.com/GPX/1/1"><trk><trkseg>{marks}</trkseg></trk></gpx>')
    return at


@pytest.mark.parametrize(("name", "args"), [("areas_by_sql", ["areas", "out-areas"]), ("generate_and_join", ["areas"]), ("maps", ["points", "out-tiles"]), ("partition_and_query", ["points", "out-layout"]), ("points_per_area", ["areas", "gpx"]), ("read_and_convert", ["geojson", "csv", "out-shp"])])
def test_example(files, spark, monkeypatch, capsys, name, args):
    monkeypatch.chdir(files)
    monkeypatch.setattr("sys.argv", [name, *(f"{files}/{a}" for a in args)])
    runpy.run_path(f"{HERE}/{name}.py", run_name="__main__")
    out = capsys.readouterr().out
    if name == "areas_by_sql":
        back = geojson.read_geojson(spark, f"{files}/out-areas", schema="name string, area double").collect()
        assert {(r.name, r.area) for r in back} == {(f"area {i}", 2500.0) for i in range(4)}
    if name == "points_per_area":
        assert "| 15|" in out and "30" not in out.replace("|", " ").split()
    if name == "read_and_convert":
        assert out.split()[0] == "4" and shapefile.read_shapefile(spark, f"{files}/out-shp").count() == 400
    if name == "maps":
        assert os.path.getsize(f"{files}/points.png") > 100 and os.path.exists(f"{files}/view.html")
    if name == "partition_and_query":
        assert "utilisation" in out and "|" in out


def test_served_tiles(files, spark):
    from stx.server import serve

    df = spark.read.parquet(f"{files}/points")
    tiles.build_tiles(df, 3, f"{files}/served", WORLD, threshold=50)
    server = serve(spark, str(files), 0, forever=False)
    threading.Thread(target=server.serve_forever, daemon=True).start()
    try:
        url = f"http://127.0.0.1:{server.server_address[1]}"
        for z, x, y in ((0, 0, 0), (3, 0, 0), (3, 7, 7)):
            image = urllib.request.urlopen(f"{url}/tiles/served/{z}/{x}/{y}.png", timeout=60).read()
            assert image == tiles.tile_on_demand(df, WORLD, z, x, y)
        assert urllib.request.urlopen(f"{url}/data/served?limit=5", timeout=60).read().count(b"\n") == 4
    finally:
        server.shutdown()


def test_tiles_in_a_zip(files, spark, tmp_path):
    import zipfile

    df = spark.read.parquet(f"{files}/points")
    n = tiles.zip_tiles(tiles.pyramid_full(df, 2, WORLD), str(tmp_path / "t.zip"))
    with zipfile.ZipFile(tmp_path / "t.zip") as z:
        assert n == len(z.namelist()) == 21 and z.read("0/0/0.png")[:4] == b"\x89PNG"


def test_shell_has_its_names(spark, monkeypatch):
    import code

    from stx.cli import main

    seen = {}
    monkeypatch.setattr(code, "interact", lambda local: seen.update(local))
    main(["shell"])
    assert {"spark", "join", "partition", "tiles", "Box"} <= set(seen)
