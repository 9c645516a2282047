"""Generators, partitioners, joins, zonal statistics, tiles, layouts: invariants and plain versions."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as S
from pyspark.sql import functions as F

from stx.fixtures import diamonds, view
from stx.functions import geometry as G
from stx.operators import dataset, join, synopsis, zonal
from stx.operators import partition as P
from stx.operators import range as R
from stx.plans.planner import plan_join
from stx.sources import generate as gen
from stx.types import Box, Summary
from stx.viz import tiles

WORLD = Box.of(0, 0, 100, 100)


@pytest.mark.parametrize("dist", ["uniform", "diagonal", "gaussian", "bit", "sierpinski", "parcel"])
@pytest.mark.parametrize("rng", ["counter", "seed_plus_index"])
def test_generators_repeat(spark, dist, rng):
    a = sorted(gen.generate(spark, dist, 503, seed=5, parts=3, rng=rng).collect())
    b = sorted(gen.generate(spark, dist, 503, seed=5, parts=3, rng=rng).collect())
    c = sorted(gen.generate(spark, dist, 503, seed=6, parts=3, rng=rng).collect())
    assert len(a) == 503 and a == b != c and sorted(r.fid for r in a) == list(range(503))
    assert all(0 <= v <= 1 for r in a for v in r[1:])
    if rng == "counter" and dist != "parcel":
        assert a == sorted(gen.generate(spark, dist, 503, seed=5, parts=7).collect())


def test_parcels_do_not_overlap(spark):
    boxes = [tuple(r)[1:] for r in gen.parcel(spark, 300, seed=1, parts=4).collect()]
    for a, b in itertools.combinations(boxes, 2):
        assert a[0] >= b[2] or b[0] >= a[2] or a[1] >= b[3] or b[1] >= a[3]
    area = lambda bs: sum((b[2] - b[0]) * (b[3] - b[1]) for b in bs)
    assert area(boxes) < 1 and area(gen.parcel_sequential(300, dither=0.0)) == pytest.approx(1)
    assert gen.parcel(spark, 2, parts=8).count() == 2 and gen.parcel(spark, 0).count() == 0
    assert len(gen.generate_local("uniform", 10, 1)) == 10


@pytest.mark.parametrize("kind", P.KINDS)
@pytest.mark.parametrize("name", ["box_p", "pts_e", "doc_w"])
def test_partitioners_cover(spark, sf, kind, name):
    df = view(spark, sf, name)
    n = df.count()
    for disjoint in (True, False):
        p = P.build_partitioner(df, kind, num_parts=7, disjoint=disjoint)
        a = P.assign(df, p)
        r = a.agg(F.countDistinct("fid"), F.min("pid"), F.max("pid"), F.count("*")).first()
        assert r[0] == n and 0 <= r[1] and r[2] < p.parts
        if not disjoint or name != "box_p":
            assert r[3] == n
        layout = P.layout_of(a, p)
        assert sum(x.n for x in layout.parts) == r[3]
        assert P.partitioner_of(type(layout).from_json(layout.to_json())) == p


def test_time_as_a_third_axis(spark, sf):
    df = view(spark, sf, "pts_e").withColumn("ms", F.unix_micros(F.col("t").cast("timestamp")) / 1e6)
    p = P.build_partitioner(df, "rstar", num_parts=8, dims=("x", "y", "ms"))
    assert len(p.cells[0][0]) == 3 and P.assign(df, p).count() == df.count()


def test_balanced_splits_fill_blocks(spark):
    df = view(spark, "/root/testdata/sf0.01", "doc_w")
    size = synopsis.summarize(df).nbytes
    q = {}
    for kind, w in (("rstar", "bytes"), ("rstar", "count"), ("str", "count")):
        p = P.build_partitioner(df, kind, num_parts=10, weights=w)
        q[kind, w] = P.partition_quality(P.layout_of(P.assign(df, p), p), int(size / 9.75))
    best = q["rstar", "bytes"]
    assert best["balance"] >= 0.95 and best["parts"] == 10 and best["share_over_95"] == 1.0
    assert best["utilisation"] > q["str", "count"]["utilisation"] and best["utilisation"] > q["rstar", "count"]["utilisation"]


def test_equal_points_make_one_flagged_leaf(spark):
    df = spark.range(50).select(F.col("id").alias("fid"), F.lit(1.0).alias("x"), F.lit(2.0).alias("y"))
    p = P.build_partitioner(df, "rstar", num_parts=4)
    assert p.parts == 1 and p.notes["oversize"] == 1
    assert P.build_partitioner(df.limit(0), "kdtree", num_parts=4).parts == 1


def test_second_level(spark, sf):
    df = view(spark, sf, "pts_o")
    coarse = P.build_partitioner(df, "kdtree", num_parts=4)
    assert P.refine_parts(df, coarse, 5).count() >= 4 * 4


boxes = S.lists(S.tuples(S.integers(0, 20), S.integers(0, 20), S.integers(0, 6), S.integers(0, 6)), max_size=40)


@settings(max_examples=60, deadline=None)
@given(boxes, boxes)
def test_local_joins_agree(a, b):
    x, y = (np.array([(p, q, p + w, q + h) for p, q, w, h in s], float).reshape(-1, 4) for s in (a, b))
    want = sorted(zip(*(v.tolist() for v in join.loop_pairs(x, y))))
    for local in ("sweep", "index"):
        got = sorted(zip(*(v.tolist() for v in join.local_pairs(local, x, y))))
        assert got == want and len(set(got)) == len(got)


def test_different_layouts_do_not_double_pairs(spark, sf):
    """A record copied to two partitions that both meet one partition of the other side."""
    a, b = view(spark, sf, "box_p"), view(spark, sf, "pts_o")
    want = join.join_spatial(a, b, strategy="nested").count()
    left = P.build_partitioner(a, "grid", grid=(10, 10), num_parts=100)
    right = P.build_partitioner(b, "grid", grid=(3, 1), num_parts=3, disjoint=False)
    pa, pb = P.assign(a, left), P.assign(b, right)
    la, lb = P.layout_of(pa, left), P.layout_of(pb, right)
    assert join.join_spatial(pa, pb, strategy="index", layout_left=la, layout_right=lb).count() == want
    same = P.assign(b, left)
    assert join.join_spatial(pa, same, strategy="index", layout_left=la, layout_right=P.layout_of(same, left)).count() == want
    assert join.join_spatial(b, pa, strategy="repartition", layout_right=la).count() == want
    assert join.join_spatial(a, b, strategy="grid", grid=(8, 8), prefilter=True).count() == want
    assert join.join_spatial(a, b, strategy="grid", grid=(8, 8), dedup="distinct").count() == want


def test_touching_cells_and_borders(spark):
    a = spark.createDataFrame([(1, 0.0, 0.0, 10.0, 10.0), (2, 10.0, 10.0, 20.0, 20.0)], "fid long, x0 double, y0 double, x1 double, y1 double")
    b = spark.createDataFrame([(1, 10.0, 10.0), (2, 20.0, 20.0), (3, 0.0, 0.0), (4, 25.0, 25.0)], "fid long, x double, y double")
    want = {(1, 1), (2, 1), (2, 2), (1, 3)}
    for s in ("nested", "grid", "grid:rstar", "broadcast", "quadtree_rtree"):
        assert {(r.l_fid, r.r_fid) for r in join.join_spatial(a, b, strategy=s, grid=(2, 2)).collect()} == want
    far = b.withColumns({"x": F.col("x") + 1000})
    assert join.join_spatial(a, far).count() == 0 and join.join_spatial(a.limit(0), b).count() == 0


def test_geometry_predicates_and_quad_split(spark, sf):
    z, pts = diamonds(spark, sf, 200), view(spark, sf, "pts_o")
    on = join.join_spatial(z, pts, strategy="grid", grid=(16, 16)).select("l_fid", "r_fid").collect()
    off = join.join_spatial(z, pts, strategy="grid", grid=(16, 16), refine="none").select("l_fid", "r_fid").collect()
    assert sorted(on) == sorted(off)
    near = join.join_spatial(z, pts, "dwithin", distance=1.0, strategy="grid", grid=(16, 16)).count()
    assert near > len(on)
    both = join.join_spatial(z, z, "overlaps", strategy="grid", grid=(8, 8)).count()
    brute = [G.from_wkb(bytes(r.geom)) for r in z.select("geom").collect()]
    assert both == sum(G.overlaps(a, b) for a in brute for b in brute)


def test_chooser_gives_reasons():
    big = Summary(10, WORLD, 1 << 40, 10, (1.0, 1.0))
    small = Summary(10, WORLD, 1 << 10, 5000, (1.0, 1.0))
    away = Summary(1, Box.of(500, 500, 501, 501), 1, 1, (0.0, 0.0))
    assert plan_join(big, away).strategy == "empty"
    p = plan_join(big, small)
    assert p.strategy == "broadcast" and p.quadsplit == (False, True) and len(p.reasons) == 2
    layout = object()
    assert plan_join(big, big, layout, layout).strategy == "index" and plan_join(big, big, layout).strategy == "repartition"
    assert plan_join(big, big).cells == "grid" and plan_join(big, big, skew=9.0).cells == "rstar"
    with pytest.raises(ValueError):
        plan_join(big, big, strategy="index")


def test_pruning_shows_in_plan_and_files(spark, sf, tmp_path):
    df = view(spark, sf, "pts_l")
    layout = dataset.save_dataset(df, P.build_partitioner(df, "rstar", num_parts=12), str(tmp_path / "d"))
    q = Box.of(10, 20, 30, 40)
    pids = R.overlapping(layout, q)
    assert 0 < len(pids) < len(layout.parts)
    out = R.range_dataset(spark, str(tmp_path / "d"), q)
    assert len(out.inputFiles()) < len(spark.read.parquet(str(tmp_path / "d")).inputFiles())
    plan = out._jdf.queryExecution().explainString(out._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")) if hasattr(out, "_jvm") else out._sc._jvm.PythonSQLUtils.explainString(out._jdf.queryExecution(), "formatted")
    assert "PushedFilters" in plan and "GreaterThanOrEqual(x,10.0)" in plan
    assert out.count() == df.where("x BETWEEN 10 AND 30 AND y BETWEEN 20 AND 40").count()
    back, again = dataset.open_dataset(spark, str(tmp_path / "d"))
    assert again == layout and back.count() == df.count()
    df.write.parquet(str(tmp_path / "plain"))
    assert dataset.open_dataset(spark, str(tmp_path / "plain"))[1] is None


def test_range_reports_replicas_once(spark, sf):
    df = view(spark, sf, "box_p")
    p = P.build_partitioner(df, "grid", num_parts=64)
    a = P.assign(df, p)
    assert a.count() > df.count()
    for q in (Box.of(5, 5, 60, 60), Box.of(-5, -5, 200, 200), Box.of(40, 40, 40, 40)):
        assert R.range_query(a, q, layout=P.layout_of(a, p)).count() == R.range_query(df, q).count()


def test_joins_do_not_leave_the_jvm(spark, sf):
    a, b = view(spark, sf, "box_p"), view(spark, sf, "pts_o")
    df = join.join_spatial(a, b, strategy="grid", grid=(16, 16))
    plan = df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "simple")
    assert "Python" not in plan and "Arrow" not in plan and "NestedLoop" not in plan and "Cartesian" not in plan


def test_zonal_ways_agree_with_holes_and_no_data(spark, sf):
    w = G.to_wkb(G.from_wkt("POLYGON ((10.3 10.2, 50.1 12.7, 44.4 60.9, 12.2 55.5, 10.3 10.2), (20.1 20.2, 30.3 20.4, 30.6 30.7, 20.8 30.9, 20.1 20.2))"))
    x0, y0, x1, y1 = G.from_wkb(w).box()
    z = spark.createDataFrame([(1, w, x0, y0, x1, y1), (2, w, 500.0, 500.0, 501.0, 501.0)], "fid long, geom binary, x0 double, y0 double, x1 double, y1 double").where("fid = 1")
    t = view(spark, sf, "ras_e").withColumn("nodata", F.element_at("pixels", 1).cast("double"))
    got = [zonal.zonal_stats(z, t, s).first() for s in ("scanline", "mask", "pixels")]
    for g in got[1:]:
        assert (g.zid, g.cnt, g.min, g.max) == (got[0].zid, got[0].cnt, got[0].min, got[0].max) and g.sum == pytest.approx(got[0].sum) and g.std == pytest.approx(got[0].std)
    assert zonal.zonal_stats(z, t, all_touched=True).first().cnt > got[0].cnt
    away = z.withColumns({c: F.col(c) + 1000 for c in ("x0", "y0", "x1", "y1")})
    assert zonal.zonal_stats(away, t, keep_empty=True).first().cnt == 0


def test_tiles_stored_and_drawn_equal_the_full_pyramid(spark, sf, tmp_path):
    df = view(spark, sf, "pts_o")
    classes = tiles.build_tiles(df, 4, str(tmp_path / "t"), WORLD, threshold=60)
    assert classes["image"] > 0 and classes["data"] > 0
    full = {(r.z, r.x, r.y): bytes(r.png) for r in tiles.pyramid_full(df, 4, WORLD).where("z <= 3").collect()}
    for (z, x, y), image in list(full.items())[::6]:
        assert tiles.get_tile(spark, str(tmp_path / "t"), z, x, y) == image
        assert tiles.tile_on_demand(df, WORLD, z, x, y) == image
    stored = spark.read.parquet(str(tmp_path / "t/images")).count()
    assert stored == classes["image"] < tiles.tile_counts(df, 4, WORLD).count()
    from stx.server import answer

    status, kind, body = answer(spark, str(tmp_path), "/tiles/t/0/0/0.png")
    assert (status, kind) == (200, "image/png") and body[:4] == b"\x89PNG"
    assert answer(spark, str(tmp_path), "/data/t?limit=3")[2].count(b"\n") == 2 and answer(spark, str(tmp_path), "/nope")[0] == 404
    assert answer(spark, str(tmp_path), "/view/t")[0] == 200


def test_single_image(spark, sf, tmp_path):
    df = view(spark, sf, "pts_o")
    out = tiles.plot_image(df, 50, 40, str(tmp_path / "i.png"))
    assert (tmp_path / "i.png").read_bytes() == out
    assert tiles.pixel_counts(df, 50, 40, WORLD).agg(F.sum("n")).first()[0] == df.where("x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100").count()
    assert tiles.plot_image(diamonds(spark, sf).select("geom", "x0", "y0", "x1", "y1"), 30, 30)[:4] == b"\x89PNG"


def test_synopses(spark, sf):
    df = view(spark, sf, "pts_l")
    h = synopsis.histogram(df, (20, 20), WORLD)
    p = synopsis.histogram_prefix(h, (20, 20))
    assert synopsis.prefix_count(p, 3, 4, 9, 17) == h.where("cx BETWEEN 3 AND 9 AND cy BETWEEN 4 AND 17").agg(F.sum("w")).first()[0]
    keys = spark.range(2000).select((F.col("id") * 3).alias("k"))
    bloom = synopsis.bloom_build(keys, "k", 2000, 0.01)
    assert synopsis.bloom_probe(keys, "k", bloom).count() == 2000
    wrong = synopsis.bloom_probe(spark.range(10_000).select((F.col("id") * 3 + 1).alias("k")), "k", bloom).count()
    assert wrong < 250
    assert sum(w for _, _, w in synopsis.cluster(h, 4)) == h.agg(F.sum("w")).first()[0]


def test_knn_matches_plain(spark, sf):
    a, b = view(spark, sf, "pts_o").limit(40), view(spark, sf, "pts_e")
    got = {(r.l_fid, r.rank): r.r_fid for r in join.knn(a, b, 4, box=WORLD, grid=16).collect()}
    q, p = a.collect(), b.collect()
    for r in q:
        want = sorted(p, key=lambda s: ((r.x - s.x) * (r.x - s.x) + (r.y - s.y) * (r.y - s.y), s.fid))[:4]
        assert [got[r.fid, k + 1] for k in range(4)] == [s.fid for s in want]


def test_cli(spark, tmp_path):
    from stx.cli import main

    out = str(tmp_path / "g")
    main(["generate", "uniform", "500", out, "--seed", "3"])
    assert spark.read.parquet(out).count() == 500
    main(["summary", out])
    main(["index", out, str(tmp_path / "i"), "--parts", "4"])
    main(["range", str(tmp_path / "i"), str(tmp_path / "r"), "--box", "0", "0", "0.5", "0.5"])
    assert spark.read.parquet(str(tmp_path / "r")).count() == spark.read.parquet(out).where("x <= 0.5 AND y <= 0.5").count()
    main(["plot", out, str(tmp_path / "p.png"), "--size", "20", "20"])
    main(["convert", out, str(tmp_path / "gj"), "--to", "geojson"])
