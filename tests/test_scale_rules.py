"""What plans, files and splits must look like, whatever the rows: splits end, broadcasts are counted, pixels stay."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from stx.fixtures import diamonds, on_diamond, view
from stx.operators import dataset, join, localindex, zonal
from stx.operators import partition as P
from stx.operators import range as R
from stx.plans.planner import plan_join
from stx.queries import WORLD
from stx.types import Box, Summary
from stx.viz import tiles


def plan_of(df):
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")


def ulps(n, d=2):
    """Points in clumps whose coordinates are neighbouring doubles."""
    r = np.random.default_rng(0)
    base = np.round(r.random((n // 4, d)) * 100, 1)
    return np.concatenate([base, np.nextafter(base, np.inf), np.nextafter(np.nextafter(base, np.inf), np.inf), base])


@pytest.mark.parametrize("kind", ["str", "kdtree", "quadtree", "rtree", "rstar"])
def test_splits_end_on_neighbouring_doubles(kind):
    for pts in (np.array([[51.16, 1.0], [51.160000000000004, 1.0]]), ulps(4000), np.zeros((500, 2)), np.repeat(ulps(40), 50, axis=0)):
        tree, w = P.Tree(), np.ones(len(pts))
        root, total = tree.add(), float(len(pts))
        if kind == "str":
            P.build_str(tree, root, pts, w, 64)
        elif kind == "kdtree":
            P.build_kd(tree, root, pts, w, 1024)
        elif kind == "quadtree":
            P.build_quad(tree, root, pts, w, total / 1024, (0, 0), (101, 101))
        elif kind == "rtree":
            P.build_rtree(tree, root, pts, w, total / 1024)
        else:
            P.build_rstar(tree, root, pts, w, total / (1024 * 0.975), 0.95, {})
        p = P.Partitioner(kind, WORLD, ("x", "y"), True, tree.leaves, **tree.fields())
        rec, pid = p.lookup(pts, pts)
        assert (rec == np.arange(len(pts))).all()
        if kind != "quadtree":
            assert len(np.unique(pid)) == tree.leaves  # both sides of every cut hold points


def test_a_million_dense_points():
    pts = np.round(np.random.default_rng(1).random((1_000_000, 2)) * 30, 3)
    tree = P.Tree()
    P.build_rstar(tree, tree.add(), pts, np.ones(len(pts)), len(pts) / (200 * 0.975), 0.95, notes := {})
    n = np.bincount(P.Partitioner("rstar", WORLD, ("x", "y"), True, tree.leaves, **tree.fields()).lookup(pts, pts)[1])
    assert (n >= 0.95 * n.max()).mean() >= 0.95 and 0 <= notes.get("relaxed", 0) <= 5 and n.sum() == len(pts)


def test_broadcast_is_one_and_is_counted(spark, sf):
    a, b = view(spark, sf, "box_p"), view(spark, sf, "pts_o")
    plan = plan_of(join.join_spatial(a, b, strategy="broadcast"))
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan and "hashpartitioning" not in plan
    large = Summary(10**9, WORLD, 10**12, 10**9, (0.1, 0.1))
    made = plan_join(large, large, strategy="broadcast")
    assert made.strategy == "grid" and "too many to broadcast" in made.reasons[-1]


def test_pixels_are_in_no_exchange(spark, sf):
    z = zonal.box_zones(view(spark, sf, "box_n"), "zid")
    plan = zonal.zonal_stats(z, view(spark, sf, "ras_e"))
    text = plan_of(plan)
    exchanges = [p for p in text.split("\n\n") if "Exchange" in p.split("\n")[0] and "Broadcast" not in p.split("\n")[0]]
    assert exchanges and not any("pixels" in p for p in exchanges) and "BroadcastHashJoin" in text
    few, many = (zonal.zonal_stats(z, view(spark, sf, "ras_e"), most_bytes=m, grid=(8, 8)).orderBy("zid").collect() for m in (1 << 25, 0))
    assert [(r.zid, r.cnt, round(r.sum, 6)) for r in few] == [(r.zid, r.cnt, round(r.sum, 6)) for r in many]


def test_joins_of_files_open_what_meets(spark, sf, tmp_path):
    left = view(spark, sf, "box_p").where("x1 < 30 AND y1 < 30")
    for name, df in (("a", left), ("b", view(spark, sf, "pts_o"))):
        dataset.save_dataset(df, P.build_partitioner(df, "kdtree", num_parts=12), str(tmp_path / name))
    out = join.join_datasets(spark, str(tmp_path / "a"), str(tmp_path / "b"))
    want = join.join_spatial(left, view(spark, sf, "pts_o"), strategy="nested").select("l_fid", "r_fid")
    assert sorted(out.select("l_fid", "r_fid").collect()) == sorted(want.collect())
    files = {f for f in out.inputFiles() if "/b/" in f}
    assert 0 < len(files) < 12


def test_one_file_a_partition(spark, sf, tmp_path):
    df = view(spark, sf, "pts_o")
    for kind in ("rstar", "hash"):
        p = P.build_partitioner(df, kind, num_parts=9)
        dataset.save_dataset(df, p, str(tmp_path / kind))
        files = spark.read.parquet(f"{tmp_path}/{kind}/_manifest/files").collect()
        assert len(files) == len({f.file for f in files}) == len({f.pid for f in files}) and sum(f.n for f in files) == df.count()
        assert localindex.write_trees(spark, str(tmp_path / kind)) == len(files)
        q = Box.of(10, 10, 30, 60)
        assert sorted(r.fid for r in localindex.range_by_trees(spark, str(tmp_path / kind), q).collect()) == sorted(r.fid for r in R.range_query(df, q).collect())


def test_hot_cells_are_dealt(spark, sf, monkeypatch):
    a, b = view(spark, sf, "box_p"), view(spark, sf, "pts_o")
    want = sorted(join.join_spatial(a, b, strategy="nested").select("l_fid", "r_fid").collect())
    monkeypatch.setattr(join, "CELL_ROWS", 100)
    for local in ("sweep", "index", "loop"):
        assert sorted(join.join_spatial(a, b, strategy="grid", grid=(1, 1), local=local).select("l_fid", "r_fid").collect()) == want


def test_quad_split_over_layouts_gives_whole_geometries(spark, sf):
    a, b = diamonds(spark, sf, 400), view(spark, sf, "pts_o")
    p = P.build_partitioner(a, "rstar", num_parts=4)
    placed = P.assign(a, p)
    out = join.join_spatial(placed, b, strategy="repartition", layout_left=P.layout_of(placed, p), refine="quadsplit").select("l_fid", "l_geom").distinct()
    whole = {r.fid: bytes(r.geom) for r in a.collect()}
    assert out.count() > 0 and all(bytes(r.l_geom) == whole[r.l_fid] for r in out.collect())


def test_roll_up_counts_every_level(spark, sf, monkeypatch):
    df = view(spark, sf, "pts_o")
    for steps in (1, 2, 3, 9):
        monkeypatch.setattr(tiles, "STEPS", steps)
        got = tiles.pixels(tiles.unit(df, WORLD).withColumn("d", F.lit(4)), 4, 16)
        by = {r.z: (r.n, r.rows) for r in got.groupBy("z").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("rows")).collect()}
        total = df.where("x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100").count()
        assert set(by) == set(range(5)) and all(n == total for n, _ in by.values()) and by[0][1] <= 256


def test_wanted_tiles_without_broadcast(spark, sf):
    df = view(spark, sf, "pts_o")
    u = tiles.unit(df, WORLD)
    heavy = tiles.tile_classes(tiles.tile_counts(df, 3, WORLD), 60).where("class = 'image'").select("z", "x", "y")
    a, b = ({(r.fid, r.d) for r in tiles.places(u, heavy, 3, most).select("fid", "d").collect()} for most in (10_000, 0))
    assert a == b and len(a) > 0


def test_adaptive_index_is_smaller(spark, tmp_path):
    df = view(spark, "/root/testdata/sf0.01", "pts_l").select("x", "y")
    built = tiles.build_tiles(df, 6, str(tmp_path / "t"), WORLD, threshold=2000)
    assert built["image"] < 0.05 * tiles.tile_counts(df, 6, WORLD).count()


def test_learned_choice_survives_saving(spark, tmp_path):
    from stx.operators import selector

    rows = selector.training_rows(spark, selector.default_sets((400,), (1,))[:3], "margin", 6)
    s = selector.train_selector(spark, rows, "margin")
    selector.save_selector(s, f"file://{tmp_path}/s")
    back = selector.load_selector(f"file://{tmp_path}/s")
    for f, _, _ in rows:
        for m in ("mlp", "centroid", "majority"):
            assert selector.choose(f, s, m) == selector.choose(f, back, m)


def test_odd_coordinates_stay_in_the_layout(spark):
    rows = [(i, float(i % 10), float(i // 10)) for i in range(100)] + [(100, float("nan"), 1.0), (101, None, 1.0), (102, 3.0, float("inf"))]
    pts = spark.createDataFrame(rows, "fid long, x double, y double")
    boxes = pts.select("fid", F.col("x").alias("x0"), F.col("y").alias("y0"), (F.col("x") + 0.5).alias("x1"), (F.col("y") + 0.5).alias("y1"))
    good = pts.where("fid < 100")
    for kind in ("kdtree", "rstar", "grid", "hash"):
        p = P.build_partitioner(good, kind, num_parts=6, box=Box.of(0, 0, 10, 10))
        for df in (pts, boxes):
            got = P.partition_spatially(df, p).groupBy("fid").count().collect()
            assert kind == "grid" or {r.fid for r in got} == set(range(103)), kind


def test_points_are_refined_in_their_cells(spark, sf):
    """Points on an edge, where rounding decides, are settled by the caller's rule; no pair repeats a geometry."""
    zones = diamonds(spark, sf, 400)
    pts = zones.select("cx", "cy", "r", F.explode(F.array(*[F.lit(k / 64) for k in range(-64, 65)])).alias("s")).select(F.xxhash64("cx", "cy", "s").alias("fid"), (F.col("cx") + F.col("r") * F.col("s")).alias("x"), (F.col("cy") + F.col("r") * (1.0 - F.abs("s")) + 1e-16).alias("y"))
    want = {r.fid: r.n for r in zones.select("fid", "cx", "cy", "r").crossJoin(pts.select("x", "y")).where(F.abs(F.col("x") - F.col("cx")) + F.abs(F.col("y") - F.col("cy")) <= F.col("r")).groupBy("fid").agg(F.count(F.lit(1)).alias("n")).collect()}
    left, right = P.build_partitioner(zones, "rstar", num_parts=4), P.build_partitioner(pts, "str", num_parts=3)
    a, b = P.assign(zones, left), P.assign(pts, right)
    laid = {"grid": (zones, pts, {"grid": (8, 8)}), "repartition": (a, pts, {"layout_left": P.layout_of(a, left)}), "index": (a, b, {"layout_left": P.layout_of(a, left), "layout_right": P.layout_of(b, right)})}
    for strategy, (p, q, more) in laid.items():
        for refine in ("quadsplit", "none"):
            got = join.join_count(p, q, strategy=strategy, refine=refine, edge=on_diamond, **more)
            assert {r.l_fid: r.n for r in got.collect()} == want, (strategy, refine)
    assert "l_geom" not in join.join_spatial(zones, pts, strategy="grid", grid=(8, 8), keep_geom=False).columns


def test_fine_cells_give_each_pair_once(spark, sf, monkeypatch):
    """Few large cells hold too many pairs to test: finer cells are chosen by cost, and lose and repeat nothing."""
    big = tuple(Summary(n, WORLD, 1 << 20, n, (1.0, 1.0)) for n in (120_000, 900_000))
    assert join.fine_grid(big, WORLD, 1)[1] > 8 and join.fine_grid(big, WORLD, 1 << 20) is None
    a, b = (view(spark, sf, v) for v in ("box_p", "pts_o"))
    pairs = lambda **k: sorted(tuple(r) for r in join.join_spatial(a, b, **k).select("l_fid", "r_fid").collect())
    plain = pairs(strategy="nested")
    near = sorted(tuple(r) for r in join.join_spatial(a, b, "dwithin", distance=1.5, strategy="nested").select("l_fid", "r_fid").collect())
    monkeypatch.setattr(join, "COPY_TESTS", 0)
    for local in ("column", "sweep"):
        assert pairs(strategy="grid", grid=(1, 1), local=local) == plain
    assert sorted(tuple(r) for r in join.join_spatial(a, b, "dwithin", distance=1.5, strategy="grid", grid=(2, 2)).select("l_fid", "r_fid").collect()) == near


def test_generators_make_a_record_of_each_row(spark, sf):
    from stx.fixtures import table
    import stx.method_queries  # noqa: F401  registers its queries
    from stx.queries import Q

    for name, rows in (("gen_bit", "orders"), ("gen_boxes", "customer")):
        assert Q[name](spark, sf).count() == table(spark, sf, rows).count()
