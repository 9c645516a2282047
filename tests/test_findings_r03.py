"""What the third round's findings asked of the joins on larger tables."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import stx.method_queries  # noqa: F401  registers its queries
from stx.functions import geometry as G
from stx.functions.sql import st
from stx.operators import join
from stx.operators.areacounts import AreaCounts, simple
from stx.queries import Q


def plan_of(df) -> str:
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "simple")


def not_broadcast(plan: str) -> bool:
    return "SortMergeJoin [l_" in plan and not any("BroadcastHashJoin" in line and "l__c0" in line for line in plan.splitlines())


@pytest.mark.parametrize("name", ["join_auto_grid", "join_auto_repartition", "join_auto_skew", "join_same_nested"])
def test_copies_in_fine_cells_are_not_broadcast(name, spark):
    """Records copied into fine cells go to no driver, whatever Spark takes their size for."""
    assert not_broadcast(plan_of(Q[name](spark, "/root/testdata/sf0.1")))


def test_a_side_beyond_a_broadcast_is_not_broadcast_after_all(spark, sf):
    """the chooser leaves a side of too many bytes to the grid, and so must Spark."""
    from stx.fixtures import view

    a, b = (view(spark, "/root/testdata/sf0.1", v) for v in ("box_p", "pts_o"))
    assert not_broadcast(plan_of(join.join_spatial(a, b, broadcast_bytes=20_000 * 32 - 1)))


def test_candidates_of_many_zones_are_not_broadcast(spark):
    """the candidates that join_work counts are met by a shuffle join too."""
    at = lambda k, n: (F.col("id") * k % n).cast("double")
    zones = spark.range(60_000).select(F.col("id").alias("fid"), F.lit(None).cast("binary").alias("geom"), at(29, 95).alias("x0"), at(53, 94).alias("y0"), (at(29, 95) + 5).alias("x1"), (at(53, 94) + 5).alias("y1"), F.lit(4).alias("npts"))
    points = spark.range(9_000_000).select(F.col("id").alias("fid"), at(7919, 100).alias("x"), at(104729, 100).alias("y"))
    assert not_broadcast(plan_of(join.join_work(zones, points, strategy="grid", grid=(16, 16), refine="none")))


def rings(r, trial):
    """Rings round and wavy, on a lattice or off it, some with a hole or a knot."""
    for k in range(25):
        n, c = r.integers(3, 60), r.uniform(0, 20, 2)
        at = np.sort(r.random(n)) * 2 * np.pi
        far = np.full(n, r.uniform(0.5, 4)) if k % 4 == 0 else 2 + 1.5 * np.sin(at * r.integers(1, 5)) * r.uniform(0.2, 1)
        a = np.stack((c[0] + far * np.cos(at), c[1] + far * np.sin(at)), axis=1)
        a = np.round(a * (trial % 3)) / (trial % 3) if trial % 3 else a
        a = a[r.permutation(n)] if k % 4 == 3 and n < 12 else a[:: 1 - 2 * (k % 2)]
        a = np.vstack((a, a[:1]))
        yield G.Geom("Polygon", polys=[[a, (a - c) * 0.1 + c] if k % 9 == 2 else [a]])


def pieces_of(geoms, split) -> pa.Table:
    rows = [(k, p) for k, g in enumerate(geoms) for p in (G.quad_split(g, 20) if split else [g]) if not p.empty]
    boxes = {f"l_{c}": pa.array([p.box()[i] for _, p in rows]) for i, c in enumerate(("x0", "y0", "x1", "y1"))}
    return pa.table({"l_fid": pa.array([k for k, _ in rows]), "l_geom": pa.array([G.to_wkb(p) for _, p in rows], pa.binary()), **boxes})


@pytest.mark.parametrize("trial", range(6))
def test_points_of_polygons_are_counted_by_their_edges(trial):
    """counts by edges are those of the points found, whole or in pieces, on edges, cuts and corners, for repeated records too."""
    r = np.random.default_rng(trial)
    geoms = list(rings(r, trial))
    geoms += geoms[:2]
    pts = np.vstack((r.uniform(-2, 22, (2000, 2)), [[np.nan, 1], [3, np.nan]]))
    pts = np.round(pts * (trial % 3)) / (trial % 3) if trial % 3 else pts
    b = pa.table({"r_x": pts[:, 0], "r_y": pts[:, 1]})
    for split in (False, True):
        a, how = pieces_of(geoms, split), join.PointRefine(split, True)
        a = pa.concat_tables([a, a.slice(0, 3)])
        found = sorted((row["l_fid"], len(at)) for row, at in how.hits(a, b))
        assert sorted(zip(*how.counts(a, b).to_pydict().values())) == found


def test_points_away_from_edges_are_not_looked_at(monkeypatch):
    """of points in rows that the pieces' cuts run along, none is settled one by one but those on the boundary."""
    at = np.append(np.arange(400), 0) * np.pi / 200
    a = pieces_of([G.Geom("Polygon", polys=[[np.stack((4 + 3 * np.cos(at), 4 + 3 * np.sin(at)), axis=1)]])], True)
    x, y = np.meshgrid(np.linspace(0, 8, 801), np.arange(9.0))
    b, settled = pa.table({"r_x": x.ravel(), "r_y": y.ravel()}), []
    edge = lambda row, p: settled.append(len(p)) or np.ones(len(p), bool)
    monkeypatch.setattr(join.PointRefine, "covered", None)
    got, far = join.PointRefine(True, True, edge).counts(a, b).to_pydict(), np.hypot(x - 4, y - 4)
    assert got["n"] == [int((far <= 3 + 1e-9).sum())] and sum(settled) <= 8


def test_rings_that_meet_themselves_are_left_to_the_plain_test():
    knot = np.array([(0, 0), (2, 2), (2, 0), (0, 2), (0, 0)], float)
    arrow = np.array([(0, 0), (4, 1), (0, 2), (1, 1), (0, 0)], float)
    assert not simple(knot) and simple(arrow)
    geoms = pa.chunked_array([[G.to_wkb(G.Geom("Polygon", polys=[[a]])) for a in (knot, arrow)]])
    n, others = AreaCounts(geoms, np.arange(2), 2).count(np.array([3.0]), np.array([1.1]), None)
    assert n[1] == 1 and others.tolist() == [0]


def test_cells_too_full_are_dealt_without_another_shuffle(spark, monkeypatch):
    """the few cells that are dealt into blocks are broadcast, and points go through one exchange."""
    from stx.fixtures import diamonds, on_diamond, view

    monkeypatch.setattr(join, "CELL_ROWS", 500)
    sf = "/root/testdata/sf0.001"
    a, b = diamonds(spark, sf, 400), view(spark, sf, "pts_o")
    df = join.join_count(a, b, strategy="grid", grid=(1, 1), edge=on_diamond)
    assert "SortMergeJoin" not in plan_of(df) and "r___fine" in plan_of(df)
    plain = join.join_spatial(a, b, strategy="grid", grid=(1, 1)).groupBy("l_fid").count()
    assert {tuple(x) for x in df.collect()} == {tuple(x) for x in plain.collect()}


def test_polygons_by_batches(spark):
    """closed rings of one length are written as an array, other batches one by one."""
    rows = [([0.0, 4.0, 4.0, 0.0], [0.0, 0.0, 3.0, 0.0]), ([1.0, 2.0, 2.0, 1.0], [0.0, 0.0, 1.0, 0.0]), ([0.0, 1.0, 1.0], [0.0, 0.0, 1.0]), (None, [1.0])]
    for n in (2, 4):
        got = spark.createDataFrame(rows[:n], "xs array<double>, ys array<double>").coalesce(1).select(st("ST_MakePolygon", "xs", "ys").alias("g")).collect()
        want = [None if x is None else G.to_wkb(G.Geom("Polygon", polys=[[G.closed(np.stack((x, y), axis=1))]])) for x, y in rows[:n]]
        assert [r.g and bytes(r.g) for r in got] == want


def test_pieces_go_only_to_partitions_that_they_meet(spark, sf):
    """of a partition's geometries, a task of an index join takes those that the other partition's box meets."""
    plan = plan_of(Q["join_quadsplit_index"](spark, sf))
    assert all(f"__{c}" in plan for c in ("x0", "y0", "x1", "y1"))
