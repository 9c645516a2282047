"""Kernels: parsing round trips, measures, predicates, clipping and splitting."""

import json
import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as S

from stx.functions import geometry as G

TEXTS = ["POINT (1 2)", "POINT EMPTY", "LINESTRING (0 0, 1 1, 2 0)", "POLYGON ((0 0, 4 0, 4 4, 0 4, 0 0), (1 1, 2 1, 2 2, 1 2, 1 1))", "MULTIPOINT ((1 1), (2 2))", "MULTILINESTRING ((0 0, 1 1), (2 2, 3 3))",
         "MULTIPOLYGON (((0 0, 1 0, 1 1, 0 0)), ((5 5, 6 5, 6 6, 5 5)))", "GEOMETRYCOLLECTION (POINT (1 2), LINESTRING (0 0, 1 1))", "POLYGON EMPTY"]


@pytest.mark.parametrize("text", TEXTS)
def test_round_trips(text):
    g = G.from_wkt(text)
    assert G.to_wkt(g) == text
    assert G.to_wkt(G.from_geojson(json.loads(G.geojson_text(g)))) == text
    if not g.empty:
        assert G.to_wkt(G.from_wkb(G.to_wkb(g))) == text


def test_measures():
    p = G.from_wkt(TEXTS[3])
    assert G.area(p) == 15 and G.perimeter(p) == 20 and p.npoints() == 8
    assert G.centroid(G.from_wkt("POLYGON ((0 0, 2 0, 2 2, 0 2, 0 0))")) == (1, 1)
    assert G.length(G.from_wkt("LINESTRING (0 0, 3 4)")) == 5
    assert G.distance(G.from_wkt("POINT (0 0)"), G.from_wkt("LINESTRING (3 -1, 3 1)")) == 3


SQUARE = "POLYGON ((0 0, 4 0, 4 4, 0 4, 0 0))"


@pytest.mark.parametrize(("name", "a", "b", "want"), [
    ("intersects", SQUARE, "POINT (4 4)", True), ("contains", SQUARE, "POINT (4 4)", False), ("covers", SQUARE, "POINT (4 4)", True), ("touches", SQUARE, "POINT (4 4)", True),
    ("contains", SQUARE, "POLYGON ((1 1, 2 1, 2 2, 1 2, 1 1))", True), ("within", "POINT (1 1)", SQUARE, True), ("overlaps", SQUARE, "POLYGON ((2 2, 6 2, 6 6, 2 6, 2 2))", True),
    ("touches", SQUARE, "POLYGON ((4 0, 8 0, 8 4, 4 4, 4 0))", True), ("equals", SQUARE, "POLYGON ((4 0, 4 4, 0 4, 0 0, 4 0))", True), ("crosses", "LINESTRING (-1 2, 5 2)", SQUARE, True),
    ("crosses", "LINESTRING (0 0, 2 2)", "LINESTRING (0 2, 2 0)", True), ("disjoint", SQUARE, "POINT (9 9)", True), ("covers", TEXTS[3], "POLYGON ((0 0, 3 0, 3 3, 0 3, 0 0))", False),
    ("intersects", TEXTS[3], "POINT (1.5 1.5)", False), ("overlaps", "LINESTRING (0 0, 2 0)", "LINESTRING (1 0, 3 0)", True)])
def test_predicates(name, a, b, want):
    assert G.PREDICATES[name](G.from_wkt(a), G.from_wkt(b)) is want


def ring(n, seed):
    r = np.random.default_rng(seed)
    t = np.sort(r.random(n)) * 2 * math.pi
    d = 1 + 4 * r.random(n)
    return G.Geom("Polygon", polys=[[G.closed(np.stack((d * np.cos(t), d * np.sin(t)), axis=1))]])


@settings(max_examples=20, deadline=None)
@given(S.integers(5, 400), S.integers(0, 1000), S.integers(8, 60))
def test_quad_split_keeps_the_whole(n, seed, threshold):
    g = ring(n, seed)
    pieces = G.quad_split(g, threshold)
    assert sum(map(G.area, pieces)) == pytest.approx(G.area(g))
    assert all(p.npoints() <= threshold for p in pieces)
    pts = np.random.default_rng(seed).random((200, 2)) * 10 - 5
    inside = np.zeros(200, bool)
    for p in pieces:
        inside |= G.covered_points(pts, p)
    assert (inside == G.covered_points(pts, g)).all()


def test_half_open_rule_gives_shared_edges_once():
    a, b = G.from_wkt(SQUARE), G.from_wkt("POLYGON ((4 0, 8 0, 8 4, 4 4, 4 0))")
    pts = np.array([[4.0, y] for y in (0.0, 1.0, 3.5)])
    assert (G.inside(pts, a.polys).astype(int) + G.inside(pts, b.polys)).tolist() == [1, 1, 1]


def test_hull_simplify_mercator():
    assert G.to_wkt(G.convex_hull(G.from_wkt("MULTIPOINT ((0 0), (2 0), (1 1), (2 2), (0 2))"))) == "POLYGON ((0 0, 2 0, 2 2, 0 2, 0 0))"
    assert G.to_wkt(G.simplify(G.from_wkt("LINESTRING (0 0, 1 0.01, 2 0)"), 0.1)) == "LINESTRING (0 0, 2 0)"
    a = np.array([[10.0, 50.0]])
    assert G.from_mercator(G.to_mercator(a)) == pytest.approx(a)


def test_sql_functions(spark):
    from stx.functions.sql import register_sql

    register_sql(spark)
    r = spark.sql("SELECT ST_Area(ST_MakeBox(0.0D, 0.0D, 2.0D, 3.0D)) a, ST_AsText(ST_Point(1.0D, 2.0D)) t, ST_Intersects(ST_GeomFromWKT('POINT (1 1)'), ST_MakeBox(0.0D, 0.0D, 1.0D, 1.0D)) i, ST_Area(CAST(NULL AS BINARY)) n").first()
    assert (r.a, r.t, r.i, r.n) == (6.0, "POINT (1 2)", True, None)
    rows = spark.sql("SELECT q.* FROM (SELECT ST_MakeBox(0.0D, 0.0D, 2.0D, 2.0D) g) t, LATERAL dump_points(t.g) q").collect()
    assert len(rows) == 5
