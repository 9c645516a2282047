"""What the second round's findings asked of the joins on larger tables."""

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from stx.functions import geometry as G
from stx.functions.sql import st
from stx.operators import join


def test_segments_cross_rectangles_by_batches():
    """segments against upright rectangles are settled as arrays; only touches and other shapes take the plain test."""
    r = np.random.default_rng(3)
    line = lambda *v: G.to_wkb(G.Geom("LineString", lines=[np.reshape(v, (-1, 2)).astype(float)]))
    boxes = [G.box_geom(*b) for b in ((0, 0, 20, 100), (20, 0, 40, 100), (30, 30, 31, 32))]
    far = [line(*v) for v in r.uniform(-20, 120, (300, 4))]
    odd = [line(20, 5, 20, 50), line(10, 10, 20, 10), line(0, 20, 40, 60), line(5, 5, 5, 5), line(10, 10, 15, 15, 50, 15), line(0, 0, 20, 100), line(30, 29, 30, 33), line(29, 29, 31, 31)]
    tilted = G.to_wkb(G.Geom("Polygon", polys=[[np.array([(50, 0), (100, 50), (50, 100), (0, 50), (50, 0)], float)]]))
    pairs = [(a, G.to_wkb(b)) for a in far + odd for b in boxes] + [(a, tilted) for a in far[:20] + odd] + [(None, tilted), (far[0], None)]
    want = [None if None in p else G.crosses(*map(G.from_wkb, p)) for p in pairs]
    for turn in (1, -1):
        a, b = (pa.array(list(c), pa.binary()) for c in list(zip(*pairs))[::turn])
        sure, out = G.segments_cross(a, b)
        assert sure[: len(far) * len(boxes)].mean() > 0.99 and all(w == o for w, o, s in zip(want, out.tolist(), sure) if s)


def test_crosses_and_segments_in_plans(spark):
    """the refinement gives the plain test's answers, settled as arrays or not, nulls included."""
    rows = [(0, [1.0, 30.0], [1.0, 2.0]), (1, [5.0, 20.0], [5.0, 5.0]), (2, [1.0, 5.0, 90.0], [5.0, 5.0, 5.0]), (3, None, [1.0]), (4, [2.0, 3.0], [2.0, 3.0])]
    for n in (5, 2):  # a batch of segments alone, and one with others
        a = spark.createDataFrame(rows[:n], "i int, xs array<double>, ys array<double>").coalesce(1).withColumn("l_geom", st("ST_MakeLine", "xs", "ys"))
        got = {r.i: (r.l_geom, r.c) for r in a.withColumn("r_geom", st("ST_MakeBox", F.lit(0.0), F.lit(0.0), F.lit(20.0), F.lit(100.0))).withColumn("c", join.exact("crosses")).collect()}
        assert {i: c for i, (_, c) in got.items()} == dict(list({0: True, 1: False, 2: True, 3: None, 4: False}.items())[:n])
        assert bytes(got[0][0]) == G.to_wkb(G.Geom("LineString", lines=[np.array([(1.0, 1.0), (30.0, 2.0)])])) and (n == 2 or got[3][0] is None)


def test_nearest_of_cells_are_the_plain_nearest(spark, monkeypatch):
    """a cell gives its k nearest and no pair besides; points in clumps, on one line, in blocks and beyond the box count."""
    r = np.random.default_rng(5)
    clumps = np.concatenate([np.repeat(r.random((12, 2)) * 100, 25, axis=0), r.random((60, 2)) * 8, [(500, 40), (-300, -300), (100, 100)]])
    line = np.stack((np.full(90, 7.0), np.arange(90) % 11), axis=1)
    asked = np.concatenate([r.random((40, 2)) * 100, np.repeat(clumps[:2], 2, axis=0), [(480, 45), (-250, -200), (100, 100), (0, 0)]])
    frame = lambda v: spark.createDataFrame([(i, *map(float, p)) for i, p in enumerate(v)], "fid long, x double, y double")
    for points, grid, rows in ((clumps, 8, 20), (line, 4, 200_000), (clumps[:2], 4, 200_000)):
        monkeypatch.setattr(join, "CELL_ROWS", rows)
        df = join.knn(frame(asked), frame(points), 3, box=join.Box.of(0, 0, 100, 100), grid=grid)
        assert "FlatMapCoGroupsInArrow" in df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")
        got = {}
        for row in df.orderBy("l_fid", "rank").collect():
            got.setdefault(row.l_fid, []).append((row.d2, row.r_fid))
        for i, (x, y) in enumerate(asked):
            d2 = (x - points[:, 0]) * (x - points[:, 0]) + (y - points[:, 1]) * (y - points[:, 1])
            assert got.get(i, []) == sorted(zip(d2.tolist(), range(len(points))))[:3]


def test_boxes_met_by_segments_are_counted_exactly(spark):
    """counts without pairs are those of the plain test: touches, points, upright lines, falling ones, odd numbers, blocks of boxes."""
    from stx.operators import linehits as L

    r = np.random.default_rng(1)
    for trial in range(8):
        low, s = r.uniform(0, 20, (2, 300)), r.uniform(-3, 23, (4, 200))
        boxes = np.concatenate((low, low + r.uniform(0, 3, (2, 300))))
        if trial % 2:  # many ties
            boxes, s = np.round(boxes) / 10, np.round(s) / 10
            s[2, :50], s[3, 30:80] = s[0, :50], s[1, 30:80]
        if trial > 5:
            boxes[:, 0], boxes[0, 1], boxes[3, 2], s[1, 3], s[2, 5] = (5, 5, 1, 9), np.nan, np.inf, np.inf, np.nan
        assert (L.BoxHits(boxes).count(s) == L.meets(s, boxes).sum(axis=1)).all()
    lines = spark.createDataFrame([(i % 3, *map(float, v)) for i, v in enumerate(s.T) for _ in range(1 + i % 2)], "g int, ax double, ay double, bx double, by double")
    frame = spark.createDataFrame([tuple(map(float, v)) for v in boxes.T] + [(None, 1.0, 2.0, 3.0)], "x0 double, y0 double, x1 double, y1 double")
    hits, g, n = L.meets(s, boxes).sum(axis=1), np.arange(200) % 3, 1 + np.arange(200) % 2
    for block in (None, 120):
        df = L.count_hits(lines, frame, "g", block)
        assert "Join" not in df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "simple") or block
        assert {x.g: x.n for x in df.collect()} == {k: int((hits * n)[g == k].sum()) for k in range(3)}
    assert L.count_hits(lines, frame.limit(0), "g").count() == 0
