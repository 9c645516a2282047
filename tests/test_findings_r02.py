"""What the second round's findings asked of the engine."""

from pyspark.sql import functions as F

import stx.method_queries  # noqa: F401  registers its queries
from stx.fixtures import view
from stx.operators import join
from stx.operators import partition as P
from stx.operators.synopsis import summarize
from stx.queries import Q
from stx.types import box_columns


def test_balanced_cuts_hold_beyond_the_sample(spark, monkeypatch):
    """a sample of a twentieth still gives partitions of near-equal bytes, since cuts are settled on all records."""
    monkeypatch.setattr(P, "SAMPLE_MOST", 1000)
    df = spark.range(20_000).select(F.col("id").alias("fid"), (F.rand(1) * 100).alias("x"), (F.rand(2) * F.rand(3) * 100).alias("y"), (F.pow(F.rand(4), 3) * 5000).cast("long").alias("nbytes"))
    for weights in ("bytes", "count"):
        p = P.build_partitioner(df, "rstar", num_parts=10, weights=weights)
        parts = P.layout_of(P.assign(df, p), p).parts
        w = [x.nbytes if weights == "bytes" else x.n for x in parts]
        assert len(w) == 10 and sum(x.n for x in parts) == 20_000 and min(w) >= 0.97 * max(w)


def test_few_edges_are_joined_up_at_once(spark, monkeypatch):
    """Pipeline: components of few edges take no turns of stored tables, and are the same as those of the turns."""
    from stx.llm import components as C

    path = [(i, i + 1) for i in range(9)] + [(-5, 9), (1000, 1001), (1001, 1000), (7, 7), (2000, 2000)]
    edges = spark.createDataFrame(path, "a long, b long").repartition(3)
    cuts = []
    monkeypatch.setattr(C, "cut", lambda df, cut=C.cut: cuts.append(1) or cut(df))
    once = sorted(tuple(r) for r in C.components(edges).collect())
    assert len(cuts) == 1
    monkeypatch.setattr(C, "AT_ONCE", 0)
    assert once == sorted(tuple(r) for r in C.components(edges).collect()) and len(cuts) > 6
    assert dict(once) == {i: -5 for i in [-5, *range(10)]} | {1000: 1000, 1001: 1000}
    monkeypatch.setattr(C, "AT_ONCE", 10)
    assert C.components(edges.where("a = b")).count() == 0


def test_generators_without_a_counter_take_the_rows_of_a_table(spark, sf):
    """a record for each row of a given table, whatever the batches and partitions it comes in."""
    from stx.fixtures import table
    from stx.sources import generate as gen

    ids = table(spark, sf, "customer").select(F.col("c_custkey").alias("id"))
    points = lambda d: sorted(gen.generate(spark, "gaussian", d, seed=5, parts=5, rng="seed_plus_index").collect())
    boxes = lambda d: sorted(gen.generate(spark, "parcel", d, seed=5, parts=5, dither=0.0).collect())
    for made in (points, boxes):
        got = made(ids)
        assert [r.fid for r in got] == sorted(r.id for r in ids.collect()) and got == made(ids.repartition(7)) and made(ids.limit(0)) == []
    assert abs(sum((r.x1 - r.x0) * (r.y1 - r.y0) for r in boxes(ids)) - 1) < 1e-9
    for name in ("gen_by_partition", "gen_parcel_stats", "gen_sequential"):
        assert Q[name](spark, sf).first().n == ids.count(), name


def test_distinct_only_where_a_pair_can_repeat(spark, sf):
    """a point lies in one cell, so that its pairs need no distinct; those of boxes do."""
    a, b = view(spark, sf, "box_p"), view(spark, sf, "pts_o")
    plan = lambda df: df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")
    pairs = lambda x, y, **more: join.join_spatial(x, y, strategy="grid", grid=(4, 4), **more).select("l_fid", "r_fid")
    assert "Aggregate" not in plan(pairs(a, b, dedup="distinct")) and "Aggregate" in plan(pairs(a, a, dedup="distinct"))
    for x, y in ((a, b), (b, a), (a, a)):
        assert sorted(pairs(x, y, dedup="distinct").collect()) == sorted(pairs(x, y).collect())


def test_nested_compares_within_fine_cells_where_that_is_less_work(spark, sf, monkeypatch):
    """no product of all rows, and the same pairs, also where a box has no upper bound."""
    rows = [(-1, 10.0, 10.0, float("nan"), 90.0), (-2, 0.0, 50.0, float("inf"), 60.0)]
    a = view(spark, sf, "box_p").select("fid", "x0", "y0", "x1", "y1").union(spark.createDataFrame(rows, "fid long, x0 double, y0 double, x1 double, y1 double"))
    b = view(spark, sf, "pts_o").select("fid", "x", "y")
    sums = tuple(summarize(box_columns(d)) for d in (view(spark, sf, "box_p"), b))
    pairs = lambda: join.join_spatial(a, b, strategy="nested", summaries=sums).select("l_fid", "r_fid")
    want = sorted(pairs().collect())
    assert {r.l_fid for r in want} > {-1, -2}
    monkeypatch.setattr(join, "COPY_TESTS", 0)
    df = pairs()
    plan = df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")
    assert "NestedLoop" not in plan and "Cartesian" not in plan and sorted(df.collect()) == want


def test_swept_ids_are_the_plain_pairs(spark, sf, monkeypatch):
    """ids of boxes and points, also in hot cells that fine cells part; no column but the ids leaves a cell."""
    a, b = view(spark, sf, "box_p"), view(spark, sf, "pts_o")
    want = sorted(join.join_spatial(a, b, strategy="nested").select("l_fid", "r_fid").collect())
    monkeypatch.setattr(join, "CELL_ROWS", 100)
    got = join.join_spatial(a, b, strategy="grid", grid=(2, 2), ids=True)
    assert got.columns == ["l_fid", "r_fid"] and sorted(got.collect()) == want
