"""Rows that repeat, names that clash and sources without number, in mixing and line dedup."""

import collections

import pytest
from pyspark.sql import functions as F

from stx.llm import common, linededup, mixing

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in rows], DOCS)


def test_equal_rows_draw_apart(spark):
    rows = [(1, "a b c", "s")] * 1000 + [(i, "x y z", "t") for i in range(2, 1002)]
    d = docs(spark, rows).repartition(5)
    plan = mixing.plan(d).collect()
    taken, target = collections.Counter(), {}
    for r in plan:
        taken[r.source_size, r.doc_id == 1] += r.taken
        target[r.doc_id == 1] = r.target
    assert sum(v for k, v in taken.items() if k[1]) == pytest.approx(target[True], rel=0.06)
    assert sum(v for k, v in taken.items() if not k[1]) == pytest.approx(target[False], rel=0.06)
    mixed = collections.Counter(r.doc_id for r in mixing.mix(d).collect())
    want = collections.Counter()
    for r in plan:
        want[r.doc_id] += r.copies
    assert mixed == +want
    assert sorted(mixing.plan(d.repartition(2)).collect()) == sorted(plan)


def test_rows_equal_but_for_other_columns(spark):
    d = docs(spark, [(1, "a b", "s")] * 60 + [(2, "c", "s"), (3, None, None)] * 2)
    d = d.withColumn("extra", F.spark_partition_id()).withColumn("m", F.create_map(F.lit("k"), F.col("lang")))
    d = d.union(d.withColumn("extra", F.lit(99)))
    got = mixing.numbered(d, "doc_id", "text", "source", "own")
    assert got.columns == [*d.columns, "own"]
    numbers = collections.defaultdict(list)
    for r in got.collect():
        numbers[r.doc_id, r.text, r.source].append(r.own)
    assert all(sorted(v) == list(range(len(v))) for v in numbers.values()) and len(numbers[1, "a b", "s"]) == 120
    assert sorted(r.extra for r in got.collect()) == sorted(r.extra for r in d.collect())


def test_order_over_ranges(spark):
    rows = [(f"s{i * 7919 % 500:03d}", i % 13) for i in range(500)] + [(None, 5)]
    df = spark.createDataFrame(rows, "source string, source_size long")
    whole = {r.source: r.target for r in mixing.targets(df).collect()}
    got = common.before(df, [F.col("source").asc_nulls_last()], 50, i=F.lit(1).cast("long"), d=F.col("source_size").cast("double")).collect()
    place = sorted(rows, key=lambda r: (r[0] is None, r[0]))
    sums = {s: (n, float(sum(x for _, x in place[:n]))) for n, (s, _) in enumerate(place)}
    assert {r.source: (r.i, r.d) for r in got} == sums
    old = common.before
    mixing.before, few = (lambda df, order, **sums: old(df, order, 50, **sums)), {}
    try:
        few = {r.source: r.target for r in mixing.targets(df).collect()}
    finally:
        mixing.before = old
    assert few == pytest.approx(whole)


CLASH = ["__site", "__marks", "__kept", "__size", "__copy", "__u", "__own", "__source", "__id", "__mark", "__fate", "__n", "__r_source", "__salt", "a.b", "site", "marks", "n", "k", "text2"]


def test_clashing_names_come_back_unchanged(spark):
    rows = [(i, f"own {i}\nfooter", f"s{i % 2}") for i in range(30)] + [(1, "own 1\nfooter", "s1")] * 3
    d = docs(spark, rows)
    for n, c in enumerate(CLASH):
        d = d.withColumn(c, F.lit(f"v{n}"))
    for out in (linededup.drop_boilerplate(d), mixing.mix(d)):
        assert out.columns == d.columns
        got = out.collect()
        assert got and all(r[c] == f"v{n}" for r in got for n, c in enumerate(CLASH))
    assert {r.text for r in linededup.drop_boilerplate(d).collect()} == {f"own {i}" for i in range(30) if i != 1} | {""}  # four rows say "own 1"


def test_many_marks_of_one_site(spark):
    lines = "\n".join(f"line {i}" for i in range(300))
    rows = [(i, f"{lines}\nown {i}", "s") for i in range(5)] + [(9, "own 9\nline 3x", None)]
    d = docs(spark, rows)
    assert {r.doc_id: r.text for r in linededup.drop_boilerplate(d, max_ratio=0.5).collect()} == {**{i: f"own {i}" for i in range(5)}, 9: "own 9\nline 3x"}


def test_broadcasts_are_of_counted_bytes(spark):
    wide = spark.createDataFrame([(i, ["x" * 1000] * 20) for i in range(10)], "k int, v array<string>")
    assert common.fits(wide) and not common.fits(wide, most_bytes=100_000) and not common.fits(wide, most=9)
    big = spark.createDataFrame([(i % 10, i) for i in range(100)], "k int, x int")
    plans = [common.join_small(big, wide, ["k"], most_bytes=b) for b in (10_000_000, 1000)]
    assert all(p.count() == 100 for p in plans)
    assert ["BroadcastHashJoin" in p._jdf.queryExecution().toString() for p in plans] == [True, False]
