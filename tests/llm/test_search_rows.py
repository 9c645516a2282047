"""Repeated rows, clashing ids and extreme values in the two searches; recall and work on the given vectors."""

import collections

import numpy as np
import pytest
from pyspark.sql import functions as F

from stx.llm import annsearch, blocks, maxscore
from stx.llm.common import repeated, table


def frame(spark, rows):
    return spark.createDataFrame([(i, [float(c) for c in v]) for i, v in rows], "vec_id long, embedding array<double>").repartition(3)


def plain(rows, k, score):
    """For each row that asks: its best rows of other ids."""
    out = collections.Counter()
    for i, v in rows:
        if i % 20 == 0:
            other = sorted(((-score(v, w), j) for j, w in rows if j != i))[:k]
            out[(i, tuple(j for _, j in other), tuple(-s for s, _ in other))] += 1
    return out


def given(found, rows):
    """The results grouped back to one list for each row that asks: equal rows of a rank are as many as the rows that ask."""
    by = collections.defaultdict(collections.Counter)
    for r in found:
        by[r.query_id][(r.rank, r.vec_id, r.score)] += 1
    return by


@pytest.fixture(params=[8192, 7])
def small_blocks(request, monkeypatch):
    for m in (annsearch, maxscore):
        monkeypatch.setattr(m, "meet", lambda *a: blocks.meet(*a, base_rows=request.param, query_rows=2))


def sample(seed=0):
    r = np.random.default_rng(seed)
    rows = [(i, r.integers(-9, 9, 6) / 4) for i in range(61)]
    rows += [rows[0]] * 3 + [(20, rows[1][1]), (20, rows[2][1])]  # a row four times; one id with three vectors
    rows += [(100 + i, rows[5][1]) for i in range(9)] + [rows[7]] * 4  # equal vectors of many ids; a candidate five times
    return rows


def check(found, rows, k, score):
    want = collections.defaultdict(collections.Counter)
    for (i, ids, scores), n in plain(rows, k, score).items():
        for rank, (j, s) in enumerate(zip(ids, scores), 1):
            want[i][(rank, j, s)] += n
    assert given(found, rows) == want


def test_maxscore_repeated_rows(spark, small_blocks):
    rows = sample()
    exact = lambda v, w: int((np.floor(v * 256) * np.floor(w * 256)).sum())
    check(maxscore.top_scores(frame(spark, rows), F.col("id") % 20 == 0).collect(), rows, 5, exact)


def test_neighbours_repeated_rows(spark, small_blocks):
    """With a limit that verifies all, the search is exact, so every row of every query is settled."""
    rows = sample(1)
    found = annsearch.nearest(frame(spark, rows), F.col("id") % 20 == 0, k=8, confidence=1 - 1e-12).collect()
    check(found, rows, 8, lambda v, w: float((v * w).sum()))


def test_copies_of_one_row_fill_no_block(spark):
    """A third of the rows are one row; no block gets more of them than a result can hold."""
    r = np.random.default_rng(2)
    rows = [(i, r.standard_normal(4)) for i in range(200)] + [(7, np.ones(4))] * 100
    seen = []
    df = frame(spark, rows).select(F.col("vec_id").alias("id"), F.col("embedding").alias("v"))

    def search(ids, v, qids, q):
        return np.zeros(1, int), np.array([int((ids == 7).sum())])

    for x in blocks.meet(df, F.col("id") == 0, search, "n long", 5, base_rows=50).collect():
        seen.append(x.n)
    assert sum(seen) == 5 + 1  # the copies, and the other row of id 7


def test_maxscore_beyond_doubles(spark):
    rows = [(0, (1.0, 2.0)), (1, (1e30, 0.5)), (2, (-1e30, 0.5)), (3, (float(2**40), 1.0)), (4, (3.0, 4.0)), (5, (1e308, 1e308)), (20, (float(2**30), -1.0))]
    got = {(r.query_id, r.vec_id): (r.rank, r.score) for r in maxscore.top_scores(frame(spark, rows), F.col("id") % 20 == 0).collect()}
    top = (1 << 63) - 1
    assert got[0, 1] == (1, top) and got[0, 5] == (2, top) and got[0, 3][1] == 256 * 2**48 + 512 * 256
    assert got[0, 4][1] == 256 * 768 + 512 * 1024
    assert (0, 2) not in got and got[20, 3][1] == clip(2**38 * 2**48 - 256 * 256)


def clip(x):
    return max(-(1 << 63), min((1 << 63) - 1, x))


def test_one_large_vector_leaves_the_rest_alone(spark):
    r = np.random.default_rng(3)
    rows = [(i, r.integers(-9, 9, 6) / 4) for i in range(60)]
    exact = lambda v, w: clip(sum(int(np.floor(a * 256)) * int(np.floor(b * 256)) for a, b in zip(v, w)))
    rows.append((60, np.array([1e30, 0, 0, 0, 0, 0])))
    check(maxscore.top_scores(frame(spark, rows), F.col("id") % 20 == 0).collect(), rows, 5, exact)


@pytest.mark.parametrize("sf", ["sf0.01", "sf0.1"])
def test_recall_on_the_given_vectors(spark, sf):
    """Recall of 0.9 at least against all products, with fewer than all vectors verified."""
    df = table(spark, f"/root/testdata/{sf}", "embeddings")
    rows = df.orderBy("vec_id").collect()
    x = np.array([r.embedding for r in rows], float)
    ids = np.array([r.vec_id for r in rows])
    found = annsearch.nearest(df, F.col("id") % 20 == 0).collect()
    by, seen = collections.defaultdict(set), {}
    for r in found:
        by[r.query_id].add(r.vec_id)
        seen[r.query_id] = r.verified
    hits = 0
    for n in np.flatnonzero(ids % 20 == 0):
        s = x @ x[n]
        s[n] = -np.inf
        hits += len(by[ids[n]] & set(ids[np.lexsort((ids, -s))[:20]].tolist()))
    asked = int((ids % 20 == 0).sum())
    assert hits >= 0.9 * 20 * asked
    assert sum(seen.values()) < 0.95 * asked * len(ids)


def test_repeated(spark):
    df = spark.createDataFrame([("a", 0), ("b", 1), ("c", 10), ("d", None), ("e", -1)], "k string, n long")
    got = {r[0]: r[1] for r in repeated(df, F.col("n"), step=4).groupBy("k").count().collect()}
    assert got == {"b": 1, "c": 10}
