"""The pipeline's near-duplicate stage against a plain comparison of all pairs."""

import collections

import corpus_pipeline
import numpy as np
import pytest

from stx.llm import nearcopies

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def plain_shingles(text):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def plain_kept(rows):
    """The smallest id of each component of links at 0.8."""
    sets, parent = [plain_shingles(t) for _, t in rows], list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if a == sets[j] or 5 * both >= 4 * (len(a) + len(sets[j]) - both) and both:
                parent[root(i)] = root(j)
    least = collections.defaultdict(lambda: 1 << 60)
    for n, (i, _) in enumerate(rows):
        least[root(n)] = min(least[root(n)], i)
    return sorted(least.values())


def copies(n, seed):
    """Texts in groups whose members differ in a few words, some on either side of the bound."""
    r = np.random.default_rng(seed)
    out = []
    for _ in range(n):
        base = [f"w{x}" for x in r.integers(0, 5000, r.integers(3, 300))]
        for _ in range(r.integers(1, 9)):
            w = list(base)
            for at in r.integers(0, len(w), int(len(w) * r.random() * 0.06)):
                w[at] = f"x{r.integers(0, 5000)}"
            out.append(" ".join(w))
    return [(int(i), t) for i, t in zip(r.permutation(len(out)), out)] + [(9000, None), (9001, ""), (9002, "one two"), (9003, "One  two")]


@pytest.mark.parametrize("block", [512, 3])
def test_stage_keeps_one_of_each_group(spark, monkeypatch, block):
    """Also with blocks so small that groups are dealt as pairs of blocks."""
    monkeypatch.setattr(nearcopies, "BLOCK", block)
    rows = copies(60, 1)
    d = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], DOCS).repartition(5)
    kept = sorted(r.doc_id for r in corpus_pipeline.near_duplicates(spark, d, "").collect())
    assert kept == plain_kept(rows)
    assert corpus_pipeline.near_duplicates(spark, d.limit(0), "").count() == 0


def test_overlaps_count():
    r = np.random.default_rng(0)
    sets = [np.unique(r.integers(0, 400, r.integers(1, 300)).astype(np.uint64)) for _ in range(12)]
    want = np.array([[len(np.intersect1d(a, b)) for b in sets] for a in sets])
    np.fill_diagonal(want, [len(s) for s in sets])
    shared = nearcopies.overlaps(sets, 0)
    off = ~np.eye(12, dtype=bool)
    assert (shared[off] == want[off]).all()
    assert (nearcopies.overlaps(sets, 5) == want[:5, 5:]).all()


def test_repeated_rows_fold(spark):
    a = " ".join(f"w{i}" for i in range(100))
    rows = [(5, a), (5, a), (7, a + " more"), (7, a + " more"), (9, "something else")]
    d = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], DOCS).repartition(3)
    assert sorted(r.doc_id for r in corpus_pipeline.near_duplicates(spark, d, "").collect()) == [5, 9]


def test_both_groupings_join(spark):
    """What either grouping links is one group, also through a document that both hold."""
    one = spark.createDataFrame([(5, 1, 5, 10), (3, 1, 3, 11), (4, 1, 3, 11), (9, 1, 9, 12)], "doc_id long, mark long, component_id long, root long")
    two = spark.createDataFrame([(5, 1, 4, 11), (3, 1, 3, 10), (4, 1, 4, 11), (9, 1, 9, 13)], "doc_id long, mark long, component_id long, root long")
    got = nearcopies.joined(one, two)
    assert {r.doc_id: r.component_id for r in got.collect()} == {3: 3, 4: 3, 5: 3, 9: 9} and got.count() == 4
