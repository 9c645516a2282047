"""What a search by projections costs beside its products, and what its products of matrices round."""

import time

import numpy as np
import pytest

from stx.llm import annsearch


def unit(n, d, seed):
    x = np.random.default_rng(seed).standard_normal((n, d))
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def least(run, times=3):
    took = []
    for _ in range(times):
        at = time.thread_time()
        run()
        took.append(time.thread_time() - at)
    return min(took)


def test_a_pair_costs_a_few_times_its_product():
    """Vectors without structure: tree, projections, bounds and products of a block take at most eight times as long as all products, a query at a time (it was 15 before, 3 to 4 now)."""
    x, ids = unit(6000, 64, 0), np.arange(6000)
    q, every = x[::20], np.arange(6000)

    def products():
        for v in q:
            (x.take(every, axis=0) @ v).max()

    assert least(lambda: annsearch.searcher(20)(ids, x, ids[::20], q)) < 8 * least(products)


@pytest.mark.parametrize("apart", [0.0, 1e-12, 1e-7])
@pytest.mark.parametrize("size", [1e-6, 1.0, 1e6])
def test_copies_of_a_query_are_found(apart, size):
    """Where the k-th best is as near as rounding tells, no copy is shut out."""
    x = unit(5000, 32, 1)
    x[np.arange(40) * 100 + 7] = x[7] + apart * unit(40, 32, 2)
    x *= size
    ids = np.arange(5000)
    _, found, scores, seen = annsearch.searcher(20)(ids, x, ids[7:8], x[7:8])
    s = (x * x[7]).sum(axis=1)
    s[7] = -np.inf
    want = np.lexsort((ids, -s))[:20]
    assert np.array_equal(scores, s[found]) and set(found.tolist()) <= set((np.arange(40) * 100 + 7).tolist())
    assert len(set(found.tolist()) & set(want.tolist())) >= 18 and seen.sum() < 2000


@pytest.mark.parametrize("some,batch", [(3, 1), (64, 7), (10_000, 64)])
def test_any_steps_find_the_same(monkeypatch, some, batch):
    """With a limit that verifies whatever could count, neither the steps nor the batches change a result."""
    r = np.random.default_rng(3)
    x = r.integers(-3, 4, (900, 5)) / 2
    x = x[(x != 0).any(axis=1)]
    ids = r.integers(0, 500, len(x))
    for name, value in (("SOME", some), ("BATCH", batch)):
        monkeypatch.setattr(annsearch, name, value)
    q, found, scores, _ = annsearch.searcher(6, confidence=1 - 1e-12)(ids, x, ids[:50], x[:50])
    for i in range(50):
        s = (x * x[i]).sum(axis=1)
        other = np.flatnonzero(ids != ids[i])
        turn = other[np.lexsort((ids[other], -s[other]))][:6]
        assert found[q == i].tolist() == ids[turn].tolist() and scores[q == i].tolist() == s[turn].tolist()


def test_tight_clusters_leave_most_unverified():
    """Every row asks for more than its leaf surely holds; a twentieth of the vectors is verified, and all neighbours are found."""
    r = np.random.default_rng(3)
    x = np.repeat(r.standard_normal((40, 32)) * 10, 100, axis=0) + r.standard_normal((4000, 32)) * 0.1
    ids = np.arange(4000)
    q, found, _, seen = annsearch.searcher(20)(ids, x, ids, x)
    s = x @ x.T
    np.fill_diagonal(s, -np.inf)
    want = np.argsort(-s, axis=1, kind="stable")[:, :20]
    assert (found[np.argsort(q, kind="stable")].reshape(4000, 20)[:, :, None] == want[:, None]).any(axis=2).mean() >= 0.99
    assert seen.sum() <= 0.055 * 4000 * 4000
