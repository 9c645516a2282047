"""Approximate nearest neighbours from low-dimensional stable projections and kd-trees.

Each block of rows is lifted by one coordinate that makes all its vectors equally long, so that the
largest inner product becomes the smallest distance. A Gaussian (2-stable) projection to DIMS
coordinates follows: the squared projected distance over the squared true distance has a chi-square
law of DIMS degrees, whatever the data. A kd-tree indexes the projections. The leaf nearest to a
query gives it a first bound, and leaves beyond that are not opened; the points of the others are
verified by the true measure in order of projected distance, some at a time, and the bound is drawn
again each time. A query stops once the next point lies so far that, by that law, a vector nearer
than the k-th best so far would project nearer with probability CONFIDENCE. Projected distances are
reckoned for a batch of queries at once, products for a query's points at once, so that a pair costs
little more than its arithmetic. Blocks are searched apart and their results merged. `verified`
reports how many vectors were.

Vectors are indexed all; nothing is sampled. The final scores are summed again in a fixed order, so
that equal vectors get equal scores wherever they lie.

Defined results: rows without an id and vectors that are null, zero or hold null or non-finite components take no part;
vectors meet vectors of their own length alone; rows with the query's own id are no candidates; a
query row that is there n times is answered n times, and rows of one id with different vectors are
different queries; a candidate row that is there n times takes n places; fewer candidates than k are
all returned if found; equal scores go by smaller id; an empty table gives none.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stx.llm.blocks import best, meet, ranked, usable

DIMS, LEAF, BATCH, CONFIDENCE, SEED = 16, 64, 64, 0.95, 5
#: Points nearest in projection that a query verifies after its own leaf; the next steps are four times as many each.
SOME = 128


def chi_square(x: float, degrees: int) -> float:
    """Distribution function for an even number of degrees."""
    h, term, total = x / 2, 1.0, 1.0
    for i in range(1, degrees // 2):
        term *= h / i
        total += term
    return 1 - math.exp(-h) * total


def chi_square_quantile(p: float, degrees: int) -> float:
    lo, hi = 0.0, 1.0
    while chi_square(hi, degrees) < p:
        hi *= 2
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if chi_square(mid, degrees) < p else (lo, mid)
    return hi


def kd_leaves(points: np.ndarray, size: int = LEAF) -> tuple[np.ndarray, list[tuple[int, int]], np.ndarray, np.ndarray]:
    """Order of the points by leaf, the leaves' runs in it, and the corners of their boxes.

    Cuts halve the number of points along the widest side, so equal points fill leaves like others.
    """
    order, runs, todo = np.arange(len(points)), [], [(0, len(points))]
    while todo:
        lo, hi = todo.pop()
        if hi - lo <= size:
            runs.append((lo, hi))
            continue
        own = order[lo:hi]
        side = points[own]
        axis = int(np.argmax(side.max(axis=0) - side.min(axis=0)))
        mid = (hi - lo) // 2
        order[lo:hi] = own[np.argpartition(side[:, axis], mid)]
        todo += [(lo + mid, hi), (lo, lo + mid)]
    low = np.array([points[order[a:b]].min(axis=0) for a, b in runs])
    high = np.array([points[order[a:b]].max(axis=0) for a, b in runs])
    return order, runs, low, high


class Block:
    """The different vectors of a block, lifted, projected and indexed, with the ids of the rows that have each."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, dims: int, seed: int):
        whole = np.ascontiguousarray(vectors, np.float64) + 0.0  # no negative zeros
        _, first, member = np.unique(whole.view(np.dtype((np.void, 8 * whole.shape[1]))).ravel(), return_index=True, return_inverse=True)
        x = whole[first]
        squares = np.einsum("ij,ij->i", x, x)
        self.top = squares.max()
        lift = np.sqrt(np.maximum(self.top - squares, 0))
        self.gauss = np.random.default_rng(seed).standard_normal((x.shape[1] + 1, dims))
        points = x @ self.gauss[:-1] + lift[:, None] * self.gauss[-1]
        order, self.runs, self.low, self.high = kd_leaves(points)
        self.x, self.points, self.room = x[order], points[order], np.empty_like(x)
        self.leaf = np.repeat(np.arange(len(self.runs)), [b - a for a, b in self.runs])
        self.reach = np.einsum("ij,ij->i", self.points, self.points)
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        member = place[member]
        by = np.lexsort((ids, member))
        self.ids, self.edge = ids[by], np.searchsorted(member[by], np.arange(len(x) + 1))
        self.by_id = np.argsort(self.ids, kind="stable")
        self.sorted_ids, self.vector_of = self.ids[self.by_id], member[by][self.by_id]
        self.one_id = np.minimum.reduceat(self.ids, self.edge[:-1]) == np.maximum.reduceat(self.ids, self.edge[:-1])

    def away(self, y: np.ndarray) -> np.ndarray:
        """Squared distances of projected queries to the boxes of the leaves."""
        gap = np.maximum(np.maximum(self.low[None] - y[:, None], y[:, None] - self.high[None]), 0)
        return np.einsum("ijk,ijk->ij", gap, gap)

    def others(self, own: np.ndarray) -> np.ndarray:
        """Which vectors a query may find: those that a row of another id has."""
        out = np.ones((len(own), len(self.x)), bool)
        lo, hi = np.searchsorted(self.sorted_ids, own), np.searchsorted(self.sorted_ids, own, side="right")
        for i in np.flatnonzero(hi > lo).tolist():
            mine = self.vector_of[lo[i] : hi[i]]
            out[i, mine[self.one_id[mine]]] = False
        return out


def verify(block: Block, near: np.ndarray, y: np.ndarray, q: np.ndarray, own: np.ndarray, k: int, limit: float) -> list[tuple[np.ndarray, np.ndarray, float]]:
    """For each query the vectors that were verified, their products and the k-th best of these (-inf if fewer).

    The leaf nearest in projection comes first and gives a bound, which shuts leaves out by their
    boxes. Projected distances to the points of the rest are one product of matrices. A query takes
    its points in their order, a few and then more at a time, and the bound is drawn again each time.
    """
    allowed = block.others(own)
    norm, reach = np.einsum("ij,ij->i", q, q) + block.top, np.einsum("ij,ij->i", y, y)
    fuzz = 1e-12 * (reach + block.reach.max())  # what rounding adds to projected distances
    met: list[tuple[list, list]] = [([], []) for _ in q]
    top, bound = [np.empty(0)] * len(q), np.full(len(q), np.inf)

    def take(i: int, points: np.ndarray) -> None:
        product = block.x.take(points, axis=0, out=block.room[: len(points)], mode="clip") @ q[i]
        met[i][0].append(points)
        met[i][1].append(product)
        best = np.concatenate((top[i], product))
        top[i] = np.partition(best, len(best) - k)[len(best) - k :] if len(best) > k else best
        if len(top[i]) == k:
            bound[i] = max(norm[i] - 2 * top[i].min(), 0)

    for i, leaf in enumerate(near.argmin(axis=1).tolist()):
        a, b = block.runs[leaf]
        take(i, a + np.flatnonzero(allowed[i, a:b]))
        allowed[i, a:b] = False
    ahead = np.flatnonzero((~(near > (limit * bound + fuzz)[:, None])).any(axis=0)[block.leaf])
    gap = y @ block.points[ahead].T
    gap *= -2
    gap += reach[:, None]
    gap += block.reach[ahead]
    close = ~(gap > (limit * bound + fuzz)[:, None]) & allowed[:, ahead]
    for i in range(len(q)):
        left = np.flatnonzero(close[i])
        away, some = gap[i, left], SOME
        while len(left) > some:
            turn = np.argpartition(away, some)
            take(i, ahead[left[turn[:some]]])
            left, away = left[turn[some:]], away[turn[some:]]
            on = ~(away > limit * bound[i] + fuzz[i])
            left, away, some = left[on], away[on], 4 * some
        take(i, ahead[left])
    return [(np.concatenate(a), np.concatenate(b), t.min() if len(t) == k else -np.inf) for (a, b), t in zip(met, top)]


def searcher(k: int, dims: int = DIMS, confidence: float = CONFIDENCE, seed: int = SEED):
    limit = chi_square_quantile(confidence, dims)

    def search(ids, vectors, query_ids, queries):
        block = Block(ids, vectors, dims, seed)
        whole = queries.astype(np.float64)
        projected = whole @ block.gauss[:-1]
        home = np.concatenate([block.away(projected[at : at + BATCH]).argmin(axis=1) for at in range(0, len(whole), BATCH)])
        turn = np.argsort(home, kind="stable")  # queries of one leaf go together, so that a batch opens fewer leaves
        out: list[list[np.ndarray]] = [[], [], [], []]
        for at in range(0, len(turn), BATCH):
            batch = turn[at : at + BATCH]
            q, y, own = whole[batch], projected[batch], query_ids[batch]
            slack = 1e-12 * (1 + np.sqrt(np.einsum("ij,ij->i", q, q)) * np.sqrt(block.top))
            for i, (met, product, kth) in enumerate(verify(block, block.away(y), y, q, own, k, limit)):
                found = met[product >= kth - slack[i]]
                exact = (block.x[found] * q[i]).sum(axis=1)
                many = block.edge[found + 1] - block.edge[found]
                rows = block.ids[np.repeat(block.edge[found] - np.cumsum(many) + many, many) + np.arange(many.sum())]
                value, other = np.repeat(exact, many), rows != own[i]
                rows, value = rows[other], value[other]
                took = best(rows, value, k)
                out[0].append(np.full(len(took), batch[i]))
                out[1].append(rows[took])
                out[2].append(value[took])
                out[3].append(np.where(np.arange(len(took)) == 0, len(met), 0))
        return [np.concatenate(c) for c in out]

    return search


def nearest(vectors: DataFrame, is_query: Column, k: int = 20, id: str = "vec_id", vector: str = "embedding", **options) -> DataFrame:
    """(query_id, rank, vec_id, score, verified): for each query row the k rows found nearest.

    `is_query` is a condition on the column `id`. `verified` is the number of different vectors whose
    product the query computed, added up over the blocks.
    """
    kept = vectors.where(F.col(id).isNotNull() & usable(vector) & F.exists(vector, lambda x: x != 0)).select(F.col(id).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"))
    return ranked(meet(kept, is_query, searcher(k, **options), "vec_id long, score double, seen long", k), k, verified="seen")
