"""Exact top-k by integer inner product, with MaxScore.

A block keeps, for each dimension, the posting of the rows that are not zero there, and the largest
and smallest value. A query's terms are its non-zero dimensions; a term's bound is the most it can
add to any row of the block. A first threshold comes from full scores of rows with the strongest
values in the query's strongest terms. The terms of the smallest bounds that together stay below
the threshold are non-essential: a row found in none of the other postings cannot get in. The
essential postings are traversed and added up; rows stay while what they have and what the rest
could add is competitive, and the rest is probed for them alone, strongest bound first. Signed
values need no other rule, since the bounds are of signed contributions. Blocks are merged.

Rows with a component so large that a sum could leave the exact range of doubles are scored by
Python's own whole numbers, pair by pair, whether they ask or are asked; they take no part in the
postings, and no other row is slower for them.

Defined results: rows without an id and vectors that are null or hold null or non-finite components take no part; zero
vectors do, with score 0; vectors meet vectors of their own length alone; rows with the query's own
id are no candidates; a query row that is there n times is answered n times, and rows of one id with
different vectors are different queries; a candidate row that is there n times takes n places; fewer
candidates than k are all returned; equal scores go by smaller id; sums are exact, and one beyond 63
bits counts and comes as the nearest 63-bit number; an empty table gives none.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stx.llm.blocks import best, meet, ranked, usable

STRONG_TERMS, STRONG_ROWS = 8, 32


def exact_limit(d: int) -> int:
    """Components up to this have products that add up below 2^53, d of them."""
    return 1 << ((53 - max(1, math.ceil(math.log2(d + 1)))) // 2)


def clipped(score: int) -> int:
    return max(-(1 << 63), min((1 << 63) - 1, score))


class Postings:
    """The rows of a block by dimension, with the bounds and strongest rows of each."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        self.ids, self.whole = ids, np.ascontiguousarray(vectors)
        n = len(ids)
        self.post = np.ascontiguousarray(vectors.T)
        self.rows = [None if (np.count_nonzero(p) == n) else np.flatnonzero(p) for p in self.post]
        absent = np.array([r is not None for r in self.rows])
        most, least = self.post.max(axis=1), self.post.min(axis=1)
        self.most, self.least = np.where(absent, np.maximum(most, 0), most), np.where(absent, np.minimum(least, 0), least)
        m = min(STRONG_ROWS, n)
        self.strong_low = np.argpartition(self.post, m - 1, axis=1)[:, :m]
        self.strong_high = np.argpartition(self.post, n - m, axis=1)[:, n - m :]

    def top(self, own: int, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of the k best rows of other ids."""
        bound = np.maximum(q * self.most, q * self.least)
        terms = np.flatnonzero(q)
        terms = terms[np.argsort(bound[terms], kind="stable")]
        alive = self.ids != own
        theta = None
        if len(terms):
            first = np.unique(np.concatenate([(self.strong_high if q[t] > 0 else self.strong_low)[t] for t in terms[-STRONG_TERMS:]]))
            first = first[alive[first]]
            if len(first) >= k:
                s = self.whole[first] @ q
                theta = np.partition(s, len(s) - k)[len(s) - k]
        sums = np.cumsum(bound[terms])
        cut = int(np.searchsorted(np.maximum.accumulate(sums), theta)) if theta is not None and theta > 0 else 0
        acc = np.zeros(len(self.ids))
        met = np.zeros(len(self.ids), bool) if cut else np.ones(len(self.ids), bool)
        for t in terms[cut:]:
            r = self.rows[t]
            if r is None:
                acc += q[t] * self.post[t]
                met[:] = True
            else:
                acc[r] += q[t] * self.post[t][r]
                met[r] = True
        here = np.flatnonzero(met & alive)
        rest = sums[cut - 1] if cut else 0.0
        if theta is not None:
            here = here[acc[here] + rest >= theta]
        for j in range(cut - 1, -1, -1):
            t = terms[j]
            acc[here] += q[t] * self.post[t][here]
            rest = sums[j - 1] if j else 0.0
            here = here[acc[here] + rest >= theta]
        took = here[best(self.ids[here], acc[here], k)]
        return self.ids[took], acc[took].astype(np.int64)


def pair_scores(ids: np.ndarray, vectors: np.ndarray, own: int, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids and scores of all rows of other ids, in whole numbers of any size."""
    other = np.flatnonzero(ids != own)
    y = [int(x) for x in q.tolist()]
    return ids[other], np.array([clipped(sum(int(a) * b for a, b in zip(vectors[i].tolist(), y))) for i in other.tolist()], np.int64)


def searcher(k: int):
    def search(ids, vectors, query_ids, queries):
        limit = exact_limit(vectors.shape[1])
        small, fits = np.abs(vectors).max(axis=1) <= limit, np.abs(queries).max(axis=1) <= limit
        postings = Postings(ids[small], vectors[small]) if small.any() else None
        out: list[list[np.ndarray]] = [[], [], []]
        for i, (own, q) in enumerate(zip(query_ids.tolist(), queries)):
            if fits[i]:
                parts = [postings.top(own, q, k)] if postings else []
                if not small.all():
                    parts.append(pair_scores(ids[~small], vectors[~small], own, q))
            else:
                parts = [pair_scores(ids, vectors, own, q)]
            found, scores = (np.concatenate(c) for c in zip(*parts))
            took = np.lexsort((found, ~scores))[:k]  # ~s falls as s grows, at either end of 63 bits
            out[0].append(np.full(len(took), i))
            out[1].append(found[took])
            out[2].append(scores[took])
        return [np.concatenate(c) for c in out]

    return search


def top_scores(vectors: DataFrame, is_query: Column, k: int = 5, id: str = "vec_id", vector: str = "embedding", scale: int = 256) -> DataFrame:
    """(query_id, rank, vec_id, score) over floor(scale * x) of every component x, as a double, at most the largest finite one."""
    most = F.lit(float(np.finfo(np.float64).max))
    scaled = F.transform(F.col(vector).cast("array<double>"), lambda x: F.greatest(F.least(x * F.lit(float(scale)), most), -most))
    whole = F.transform(scaled, lambda x: F.when(F.abs(x) < F.lit(float(1 << 52)), F.floor(x).cast("double")).otherwise(x))  # beyond 2^52 doubles are whole
    kept = vectors.where(F.col(id).isNotNull() & usable(vector)).select(F.col(id).cast("long").alias("id"), whole.alias("v"))
    return ranked(meet(kept, is_query, searcher(k), "vec_id long, score long", k), k)


SQL = """
WITH v AS (SELECT vec_id, row_number() OVER () AS row, list_transform(embedding, lambda x: floor(256e0 * x::DOUBLE)) AS v FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, q.row, c.vec_id, list_inner_product(q.v, c.v)::BIGINT AS score
      FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v)),
r AS (SELECT *, row_number() OVER (PARTITION BY row ORDER BY score DESC, vec_id)::INT AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
