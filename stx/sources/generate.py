"""Parallel synthetic geometry, the same on each run.

With `rng="counter"` every record is a function of (seed, record number), so that neither retries nor
the number of partitions matter. With `rng="seed_plus_index"` each task seeds a generator with the
dataset's seed plus its partition index.
"""

from __future__ import annotations

import heapq
import itertools
import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.operators.synopsis import mixer, mixers
from stx.types import Box

UNIT = Box((0.0, 0.0), (1.0, 1.0))


def normal(i: Column, seed: int, first: int) -> Column:
    """Near-normal: the sum of twelve uniform numbers less six, so that any engine can replay it."""
    return F.aggregate(mixers(i, seed, first, 12), F.lit(0.0), lambda a, u: a + u) - 6.0


def _clip(v: Column) -> Column:
    return F.least(F.greatest(v, F.lit(0.0)), F.lit(1.0))


def uniform(i, seed):
    return mixer(i, seed, 0), mixer(i, seed, 1)


def diagonal(i, seed, percentage: float = 0.5, buffer: float = 0.1):
    along, off = mixer(i, seed, 0), normal(i, seed, 2) * (buffer / 5.0)
    on = mixer(i, seed, 1) < percentage
    return F.when(on, along).otherwise(_clip(along + off)), F.when(on, along).otherwise(_clip(along - off))


def gaussian(i, seed, mu: float = 0.5, sigma: float = 0.1):
    return _clip(normal(i, seed, 0) * sigma + mu), _clip(normal(i, seed, 12) * sigma + mu)


def bit(i, seed, probability: float = 0.2, digits: int = 10):
    def axis(first: int) -> Column:
        terms = F.transform(mixers(i, seed, first, digits), lambda u, k: F.when(u < probability, F.pow(F.lit(0.5), k + 1)).otherwise(0.0))
        return F.aggregate(terms, F.lit(0.0), lambda a, t: a + t)

    return axis(0), axis(digits)


def sierpinski(i, seed, depth: int = 12):
    """Each base-3 digit halves the way to one of three corners."""
    us = mixers(i, seed, 0, depth)

    def axis(corners: tuple[float, float, float]) -> Column:
        terms = F.transform(us, lambda u, k: F.pow(F.lit(0.5), k + 1) * F.when(u < 1 / 3, corners[0]).when(u < 2 / 3, corners[1]).otherwise(corners[2]))
        return F.aggregate(terms, F.lit(0.0), lambda a, t: a + t)

    return axis((0.0, 1.0, 0.5)), axis((0.0, 0.0, 1.0))


SHAPES = {"uniform": uniform, "diagonal": diagonal, "gaussian": gaussian, "bit": bit, "sierpinski": sierpinski}


def generate(spark: SparkSession, dist: str, n: int | DataFrame, *, box: Box = UNIT, seed: int | None = None, parts: int | None = None, rng: str = "counter", geom: str = "point", max_size: float = 0.01, extra_dims: int = 0, **params) -> DataFrame:
    """n records (fid, x, y[, d2, ...]) or boxes (fid, x0, y0, x1, y1) of a distribution within a box.

    Without a seed one is drawn here, once, and stays in the plan. In place of n, a table with a column
    `id` may stand: each of its rows becomes a record, with its id as fid and, with a counter, as that.
    Without one, rows are dealt to `parts` generators by their ids and take numbers in the order of ids.
    """
    seed = random.SystemRandom().randrange(1 << 20) if seed is None else seed
    if isinstance(n, DataFrame) and (dist == "parcel" or rng == "seed_plus_index"):
        parts = parts or spark.sparkContext.defaultParallelism
        return parcel_rows(n, box, seed, parts, **params) if dist == "parcel" else points_of_rows(n, dist, box, seed, parts, params)
    if dist == "parcel":
        return parcel(spark, n, box=box, seed=seed, parts=parts or spark.sparkContext.defaultParallelism, **params)
    if rng == "seed_plus_index":
        return by_partition(spark, dist, n, box, seed, parts or spark.sparkContext.defaultParallelism, params)
    base, i = n if isinstance(n, DataFrame) else spark.range(0, n, 1, parts), F.col("id")
    u, v = SHAPES[dist](i, seed, **params)
    (wx, wy) = box.sides[:2]
    x, y = u * wx + box.lo[0], v * wy + box.lo[1]
    if geom == "point":
        more = [(mixer(i, seed, 100 + k)).alias(f"d{2 + k}") for k in range(extra_dims)]
        return base.select(i.alias("fid"), x.alias("x"), y.alias("y"), *more)
    w, h = mixer(i, seed, 98) * (max_size * wx), mixer(i, seed, 99) * (max_size * wy)
    return base.select(i.alias("fid"), (x - w / 2).alias("x0"), (y - h / 2).alias("y0"), (x + w / 2).alias("x1"), (y + h / 2).alias("y1"))


def numpy_points(dist: str, n: int, r: np.random.Generator, percentage=0.5, buffer=0.1, mu=0.5, sigma=0.1, probability=0.2, digits=10, depth=12) -> np.ndarray:
    if dist == "uniform":
        return r.random((n, 2))
    if dist == "diagonal":
        t, off, on = r.random(n), r.normal(0, buffer / 5, n), r.random(n) < percentage
        off = np.where(on, 0, off)
        return np.clip(np.stack((t + off, t - off), axis=1), 0, 1)
    if dist == "gaussian":
        return np.clip(r.normal(mu, sigma, (n, 2)), 0, 1)
    if dist == "bit":
        return ((r.random((n, 2, digits)) < probability) * 0.5 ** np.arange(1, digits + 1)).sum(axis=2)
    corner, w = r.integers(0, 3, (n, depth)), 0.5 ** np.arange(1, depth + 1)
    return np.stack((((corner == 1) + 0.5 * (corner == 2)) @ w, (corner == 2) @ w), axis=1)


def quota(n: int, m: int) -> list[int]:
    return [n // m + (j < n % m) for j in range(m)]


def by_partition(spark, dist, n, box, seed, parts, params) -> DataFrame:
    counts = quota(n, parts)
    starts = [0, *itertools.accumulate(counts)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _ in batches:
            pass
        j = TaskContext.get().partitionId()
        r, left, at = np.random.Generator(np.random.PCG64(seed + j)), counts[j], starts[j]
        while left:
            k = min(left, 100_000)
            p = numpy_points(dist, k, r, **params)
            yield pa.record_batch([pa.array(np.arange(at, at + k)), pa.array(p[:, 0] * box.sides[0] + box.lo[0]), pa.array(p[:, 1] * box.sides[1] + box.lo[1])], names=["fid", "x", "y"])
            left, at = left - k, at + k

    return spark.range(0, parts, 1, parts).mapInArrow(run, "fid long, x double, y double")


def dealt(ids: DataFrame, parts: int) -> DataFrame:
    """(id, pid) in the order of pid and id; a row's pid is a function of its id."""
    return ids.select("id", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int").alias("pid")).repartition(parts, "pid").sortWithinPartitions("pid", "id")


def runs(pids: np.ndarray) -> Iterator[tuple[int, slice]]:
    ends = [0, *(np.flatnonzero(pids[1:] != pids[:-1]) + 1).tolist(), len(pids)]
    yield from ((int(pids[lo]), slice(lo, hi)) for lo, hi in zip(ends, ends[1:]) if hi > lo)


def points_of_rows(ids: DataFrame, dist: str, box: Box, seed: int, parts: int, params: dict, block: int = 10_000) -> DataFrame:
    """A point for each row; each pid has a generator, which draws in blocks, so that batches do not matter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, r, drawn = None, None, np.empty((0, 2))
        for b in batches:
            out = []
            for pid, rows in runs(b.column(1).to_numpy()):
                if pid != now:
                    now, r, drawn = pid, np.random.Generator(np.random.PCG64(seed + pid)), np.empty((0, 2))
                n = rows.stop - rows.start
                while len(drawn) < n:
                    drawn = np.concatenate((drawn, numpy_points(dist, block, r, **params)))
                out.append(drawn[:n])
                drawn = drawn[n:]
            p = np.concatenate([np.empty((0, 2)), *out])
            yield pa.record_batch([b.column(0), pa.array(p[:, 0] * box.sides[0] + box.lo[0]), pa.array(p[:, 1] * box.sides[1] + box.lo[1])], names=["fid", "x", "y"])

    return dealt(ids, parts).mapInArrow(run, f"fid {dict(ids.dtypes)['id']}, x double, y double")


def generate_local(dist: str, n: int, seed: int, **params) -> np.ndarray:
    """Baseline: one machine, one generator."""
    return numpy_points(dist, n, np.random.Generator(np.random.PCG64(seed)), **params)


# Parcels: boxes cut from boxes


def cut_box(b: tuple[float, float, float, float], u: float, split_range: float) -> tuple[tuple, tuple]:
    """Across the longer side, at a fraction drawn from [split_range, 1 - split_range]."""
    x0, y0, x1, y1 = b
    f = split_range + u * (1 - 2 * split_range)
    if x1 - x0 >= y1 - y0:
        m = x0 + f * (x1 - x0)
        return (x0, y0, m, y1), (m, y0, x1, y1)
    m = y0 + f * (y1 - y0)
    return (x0, y0, x1, m), (x0, m, x1, y1)


def breadth_first(box: tuple, n: int, r: random.Random, split_range: float) -> list[tuple]:
    """Cuts the oldest box until there are n."""
    queue, at = [box], 0
    while len(queue) - at < n:
        queue += cut_box(queue[at], r.random(), split_range)
        at += 1
    return queue[at:]


def depth_first(box: tuple, n: int, r: random.Random, split_range: float) -> Iterator[tuple]:
    """Baseline: one after the other, each half with its share of the count."""
    todo = [(box, n)]
    while todo:
        b, k = todo.pop()
        if k == 1:
            yield b
        else:
            p, q = cut_box(b, r.random(), split_range)
            todo += [(q, k - k // 2), (p, k // 2)]


def shrink(b: tuple, dither: float, r: random.Random) -> tuple:
    x0, y0, x1, y1 = b
    dx, dy = (x1 - x0) * dither * r.random() / 2, (y1 - y0) * dither * r.random() / 2
    return x0 + dx, y0 + dy, x1 - dx, y1 - dy


def parcel(spark: SparkSession, n: int, *, box: Box = UNIT, seed: int = 0, parts: int = 8, split_range: float = 0.2, dither: float = 0.2) -> DataFrame:
    """n boxes that do not overlap: the driver cuts one box a partition, each task goes on in its own."""
    m = max(1, min(parts, n))
    if not n:
        return spark.createDataFrame([], "fid long, x0 double, y0 double, x1 double, y1 double")
    seeds = breadth_first((*box.lo, *box.hi), m, random.Random(seed), split_range)
    counts = quota(n, m)
    starts = [0, *itertools.accumulate(counts)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _ in batches:
            pass
        j = TaskContext.get().partitionId()
        r = random.Random(seed + j + 1)
        boxes = depth_first(seeds[j], counts[j], r, split_range)
        at = starts[j]
        while rows := [shrink(b, dither, r) for b in itertools.islice(boxes, 50_000)]:
            yield pa.record_batch([pa.array(range(at, at + len(rows)), pa.int64()), *(pa.array(c, pa.float64()) for c in zip(*rows))], names=["fid", "x0", "y0", "x1", "y1"])
            at += len(rows)

    return spark.range(0, m, 1, m).mapInArrow(run, "fid long, x0 double, y0 double, x1 double, y1 double")


def parcel_rows(ids: DataFrame, box: Box, seed: int, parts: int, split_range: float = 0.2, dither: float = 0.2) -> DataFrame:
    """A parcel for each row: a box for each pid that has rows, cut on for them; one count a pid reaches the driver."""
    rows = dealt(ids, parts)
    counts = {r.pid: r.n for r in rows.groupBy("pid").agg(F.count(F.lit(1)).alias("n")).collect()}
    seeds = dict(zip(sorted(counts), breadth_first((*box.lo, *box.hi), len(counts), random.Random(seed), split_range) if counts else []))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, r, boxes = None, None, iter(())
        for b in batches:
            out = []
            for pid, own in runs(b.column(1).to_numpy()):
                if pid != now:
                    now, r = pid, random.Random(seed + pid + 1)
                    boxes = depth_first(seeds[pid], counts[pid], r, split_range)
                out += [shrink(x, dither, r) for x in itertools.islice(boxes, own.stop - own.start)]
            yield pa.record_batch([b.column(0), *(pa.array(c, pa.float64()) for c in (zip(*out) if out else [[]] * 4))], names=["fid", "x0", "y0", "x1", "y1"])

    return rows.mapInArrow(run, f"fid {dict(ids.dtypes)['id']}, x0 double, y0 double, x1 double, y1 double")


def parcel_sequential(n: int, box: Box = UNIT, seed: int = 0, split_range: float = 0.2, dither: float = 0.2) -> list[tuple]:
    r = random.Random(seed)
    return [shrink(b, dither, r) for b in depth_first((*box.lo, *box.hi), n, r, split_range)]


def largest_first(box: tuple, n: int, r: random.Random, split_range: float) -> list[tuple]:
    """A variant of the queue: always cuts the largest box, for more even parcels."""
    heap = [(-(box[2] - box[0]) * (box[3] - box[1]), 0, box)]
    for k in itertools.count(1, 2):
        if len(heap) >= n:
            return [b for _, _, b in heap]
        _, _, b = heapq.heappop(heap)
        for i, p in enumerate(cut_box(b, r.random(), split_range)):
            heapq.heappush(heap, (-(p[2] - p[0]) * (p[3] - p[1]), k + i, p))
