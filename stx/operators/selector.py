"""A learned choice of partitioner.

Training generates datasets of many shapes, lays each out with every kind, labels it with the kind
that is best by a metric, and fits a small neural network on features of a synopsis. Choosing takes
one histogram and a summary of a new dataset.
"""

from __future__ import annotations

import itertools
import json
import math
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

import numpy as np
from pyspark.ml.classification import MultilayerPerceptronClassificationModel, MultilayerPerceptronClassifier
from pyspark.ml.linalg import Vectors
from pyspark.sql import DataFrame, SparkSession

from stx.operators.partition import assign, build_partitioner, layout_of, partition_quality
from stx.operators.synopsis import histogram, summarize
from stx.sources.bytesplit import locate, whole
from stx.sources.generate import generate

KINDS = ("grid", "str", "kdtree", "quadtree", "rstar")
METRICS = {"utilisation": -1, "balance": -1, "area": 1, "margin": 1, "overlap": 1, "thinness": 1, "std_n": 1}
GRID = 32


@dataclass
class Selector:
    metric: str
    model: MultilayerPerceptronClassificationModel | None
    centroids: dict[str, np.ndarray]
    majority: str
    scale: tuple[np.ndarray, np.ndarray]


def features(df: DataFrame) -> list[float]:
    """log n, mean sides, moments of the normalised histogram, and fractal slopes from it."""
    s = summarize(df)
    rows = histogram(df, (GRID, GRID), s.box).collect()  # GRID * GRID rows at most
    h = np.zeros((GRID, GRID))
    for r in rows:
        h[r.cx, r.cy] = r.w
    p = h / max(1.0, h.sum())
    at = np.arange(GRID) / GRID
    mx, my = (p.sum(axis=1) * at).sum(), (p.sum(axis=0) * at).sum()
    sx, sy = ((p.sum(axis=1) * (at - mx) ** 2).sum()) ** 0.5, ((p.sum(axis=0) * (at - my) ** 2).sum()) ** 0.5
    cov = float((p * np.outer(at - mx, at - my)).sum() / max(1e-9, sx * sy))
    used, second = [], []
    for k in (1, 2, 4, 8):
        q = p.reshape(GRID // k, k, GRID // k, k).sum(axis=(1, 3))
        used.append(math.log((q > 0).sum() + 1e-9))
        second.append(math.log((q**2).sum() + 1e-12))
    steps = np.log([1, 2, 4, 8])
    entropy = float(-(p[p > 0] * np.log(p[p > 0])).sum() / math.log(GRID * GRID))
    sides = s.box.sides
    return [math.log(s.n + 1), float(mx), float(my), float(sx), float(sy), cov, entropy, float(np.polyfit(steps, used, 1)[0]), float(np.polyfit(steps, second, 1)[0]), float((p > 0).mean()), float(p.max()),
            s.mean_sides[0] / (sides[0] or 1.0), s.mean_sides[1] / (sides[1] or 1.0)]


def measure(df: DataFrame, kind: str, parts: int, seed: int = 0) -> dict[str, float]:
    p = build_partitioner(df, kind, num_parts=parts, seed=seed)
    return partition_quality(layout_of(assign(df, p), p))


def default_sets(sizes=(2000,), seeds=(1, 2)) -> list[tuple[str, dict, int, int]]:
    shapes = [("uniform", {}), ("diagonal", {"percentage": 0.8}), ("diagonal", {"percentage": 0.2, "buffer": 0.4}), ("gaussian", {}), ("gaussian", {"sigma": 0.03}), ("bit", {}), ("bit", {"probability": 0.4}), ("sierpinski", {})]
    return [(d, p, n, s) for (d, p), n, s in itertools.product(shapes, sizes, seeds)]


def training_rows(spark: SparkSession, sets, metric: str, parts: int = 16) -> list[tuple[list[float], str, dict[str, float]]]:
    """(features, best kind, value by kind) of each generated dataset; several are laid out at a time."""

    def one(made) -> tuple[list[float], str, dict[str, float]]:
        dist, params, n, seed = made
        df = generate(spark, dist, n, seed=seed, parts=2, **params)
        values = {k: measure(df, k, parts)[metric] for k in KINDS}
        return features(df), min(KINDS, key=lambda k: METRICS[metric] * values[k]), values

    with ThreadPoolExecutor(4) as pool:
        return list(pool.map(one, sets))


def train_selector(spark: SparkSession, rows, metric: str, seed: int = 7) -> Selector:
    x = np.array([r[0] for r in rows])
    mean, std = x.mean(axis=0), x.std(axis=0) + 1e-9
    labels = [r[1] for r in rows]
    frame = spark.createDataFrame([(Vectors.dense((np.array(f) - mean) / std), float(KINDS.index(k))) for f, k, _ in rows], ["features", "label"])
    model = MultilayerPerceptronClassifier(layers=[x.shape[1], 32, 16, len(KINDS)], seed=seed, maxIter=200).fit(frame)
    centroids = {k: ((x - mean) / std)[[i for i, own in enumerate(labels) if own == k]].mean(axis=0) for k in set(labels)}
    return Selector(metric, model, centroids, max(sorted(set(labels)), key=labels.count), (mean, std))


def choose_partitioner(df: DataFrame, s: Selector, model: str = "mlp") -> str:
    return choose(features(df), s, model)


def choose(f: list[float], s: Selector, model: str = "mlp") -> str:
    v = (np.array(f) - s.scale[0]) / s.scale[1]
    if model == "majority":
        return s.majority
    if model == "centroid":
        return min(sorted(s.centroids), key=lambda k: float(((s.centroids[k] - v) ** 2).sum()))
    return KINDS[int(s.model.predict(Vectors.dense(v)))]


def evaluate(rows, s: Selector) -> dict[str, tuple[float, float]]:
    """(accuracy, mean regret against the exhaustive best) of each way to choose."""
    out = {}
    for model in ("mlp", "centroid", "majority"):
        picks = [choose(f, s, model) for f, _, _ in rows]
        regret = [abs(v[k] - v[best]) / (abs(v[best]) or 1.0) for k, (_, best, v) in zip(picks, rows)]
        out[model] = (float(np.mean([k == r[1] for k, r in zip(picks, rows)])), float(np.mean(regret)))
    return out


def save_selector(s: Selector, path: str) -> None:
    """The network and what goes with it, for another session to choose by."""
    s.model.write().overwrite().save(f"{path}/network")
    rest = {"metric": s.metric, "majority": s.majority, "centroids": {k: v.tolist() for k, v in s.centroids.items()}, "scale": [v.tolist() for v in s.scale]}
    system, p = locate(path)
    with system.open_output_stream(f"{p}/selector.json") as f:
        f.write(json.dumps(rest).encode())


def load_selector(path: str) -> Selector:
    rest = json.loads(whole(f"{path}/selector.json"))
    model = MultilayerPerceptronClassificationModel.load(f"{path}/network")
    return Selector(rest["metric"], model, {k: np.array(v) for k, v in rest["centroids"].items()}, rest["majority"], tuple(np.array(v) for v in rest["scale"]))
