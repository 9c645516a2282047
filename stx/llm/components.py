"""Connected components of an edge table: at once where the edges are few, else by minimum labels and shortcuts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stx.llm.common import cut

#: Edges that are joined up in one go on the driver (16 bytes each, some 60 MB of its memory at most); more of them stay distributed.
AT_ONCE = 500_000


def united(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root) of the edges: labels go to the smallest across every edge and then on to that one's own, until none moves."""
    nodes, ends = np.unique(np.concatenate((u, v)), return_inverse=True)
    a, b = ends[: len(u)], ends[len(u) :]
    label = np.arange(len(nodes))
    while True:
        least = np.minimum(label[a], label[b])
        new = label.copy()
        for at in (a, b, label[a], label[b]):
            np.minimum.at(new, at, least)
        while (new[new] != new).any():
            new = new[new]
        if (new == label).all():
            return nodes, nodes[label]
        label = new


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node of an edge; root is the smallest node that can be reached.

    Each turn looks at the grandparent label across every edge and hooks it both to the other end
    and to that end's present root, then shortcuts; turns grow with the logarithm of the longest
    path. All tables stay distributed, minima combine before the shuffle, and the joins are plain
    sort-merge joins of stored tables, which adaptive execution may split at a hot node. Up to
    AT_ONCE edges need no turns: each turn stores five tables, whatever they hold.
    """
    edges = cut(edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a <> b").distinct())
    if edges.count() <= AT_ONCE:
        found = edges.toArrow()
        node, root = united(*(found.column(c).to_numpy() for c in ("a", "b")))
        return edges.sparkSession.createDataFrame(pa.table({"node": node, "root": root}))
    a, b = "a", "b"
    pairs = cut(edges.select(F.col(a).alias("u"), F.col(b).alias("v")).union(edges.select(F.col(b), F.col(a))).where("u <> v").distinct())
    labels = cut(pairs.groupBy(F.col("u").alias("node")).agg(F.least(F.first("u"), F.min("v")).alias("root")))
    while True:
        up = cut(labels.alias("l").join(labels.select(F.col("node").alias("pn"), F.col("root").alias("grand")), F.col("root") == F.col("pn")).select("node", "root", "grand"))
        seen = cut(pairs.join(up.select(F.col("node").alias("vn"), F.col("grand").alias("g")), F.col("v") == F.col("vn")).groupBy("u").agg(F.min("g").alias("g")))
        offer = up.join(seen, up["node"] == seen["u"]).select("node", "root", "grand", "g")
        to = F.explode(F.array(F.struct(F.col("node").alias("node"), F.least("grand", "g").alias("new")), F.struct(F.col("root").alias("node"), F.least("grand", "g").alias("new"))))
        best = cut(offer.select(to.alias("x")).groupBy(F.col("x.node").alias("bn")).agg(F.min("x.new").alias("new")))
        after = cut(labels.join(best, labels["node"] == best["bn"]).select("node", F.least("root", "new").alias("root"), (F.col("new") < F.col("root")).alias("moved")))
        labels = after.select("node", "root")
        if after.where("moved").isEmpty():
            return labels
