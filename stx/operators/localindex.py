"""A stored R-tree for each partition of a saved dataset, read back to answer range queries.

Each file of the dataset gets a packed tree over its rows; the trees lie beside the files as a table,
one row a file. A query takes the trees of overlapping partitions, descends them, and reads only the
row groups that hold a row it found. It works on any layout, so a hash layout with such trees is a
key-partitioned store with local R-trees.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.operators.dataset import MANIFEST, read_layout
from stx.operators.join import PackedTree
from stx.sources.bytesplit import locate
from stx.types import BOX, Box

TREE = "pids array<int>, file string, fan int, sizes array<int>, boxes array<double>, places array<int>"


def boxes_of(table: pa.Table) -> np.ndarray:
    names = BOX if "x0" in table.column_names else ("x", "y", "x", "y")
    return np.stack([table.column(c).to_numpy() for c in names], axis=1).astype(float)


def write_trees(spark: SparkSession, path: str, fan: int = 64) -> int:
    """Builds and stores the trees, each in the task of its file; returns how many there are."""
    files = spark.read.parquet(f"{path}/{MANIFEST}/files").groupBy("file").agg(F.collect_set("pid").alias("pids")).select("pids", "file")
    n = files.count()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for pids, file in zip(*(c.to_pylist() for c in b.columns)):
                system, p = locate(file)
                with system.open_input_file(p) as f:
                    stored = pq.ParquetFile(f)
                    columns = [c for c in (*BOX, "x", "y") if c in stored.schema_arrow.names]
                    tree = PackedTree(boxes_of(stored.read(columns=columns[:4] if columns[0] == "x0" else columns)), fan)
                sizes = [len(x) for x in tree.levels]
                yield pa.record_batch([pa.array([pids], pa.list_(pa.int32())), pa.array([file]), pa.array([fan], pa.int32()), pa.array([sizes], pa.list_(pa.int32())), pa.array([np.concatenate(tree.levels).ravel()], pa.list_(pa.float64())), pa.array([tree.order.astype(np.int32)], pa.list_(pa.int32()))], names=[c.split()[0] for c in TREE.split(", ")])

    files.repartition(max(1, min(n, 20_000)), "file").mapInArrow(run, TREE).write.mode("overwrite").parquet(f"{path}/{MANIFEST}/trees")
    return n


def tree_from(fan: int, sizes: list[int], boxes: np.ndarray, places: np.ndarray) -> PackedTree:
    tree = PackedTree.__new__(PackedTree)
    tree.fan, tree.order = fan, places
    edges = np.cumsum([0, *sizes])
    flat = boxes.reshape(-1, 4)
    tree.levels = [flat[a:b] for a, b in zip(edges[:-1], edges[1:])]
    return tree


def range_by_trees(spark: SparkSession, path: str, q: Box) -> DataFrame:
    """Records whose boxes meet q, found by the stored trees; of a record's copies the one whose cell holds the lower corner."""
    from stx.operators.range import overlapping, unreplicated

    layout = read_layout(spark, path)
    schema = spark.read.parquet(path).schema
    wanted = spark.createDataFrame([(i,) for i in overlapping(layout, q)], "w int")
    trees = spark.read.schema(TREE).parquet(f"{path}/{MANIFEST}/trees")
    named = trees.select(F.col("file").alias("f"), F.explode("pids").alias("p")).join(wanted, F.col("p") == F.col("w"), "left_semi")
    trees = trees.join(named, F.col("file") == F.col("f"), "left_semi")
    probe = np.array([[*q.lo[:2], *q.hi[:2]]], float)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for n in range(b.num_rows):
                _, file, fan, sizes = (b.column(i)[n].as_py() for i in range(4))
                tree = tree_from(fan, sizes, b.column(4)[n].values.to_numpy(), b.column(5)[n].values.to_numpy())
                rows = np.sort(tree.probe(probe)[1])
                if not len(rows):
                    continue
                system, p = locate(file)
                with system.open_input_file(p) as f:
                    stored = pq.ParquetFile(f)
                    at = np.cumsum([0, *(stored.metadata.row_group(g).num_rows for g in range(stored.num_row_groups))])
                    for g in np.unique(np.searchsorted(at, rows, side="right") - 1).tolist():
                        own = rows[(rows >= at[g]) & (rows < at[g + 1])] - at[g]
                        found = stored.read_row_group(g).take(pa.array(own))
                        yield from pa.table([pc.cast(found.column(c), kind) for c, kind in kinds], names=[c for c, _ in kinds]).to_batches()

    from pyspark.sql.pandas.types import to_arrow_schema

    kinds = [(f.name, f.type) for f in to_arrow_schema(schema)]
    return unreplicated(trees.mapInArrow(run, schema), layout, q)
