"""Partitioned datasets on disk: data files any program reads, and a manifest beside them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.operators.partition import Partitioner, layout_from, partition_spatially, stats_of
from stx.types import Layout

MANIFEST = "_manifest"


def save_dataset(df: DataFrame, p: Partitioner, path: str, fmt: str = "parquet", row_group_bytes: int | None = None) -> Layout:
    """Writes the rows laid out by p, then the manifest, so that an unfinished write has none.

    One task holds a partition's rows, so files are not multiplied; the manifest is a small table of
    (pid, file, n, bytes, lo, hi, cell) and one row with the layout itself. One narrow scan of what
    was written gives both. `row_group_bytes` makes many small row groups along a Hilbert curve
    inside a partition: their minima and maxima are a local index.
    """
    writer = partition_spatially(df, p).write.mode("overwrite").format(fmt)
    (writer.option("parquet.block.size", row_group_bytes) if row_group_bytes else writer).save(path)
    spark = df.sparkSession
    stored = spark.read.format(fmt).load(path)
    rows = stats_of(stored, p, F.input_file_name().alias("file"))
    layout = layout_from(rows, p)
    spark.createDataFrame([(r.pid, r.file, r.n, r.b or 0, r.lo, r.hi) for r in rows], "pid int, file string, n long, bytes long, lo array<double>, hi array<double>").coalesce(1).write.mode("overwrite").parquet(f"{path}/{MANIFEST}/files")
    spark.createDataFrame([(layout.to_json(), fmt)], "layout string, format string").coalesce(1).write.mode("overwrite").parquet(f"{path}/{MANIFEST}/layout")
    return layout


def read_layout(spark: SparkSession, path: str) -> Layout:
    return Layout.from_json(spark.read.parquet(f"{path}/{MANIFEST}/layout").first().layout)


def open_dataset(spark: SparkSession, path: str, fmt: str = "parquet") -> tuple[DataFrame, Layout | None]:
    """The rows and, if a manifest is there, their layout."""
    try:
        row = spark.read.parquet(f"{path}/{MANIFEST}/layout").first()
    except Exception as e:  # noqa: BLE001  an unlaid dataset has no manifest
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return spark.read.format(fmt).load(path), None
    return spark.read.format(row.format).load(path), Layout.from_json(row.layout)


def open_parts(spark: SparkSession, path: str, pids: list[int], fmt: str = "parquet") -> DataFrame:
    """The rows of some partitions alone, from just the files that hold them.

    The list of partitions is what a query meets; it joins the manifest and the rows as a small table.
    """
    wanted = spark.createDataFrame([(i,) for i in pids], "pid int")
    files = [r.file for r in spark.read.parquet(f"{path}/{MANIFEST}/files").join(wanted, "pid", "left_semi").select("file").distinct().collect()]
    whole = spark.read.format(fmt).load(path)
    if not files:
        return whole.limit(0)
    rows = spark.read.schema(whole.schema).format(fmt).load(files)
    return rows.where(F.col("pid").isin(pids)) if len(pids) <= 100 else rows.join(wanted, "pid", "left_semi")


def append_batch(df: DataFrame, p: Partitioner, path: str) -> None:
    """Adds rows by an existing partitioner; the layout is read off the data when next opened."""
    partition_spatially(df, p).write.mode("append").parquet(path)
