"""Range queries: full scan, partition-pruned, and through sorted files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.functions import geometry as G
from stx.functions.sql import cell, st
from stx.operators.dataset import open_dataset, open_parts
from stx.types import Box, Layout, box_columns, box_predicate


def overlapping(layout: Layout, q: Box) -> list[int]:
    """Partitions whose true box meets q."""
    return [p.pid for p in layout.parts if all(a <= d and c <= b for a, b, c, d in zip(p.lo, p.hi, q.lo, q.hi))]


def pruning(layout: Layout, q: Box) -> dict[str, float]:
    """How much of a layout a query leaves unread: partitions, records and bytes."""
    hit = set(overlapping(layout, q))
    n, size = sum(p.n for p in layout.parts), sum(p.nbytes for p in layout.parts)
    return {"parts": len(layout.parts), "read_parts": len(hit), "read_records": sum(p.n for p in layout.parts if p.pid in hit) / max(1, n), "read_bytes": sum(p.nbytes for p in layout.parts if p.pid in hit) / max(1, size)}


def unreplicated(df: DataFrame, layout: Layout, q: Box) -> DataFrame:
    """Of a record's copies, the one whose cell holds the lower corner of record and query together."""
    if not layout.disjoint or "x0" not in df.columns:
        return df
    from stx.operators.join import in_cell

    ref = {a: F.greatest(F.col(f"{a}0"), F.lit(lo)) for a, lo in zip(layout.dims, q.lo)}
    return in_cell(df, layout, "pid", ref)


def range_query(df: DataFrame, q: Box | bytes, *, layout: Layout | None = None, dims: tuple[str, ...] = ("x", "y"), strategy: str = "auto") -> DataFrame:
    """Records that meet a closed box of any number of dimensions, or a geometry (WKB).

    With a layout only rows of overlapping partitions are kept before the filter; without one, or
    with strategy "scan", all rows are filtered. Geometries prune by their box and are then tested.
    """
    geometry = None
    if isinstance(q, bytes):
        b = G.from_wkb(q).box()
        if b is None:
            return df.limit(0)
        geometry, q = q, Box.of(*b)
    points = f"{dims[0]}0" not in df.columns
    out = df
    if strategy not in ("auto", "scan", "prune", "index"):
        raise ValueError(strategy)
    if layout and strategy != "scan":
        hit = overlapping(layout, q)
        if len(hit) <= 1000:
            out = out.where(F.col("pid").isin(hit))
        else:  # a list of very many partitions is a table
            out = out.join(df.sparkSession.createDataFrame([(i,) for i in hit], "__hit int"), F.col("pid") == F.col("__hit"), "left_semi")
    out = out.where(box_predicate(q, dims, points))
    if layout:
        out = unreplicated(out, layout, q)
    if geometry:
        own = F.col("geom") if "geom" in df.columns else st("ST_Point", "x", "y") if points else st("ST_MakeBox", "x0", "y0", "x1", "y1")
        out = out.where(st("ST_Intersects", own, F.lit(geometry)))
    return out


def range_dataset(spark: SparkSession, path: str, q: Box, dims: tuple[str, ...] = ("x", "y"), strategy: str = "prune") -> DataFrame:
    """A range query on a saved dataset: files of other partitions are not opened; within the rest,
    sorted row groups are skipped by the pushed comparisons."""
    df, layout = open_dataset(spark, path)
    if layout is None or strategy == "scan":
        out = df.where(box_predicate(q, dims, f"{dims[0]}0" not in df.columns))
        return unreplicated(out, layout, q) if layout else out
    pids = overlapping(layout, q)
    out = open_parts(spark, path, pids).where(box_predicate(q, dims, f"{dims[0]}0" not in df.columns))
    return unreplicated(out, layout, q)


def keep(df: DataFrame, layout: Layout | None = None) -> DataFrame:
    """The rows in executors' memory as columns, sorted by box: Spark skips cached batches whose
    minima and maxima a pushed comparison excludes. The caller unpersists it."""
    first = "x0" if "x0" in df.columns else "x"
    keys = (["pid"] if layout else []) + [first, first.replace("x", "y")]
    return df.sortWithinPartitions(*keys).persist()


def range_query_many(df: DataFrame, boxes: DataFrame, grid: tuple[int, int], box: Box) -> DataFrame:
    """(qid, record) for many boxes (qid, x0, y0, x1, y1) at once: both meet by cell."""
    b, (nx, ny), (wx, wy) = box_columns(df), grid, box.sides

    def cells(prefix: str, x0, y0, x1, y1):
        return [F.sequence(cell(a, lo, w / n, n), cell(c, lo, w / n, n)).alias(f"{prefix}{k}") for k, (a, c, lo, w, n) in enumerate(((x0, x1, box.lo[0], wx, nx), (y0, y1, box.lo[1], wy, ny)))]

    q = boxes.select(F.col("qid"), *[F.col(c).alias(f"q_{c}") for c in ("x0", "y0", "x1", "y1")])
    q = q.select("*", *cells("__q", *[F.col(f"q_{c}") for c in ("x0", "y0", "x1", "y1")])).withColumn("__qx", F.explode("__q0")).withColumn("__qy", F.explode("__q1")).drop("__q0", "__q1")
    r = b.select("*", *cells("__r", *[F.col(c) for c in ("x0", "y0", "x1", "y1")])).withColumn("__rx", F.explode("__r0")).withColumn("__ry", F.explode("__r1")).drop("__r0", "__r1")
    meet = (F.col("x0") <= F.col("q_x1")) & (F.col("x1") >= F.col("q_x0")) & (F.col("y0") <= F.col("q_y1")) & (F.col("y1") >= F.col("q_y0"))
    px, py = F.greatest("x0", "q_x0"), F.greatest("y0", "q_y0")
    once = (cell(px, box.lo[0], wx / nx, nx) == F.col("__rx")) & (cell(py, box.lo[1], wy / ny, ny) == F.col("__ry"))
    out = r.join(q, (F.col("__rx") == F.col("__qx")) & (F.col("__ry") == F.col("__qy")) & meet & once)
    return out.select("qid", *df.columns)
