"""Feature views over the given tables, with arithmetic that SQL engines evaluate alike."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VIEWS = {
    "pts_l": "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_extendedprice / 1050e0 AS x, l_quantity * 2e0 AS y, l_shipdate AS t FROM lineitem",
    "pts_o": "SELECT o_orderkey AS fid, o_custkey, o_totalprice / 5000e0 AS x, datediff(DAY, TIMESTAMP_NTZ '1995-01-01', o_orderdate) / 25e0 AS y, o_orderdate AS t FROM orders",
    "pts_e": "SELECT event_id AS fid, user_id, event_type, value / 5e0 AS x, (user_id % 100) + 5e-1 AS y, ts AS t FROM events",
    "box_n": "SELECT n_nationkey AS zid, n_name, n_regionkey, (n_nationkey % 5) * 20e0 AS x0, (n_nationkey DIV 5) * 20e0 AS y0, (n_nationkey % 5) * 20e0 + 20e0 AS x1, (n_nationkey DIV 5) * 20e0 + 20e0 AS y1 FROM nation",
    "box_r": "SELECT r_regionkey AS zid, r_name, r_regionkey * 20e0 AS x0, 0e0 AS y0, r_regionkey * 20e0 + 20e0 AS x1, 100e0 AS y1 FROM region",
    "box_p": "SELECT p_partkey AS fid, p_brand, p_type, (p_partkey * 37 % 1000) / 10e0 AS x0, (p_partkey * 61 % 997) / 10e0 AS y0, (p_partkey * 37 % 1000) / 10e0 + p_size / 25e0 AS x1, (p_partkey * 61 % 997) / 10e0 + (p_retailprice - 900e0) / 50e0 AS y1 FROM part",
    "box_l": "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_extendedprice / 1050e0 AS x0, l_quantity * 2e0 AS y0, l_extendedprice / 1050e0 + l_discount * 10e0 AS x1, l_quantity * 2e0 + l_tax * 10e0 AS y1 FROM lineitem",
    "dia_s": "SELECT s_suppkey AS zid, s_nationkey, (s_suppkey * 29 % 100) * 1e0 AS cx, (s_suppkey * 53 % 101) * 1e0 AS cy, 1e0 + (s_suppkey % 8) * 5e-1 AS r FROM supplier",
    "line_o": "SELECT * FROM (SELECT o_orderkey AS fid, o_custkey, o_totalprice / 5000e0 AS ax, datediff(DAY, TIMESTAMP_NTZ '1995-01-01', o_orderdate) / 25e0 AS ay, lead(o_totalprice / 5000e0) OVER w AS bx, lead(datediff(DAY, TIMESTAMP_NTZ '1995-01-01', o_orderdate) / 25e0) OVER w AS b_y FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)) WHERE bx IS NOT NULL",
    "ras_e": "SELECT vec_id AS tile_id, CAST((vec_id % 25) * 8 AS INT) AS col0, CAST((vec_id DIV 25) * 8 AS INT) AS row0, 8 AS width, 8 AS height, 5e-1 AS dx, 5e-1 AS dy, embedding AS pixels FROM embeddings",
    "doc_w": "SELECT doc_id AS fid, lang, (doc_id * 7919 % 10000) / 100e0 AS x, (doc_id * 104729 % 9973) / 100e0 AS y, CAST(octet_length(text) AS BIGINT) AS nbytes FROM documents",
}
TABLE = {"pts_l": "lineitem", "pts_o": "orders", "pts_e": "events", "box_n": "nation", "box_r": "region", "box_p": "part", "box_l": "lineitem", "dia_s": "supplier", "line_o": "orders", "ras_e": "embeddings", "doc_w": "documents"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    sql = VIEWS[name].replace(f"FROM {TABLE[name]}", "FROM {source}")
    return spark.sql(sql, source=table(spark, sf_dir, TABLE[name]))


def diamonds(spark: SparkSession, sf_dir: str, vertices: int = 4, shift: float = 0.0) -> DataFrame:
    """dia_s as polygons with box columns; `vertices` (a multiple of 4) densifies the edges."""
    from stx.functions.sql import polygon_from_rings

    k = vertices // 4
    rows = view(spark, sf_dir, "dia_s").repartition(spark.sparkContext.defaultParallelism)  # one file is one task, and geometries are work
    d = rows.withColumn("cx", F.col("cx") + shift)
    xs, ys = [], []
    for dx0, dy0, dx1, dy1 in ((1, 0, 0, 1), (0, 1, -1, 0), (-1, 0, 0, -1), (0, -1, 1, 0)):
        for i in range(k):
            f = i / k
            xs.append(F.col("cx") + F.col("r") * (dx0 + (dx1 - dx0) * f))
            ys.append(F.col("cy") + F.col("r") * (dy0 + (dy1 - dy0) * f))
    geom = polygon_from_rings(F.array(*xs, xs[0]), F.array(*ys, ys[0]))
    out = d.withColumn("geom", geom).withColumn("fid", F.col("zid").cast("long")).withColumn("npts", F.lit(vertices))
    return out.withColumns({"x0": F.col("cx") - F.col("r"), "y0": F.col("cy") - F.col("r"), "x1": F.col("cx") + F.col("r"), "y1": F.col("cy") + F.col("r")})


def on_diamond(zone: dict, points) -> np.ndarray:
    """Whether points so near a diamond's edge that rounding decides are on it: by the formula that the SQL uses."""
    x, y = (points.column(f"r_{c}").to_numpy() for c in ("x", "y"))
    return np.abs(x - zone["l_cx"]) + np.abs(y - zone["l_cy"]) <= zone["l_r"]
