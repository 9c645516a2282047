"""The queries of the engine by name, and the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stx.fixtures import diamonds, on_diamond, table, view
from stx.functions.sql import cell, st
from stx.operators import explore, join, linehits, synopsis, zonal
from stx.operators import partition as P
from stx.operators import range as R
from stx.sources import generate as gen
from stx.types import Box, box_columns
from stx.viz import tiles

Query = Callable[[SparkSession, str], DataFrame]
WORLD = Box.of(0, 0, 100, 100)
Q: dict[str, Query] = {}
SQL: dict[str, str] = {}

VIEWS = {
    "pts_l": "SELECT *, l_extendedprice / 1050e0 AS x, l_quantity * 2e0 AS y, l_shipdate AS t FROM lineitem",
    "pts_o": "SELECT o_orderkey AS fid, o_custkey, o_totalprice / 5000e0 AS x, datediff('day', TIMESTAMP '1995-01-01', o_orderdate) / 25e0 AS y, o_orderdate AS t FROM orders",
    "pts_e": "SELECT event_id AS fid, user_id, event_type, value / 5e0 AS x, (user_id % 100) + 5e-1 AS y, ts AS t FROM events",
    "box_n": "SELECT n_nationkey AS zid, n_name, n_regionkey, (n_nationkey % 5) * 20e0 AS x0, (n_nationkey // 5) * 20e0 AS y0, (n_nationkey % 5) * 20e0 + 20e0 AS x1, (n_nationkey // 5) * 20e0 + 20e0 AS y1 FROM nation",
    "box_r": "SELECT r_regionkey AS zid, r_name, r_regionkey * 20e0 AS x0, 0e0 AS y0, r_regionkey * 20e0 + 20e0 AS x1, 100e0 AS y1 FROM region",
    "box_p": "SELECT p_partkey AS fid, p_brand, (p_partkey * 37 % 1000) / 10e0 AS x0, (p_partkey * 61 % 997) / 10e0 AS y0, (p_partkey * 37 % 1000) / 10e0 + p_size / 25e0 AS x1, (p_partkey * 61 % 997) / 10e0 + (p_retailprice - 900e0) / 50e0 AS y1 FROM part",
    "box_l": "SELECT *, l_extendedprice / 1050e0 AS x0, l_quantity * 2e0 AS y0, l_extendedprice / 1050e0 + l_discount * 10e0 AS x1, l_quantity * 2e0 + l_tax * 10e0 AS y1 FROM lineitem",
    "dia_s": "SELECT s_suppkey AS zid, s_nationkey, (s_suppkey * 29 % 100) * 1e0 AS cx, (s_suppkey * 53 % 101) * 1e0 AS cy, 1e0 + (s_suppkey % 8) * 5e-1 AS r FROM supplier",
    "line_o": "SELECT * FROM (SELECT o_orderkey AS fid, o_custkey, o_totalprice / 5000e0 AS ax, datediff('day', TIMESTAMP '1995-01-01', o_orderdate) / 25e0 AS ay, lead(o_totalprice / 5000e0) OVER w AS bx, lead(datediff('day', TIMESTAMP '1995-01-01', o_orderdate) / 25e0) OVER w AS b_y FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)) WHERE bx IS NOT NULL",
    "pix_e": "SELECT vec_id AS tile_id, i - 1 AS k, ((vec_id % 25) * 8 + (i - 1) % 8 + 5e-1) * 5e-1 AS px, ((vec_id // 25) * 8 + (i - 1) // 8 + 5e-1) * 5e-1 AS py, CAST(embedding[i] AS DOUBLE) AS v FROM embeddings, range(1, 65) r(i)",
    "doc_w": "SELECT doc_id AS fid, lang, (doc_id * 7919 % 10000) / 100e0 AS x, (doc_id * 104729 % 9973) / 100e0 AS y, octet_length(encode(text))::BIGINT AS nbytes FROM documents",
}


def query(name: str, sql: str | None = None, views: str = ""):
    """Registers a query and, with the views it reads, its SQL."""

    def keep(f: Query) -> Query:
        Q[name] = f
        if sql:
            with_ = ", ".join(f"{v} AS ({VIEWS[v]})" for v in views.split())
            SQL[name] = f"WITH {with_} {sql}" if with_ and not sql.startswith("WITH") else f"WITH {with_}, {sql[5:]}" if with_ else sql
        return f

    return keep


def numbered(df: DataFrame) -> DataFrame:
    """Line items with an id: their rows have no short key, so one is made of the whole key."""
    return df.withColumn("fid", F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"))


def zones(spark, sf, name="box_n") -> DataFrame:
    return view(spark, sf, name).withColumn("fid", F.col("zid").cast("long"))


# Joins

PER_ZONE = "SELECT zid::BIGINT AS zid, count(*)::BIGINT AS n FROM box_n JOIN pts_l ON x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1 GROUP BY zid"


@query("points_per_zone", PER_ZONE, "box_n pts_l")
def points_per_zone(spark, sf):
    z = zones(spark, sf)
    pairs = join.join_count(z, numbered(view(spark, sf, "pts_l").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "x", "y")), strategy="grid", grid=(16, 16), box=synopsis.summarize(z).box)
    return pairs.select(F.col("l_fid").alias("zid"), "n")


@query("points_per_zone_orders", "SELECT zid::BIGINT AS zid, count(*)::BIGINT AS n FROM dia_s JOIN pts_o ON abs(x - cx) + abs(y - cy) <= r GROUP BY zid", "dia_s pts_o")
def points_per_zone_orders(spark, sf):
    return join.join_count(diamonds(spark, sf), view(spark, sf, "pts_o"), strategy="grid", grid=(32, 32), edge=on_diamond).select(F.col("l_fid").alias("zid"), "n")


#: The cell of a coordinate in a grid of n cells over the world, at its edges too.
CELLS_SQL = "least(greatest(floor({v} / (1e2 / {n})), 0), {n} - 1)"
SAME = "SELECT box_p.fid AS l_fid, pts_o.fid AS r_fid FROM box_p JOIN pts_o ON x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"


def same(spark, sf, strategy, local="column"):
    a, b = view(spark, sf, "box_p"), view(spark, sf, "pts_o")
    options = {}
    if strategy in ("index", "repartition"):
        left = P.build_partitioner(a, "rstar", num_parts=16)
        placed = P.assign(a, left)
        options["layout_left"] = P.layout_of(placed, left)
        a = placed
        if strategy == "index":
            right = P.build_partitioner(b, "str", num_parts=9)
            b = P.assign(b, right)
            options["layout_right"] = P.layout_of(b, right)
    return join.join_spatial(a, b, strategy=strategy, grid=(32, 32), local=local, ids=strategy in ("index", "repartition"), **options).select("l_fid", "r_fid")


for key, strategy, local in (("nested", "nested", "column"), ("broadcast", "broadcast", "column"), ("grid", "grid", "column"), ("grid_rstar", "grid:rstar", "column"), ("repartition", "repartition", "column"),
                             ("index", "index", "column"), ("quadtree", "quadtree_rtree", "index"), ("sweep", "grid", "sweep"), ("loop", "grid", "loop")):
    query(f"join_same_{key}", SAME, "box_p pts_o")(partial(same, strategy=strategy, local=local))


@query("join_quadsplit", "SELECT zid::BIGINT AS zid, count(*)::BIGINT AS n FROM dia_s JOIN pts_l ON abs(x - cx) + abs(y - cy) <= r GROUP BY zid", "dia_s pts_l")
def join_quadsplit(spark, sf):
    pts = numbered(view(spark, sf, "pts_l")).select("fid", "x", "y")
    return join.join_count(diamonds(spark, sf, 400), pts, strategy="grid", grid=(32, 32), edge=on_diamond).select(F.col("l_fid").alias("zid"), "n")


@query("join_self_boxes", "SELECT a.fid AS l_fid, b.fid AS r_fid FROM box_p a JOIN box_p b ON a.fid < b.fid AND a.x0 <= b.x1 AND b.x0 <= a.x1 AND a.y0 <= b.y1 AND b.y0 <= a.y1", "box_p")
def join_self_boxes(spark, sf):
    return join.join_self(view(spark, sf, "box_p").select("fid", "x0", "y0", "x1", "y1"), strategy="grid", grid=(32, 32)).select("l_fid", "r_fid")


LINES = """, s AS (SELECT l.fid AS lf, b.fid AS bf, ax, ay, bx - ax AS dx, b_y - ay AS dy, x0, y0, x1, y1 FROM line_o l JOIN box_p b
  ON least(ax, bx) <= x1 AND greatest(ax, bx) >= x0 AND least(ay, b_y) <= y1 AND greatest(ay, b_y) >= y0),
c AS (SELECT lf, bf, dx * (y0 - ay) - dy * (x0 - ax) AS c1, dx * (y0 - ay) - dy * (x1 - ax) AS c2, dx * (y1 - ay) - dy * (x0 - ax) AS c3, dx * (y1 - ay) - dy * (x1 - ax) AS c4 FROM s)
SELECT lf % 10 AS digit, count(*)::BIGINT AS n FROM c WHERE least(c1, c2, c3, c4) <= 0 AND greatest(c1, c2, c3, c4) >= 0 GROUP BY 1"""


def lines(spark, sf) -> DataFrame:
    v = view(spark, sf, "line_o")
    geom = st("ST_MakeLine", F.array("ax", "bx"), F.array("ay", "b_y"))
    return v.withColumns({"x0": F.least("ax", "bx"), "y0": F.least("ay", "b_y"), "x1": F.greatest("ax", "bx"), "y1": F.greatest("ay", "b_y"), "npts": F.lit(2)}).withColumn("geom", geom)


@query("join_lines_boxes_count", "WITH" + LINES.lstrip(","), "line_o box_p")
def join_lines_boxes_count(spark, sf):
    """Segments against boxes: after the box test, a box is met iff its corners lie on both sides of the line."""
    a = view(spark, sf, "line_o").select((F.col("fid") % 10).alias("digit"), "ax", "ay", "bx", F.col("b_y").alias("by"))
    return linehits.count_hits(a, view(spark, sf, "box_p"), "digit")


@query("join_semi", "SELECT fid FROM pts_o WHERE EXISTS (SELECT 1 FROM box_p WHERE x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1)", "box_p pts_o")
def join_semi(spark, sf):
    return join.join_semi(view(spark, sf, "pts_o"), view(spark, sf, "box_p"), strategy="grid", grid=(32, 32)).select("fid")


@query("join_anti", "SELECT fid FROM pts_o WHERE NOT EXISTS (SELECT 1 FROM box_p WHERE x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1)", "box_p pts_o")
def join_anti(spark, sf):
    return join.join_anti(view(spark, sf, "pts_o"), view(spark, sf, "box_p"), strategy="grid", grid=(32, 32)).select("fid")


@query("join_left_count", "SELECT box_p.fid AS fid, count(pts_o.fid)::BIGINT AS n FROM box_p LEFT JOIN pts_o ON x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1 GROUP BY box_p.fid", "box_p pts_o")
def join_left_count(spark, sf):
    return join.join_left_count(view(spark, sf, "box_p"), view(spark, sf, "pts_o"), strategy="grid", grid=(32, 32))


@query("within_distance", "SELECT a.fid AS l_fid, b.fid AS r_fid FROM pts_o a JOIN pts_e b ON (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= 2e-1 * 2e-1", "pts_o pts_e")
def within_distance(spark, sf):
    return join.join_spatial(view(spark, sf, "pts_o"), view(spark, sf, "pts_e"), "dwithin", distance=0.2, strategy="grid", grid=(64, 64)).select("l_fid", "r_fid")


@query("knn_3", "SELECT l_fid, r_fid, rank FROM (SELECT a.zid::BIGINT AS l_fid, b.fid AS r_fid, row_number() OVER (PARTITION BY a.zid ORDER BY (cx - x) * (cx - x) + (cy - y) * (cy - y), b.fid)::INT AS rank FROM dia_s a CROSS JOIN pts_o b) WHERE rank <= 3", "dia_s pts_o")
def knn_3(spark, sf):
    a = view(spark, sf, "dia_s").select(F.col("zid").cast("long").alias("fid"), F.col("cx").alias("x"), F.col("cy").alias("y"))
    return join.knn(a, view(spark, sf, "pts_o"), 3, box=WORLD, grid=32).select("l_fid", "r_fid", "rank")


# Range queries

RANGE = "SELECT l_orderkey, l_linenumber, l_partkey FROM pts_l WHERE x BETWEEN 10 AND 30 AND y BETWEEN 20 AND 40"
BOX_Q = Box.of(10, 20, 30, 40)


def range_by(spark, sf, strategy):
    df = view(spark, sf, "pts_l")
    layout = None
    if strategy != "scan":
        p = P.build_partitioner(df, "rstar", num_parts=16)
        df = P.assign(df, p)
        layout = P.layout_of(df, p)
    return R.range_query(df, BOX_Q, layout=layout, strategy=strategy).select("l_orderkey", "l_linenumber", "l_partkey")


for key in ("scan", "prune"):
    query(f"range_{key}", RANGE, "pts_l")(partial(range_by, strategy=key))


@query("range_in_nation", "SELECT l_orderkey, l_linenumber, l_partkey FROM pts_l JOIN box_n ON n_name = 'NATION_7' AND x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1", "pts_l box_n")
def range_in_nation(spark, sf):
    r = view(spark, sf, "box_n").where("n_name = 'NATION_7'").select("x0", "y0", "x1", "y1").first()
    return R.range_query(view(spark, sf, "pts_l"), Box.of(*r)).select("l_orderkey", "l_linenumber", "l_partkey")


@query("range_st_box", "SELECT fid FROM pts_e WHERE x BETWEEN 0 AND 10 AND y BETWEEN 20 AND 40 AND t >= TIMESTAMP '2024-01-08' AND t < TIMESTAMP '2024-01-15'", "pts_e")
def range_st_box(spark, sf):
    df = view(spark, sf, "pts_e").withColumn("ms", F.unix_micros(F.col("t").cast("timestamp")) / 1e6)
    day = 1704067200.0
    return R.range_query(df, Box((0.0, 20.0, day + 7 * 86400), (10.0, 40.0, day + 14 * 86400 - 1e-6)), dims=("x", "y", "ms")).select("fid")


@query("range_geom", "SELECT fid FROM pts_o JOIN dia_s ON zid = 3 AND abs(x - cx) + abs(y - cy) <= r", "pts_o dia_s")
def range_geom(spark, sf):
    g = diamonds(spark, sf).where("zid = 3").select("geom").first()
    return R.range_query(view(spark, sf, "pts_o"), bytes(g.geom)).select("fid")


@query("range_many", "SELECT zid::BIGINT AS qid, fid FROM box_n JOIN pts_o ON x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1", "box_n pts_o")
def range_many(spark, sf):
    boxes = view(spark, sf, "box_n").select(F.col("zid").cast("long").alias("qid"), "x0", "y0", "x1", "y1")
    return R.range_query_many(view(spark, sf, "pts_o"), boxes, (16, 16), WORLD).select("qid", "fid")


# Synopses


@query("summarize", "SELECT count(*)::BIGINT AS n, min(x0) AS x0, min(y0) AS y0, max(x1) AS x1, max(y1) AS y1, round(avg(x1 - x0), 6) AS side_x, round(avg(y1 - y0), 6) AS side_y FROM box_p", "box_p")
def summarize(spark, sf):
    return synopsis.summary_frame(view(spark, sf, "box_p")).select("n", "x0", "y0", "x1", "y1", F.round("side_x", 6).alias("side_x"), F.round("side_y", 6).alias("side_y"))


GRID = "least(greatest(floor(x / 5e0), 0), 19)::INT AS cx, least(greatest(floor(y / 5e0), 0), 19)::INT AS cy"
IN = "x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100"


@query("hist_2d", f"SELECT {GRID}, count(*)::BIGINT AS w FROM pts_l WHERE {IN} GROUP BY 1, 2", "pts_l")
def hist_2d(spark, sf):
    return synopsis.histogram(view(spark, sf, "pts_l"), (20, 20), WORLD)


@query("hist_bytes", f"SELECT {GRID}, sum(nbytes)::BIGINT AS w FROM doc_w WHERE {IN} GROUP BY 1, 2", "doc_w")
def hist_bytes(spark, sf):
    return synopsis.histogram(view(spark, sf, "doc_w"), (20, 20), WORLD, "bytes")


@query("hist_prefix", f", h AS (SELECT {GRID} FROM pts_l WHERE {IN}), g AS (SELECT a::INT AS cx, b::INT AS cy FROM range(20) r(a), range(20) s(b)) SELECT g.cx, g.cy, (SELECT count(*) FROM h WHERE h.cx <= g.cx AND h.cy <= g.cy)::BIGINT AS s FROM g".replace(", h", "WITH h", 1), "pts_l")
def hist_prefix(spark, sf):
    return synopsis.histogram_prefix(synopsis.histogram(view(spark, sf, "pts_l"), (20, 20), WORLD), (20, 20))


EULER = [(1, 0, 0, 3, 3), (2, 4, 8, 11, 9), (3, 0, 0, 19, 19), (4, 7, 7, 7, 7), (5, 12, 0, 18, 5)]


@query("euler_counts", "WITH q AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, {a * 5}e0, {b * 5}e0, {(c + 1) * 5}e0, {(d + 1) * 5}e0)" for i, a, b, c, d in EULER) + ") v(qid, qx0, qy0, qx1, qy1)) SELECT qid::INT AS qid, count(*)::BIGINT AS n FROM q JOIN box_l ON (x0 < qx1 OR qx1 = 100e0) AND x1 >= qx0 AND (y0 < qy1 OR qy1 = 100e0) AND y1 >= qy0 AND x0 <= 100 AND y0 <= 100 GROUP BY qid", "box_l")
def euler_counts(spark, sf):
    h = synopsis.euler_histogram(view(spark, sf, "box_l"), (20, 20), WORLD)
    return synopsis.euler_count(h, spark.createDataFrame(EULER, "qid int, a int, b int, c int, d int"))


@query("sample_n", f"SELECT fid FROM pts_o ORDER BY {synopsis.mixer_sql('fid', 7)}, fid LIMIT 100", "pts_o")
def sample_n(spark, sf):
    return synopsis.sample_n(view(spark, sf, "pts_o"), 100, 7).select("fid")


@query("bloom_probe", "SELECT count(*) FILTER (c_custkey % 3 = 0)::BIGINT AS n_keys, 0::BIGINT AS n_lost, count(*) FILTER (c_custkey % 3 <> 0)::BIGINT AS n_absent, true AS few_false FROM customer")
def bloom_probe(spark, sf):
    """Every third customer is put in: of those none is lost, and of the others at most 2 % pass (1 % is asked)."""
    every = table(spark, sf, "customer").select(F.col("c_custkey").alias("k"))
    keys, absent = every.where("k % 3 = 0"), every.where("k % 3 <> 0")
    bloom = synopsis.bloom_build(keys, "k", n=max(1, keys.count()), fpp=0.01)
    kept = synopsis.bloom_probe(keys, "k", bloom).agg(F.count(F.lit(1)).alias("kept"))
    passed = synopsis.bloom_probe(absent, "k", bloom).agg(F.count(F.lit(1)).alias("passed"))
    counts = keys.agg(F.count(F.lit(1)).alias("n_keys")).crossJoin(absent.agg(F.count(F.lit(1)).alias("n_absent"))).crossJoin(kept).crossJoin(passed)
    return counts.select("n_keys", (F.col("n_keys") - F.col("kept")).alias("n_lost"), "n_absent", (F.col("passed") <= 0.02 * F.col("n_absent") + 3).alias("few_false"))


EST = [(1, 10.0, 20.0, 30.0, 40.0), (2, 3.0, 7.0, 51.0, 22.0), (3, 0.0, 0.0, 100.0, 100.0), (4, 77.5, 12.5, 90.0, 80.0)]


@query("est_range", f"WITH h AS (SELECT {GRID}, count(*) AS w FROM pts_l WHERE {IN} GROUP BY 1, 2), q AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, {a}e0, {b}e0, {c}e0, {d}e0)" for i, a, b, c, d in EST) + ") v(qid, x0, y0, x1, y1)) SELECT qid::INT AS qid, round(sum(w * (greatest(0e0, least(x1, cx * 5e0 + 5e0) - greatest(x0, cx * 5e0)) / 5e0) * (greatest(0e0, least(y1, cy * 5e0 + 5e0) - greatest(y0, cy * 5e0)) / 5e0)), 4) AS est FROM q CROSS JOIN h GROUP BY qid", "pts_l")
def est_range(spark, sf):
    h = synopsis.histogram(view(spark, sf, "pts_l"), (20, 20), WORLD)
    q = spark.createDataFrame(EST, "qid int, x0 double, y0 double, x1 double, y1 double")
    return synopsis.estimate_range(h, q, (20, 20), WORLD).select("qid", F.round("est", 4).alias("est"))


@query("est_join", f"WITH a AS (SELECT {GRID}, count(*) AS w FROM pts_o WHERE {IN} GROUP BY 1, 2), b AS (SELECT {GRID}, count(*) AS w FROM pts_e WHERE {IN} GROUP BY 1, 2) SELECT round(sum(a.w * b.w * (4e-1 / 5e0) * (4e-1 / 5e0)), 4) AS est FROM a JOIN b USING (cx, cy)", "pts_o pts_e")
def est_join(spark, sf):
    a, b = (synopsis.histogram(view(spark, sf, v), (20, 20), WORLD) for v in ("pts_o", "pts_e"))
    return spark.createDataFrame([(round(synopsis.estimate_join(a, b, (0.2, 0.2), (0.2, 0.2), (5.0, 5.0)), 4),)], "est double")


def lloyd(steps: int) -> str:
    """Steps of weighted k-means over the cells, from START."""
    out = ["c0(i, x, y) AS (VALUES " + ", ".join(f"({i}, {x}e0, {y}e0)" for i, (x, y) in enumerate(START)) + ")"]
    near = "arg_min(i, ((g.cx + 5e-1 - x) * (g.cx + 5e-1 - x) + (g.cy + 5e-1 - y) * (g.cy + 5e-1 - y), i))"
    for k in range(steps):
        out.append(f"o{k} AS (SELECT g.cx, g.cy, g.w, {near} AS i FROM g, c{k} GROUP BY ALL)")
        out.append(f"c{k + 1} AS (SELECT c{k}.i, coalesce(sum((cx + 5e-1) * w) / sum(w), any_value(c{k}.x)) AS x, coalesce(sum((cy + 5e-1) * w) / sum(w), any_value(c{k}.y)) AS y FROM c{k} LEFT JOIN o{k} USING (i) GROUP BY c{k}.i)")
    out.append(f"o{steps} AS (SELECT g.cx, g.cy, g.w, {near} AS i FROM g, c{steps} GROUP BY ALL)")
    return ", ".join(out) + f" SELECT c.i::INT AS i, round(c.x, 6) AS x, round(c.y, 6) AS y, sum(w)::BIGINT AS w FROM c{steps} c JOIN o{steps} USING (i) GROUP BY ALL"


START = [(3.0, 3.0), (16.0, 4.0), (10.0, 10.0), (4.0, 16.0), (17.0, 17.0)]


@query("cluster_centres", f"WITH g AS (SELECT {GRID}, count(*) AS w FROM pts_l WHERE {IN} GROUP BY 1, 2), {lloyd(4)}", "pts_l")
def cluster_centres(spark, sf):
    """Clusters of a histogram after four steps from given centres."""
    c = synopsis.cluster(synopsis.histogram(view(spark, sf, "pts_l"), (20, 20), WORLD), 5, iters=4, start=START)
    return spark.createDataFrame([(i, round(x, 6), round(y, 6), int(w)) for i, (x, y, w) in enumerate(c) if w], "i int, x double, y double, w long")


@query("heavy_hitters", "SELECT event_type, count(*)::BIGINT AS n FROM events GROUP BY 1 HAVING count(*) >= (SELECT count(*) FROM events) * 1e-1")
def heavy_hitters(spark, sf):
    return synopsis.heavy_hitters(table(spark, sf, "events"), "event_type", 0.1)


@query("catalog_find", "SELECT 'orders' AS name, count(*)::BIGINT AS n FROM pts_o", "pts_o")
def catalog_find(spark, sf):
    c = synopsis.Catalog(spark)
    for name, v in (("orders", "pts_o"), ("events", "pts_e"), ("nations", "box_n")):
        c.register(view(spark, sf, v), name, ["sales"] if name == "orders" else ["other"])
    return c.find("sales", Box.of(0, 0, 50, 50)).select("name", "n")


# Generators


def cast6(*cols):
    return [F.round(c, 6).alias(c) for c in cols]


SEED = 42
I = "range AS fid"  # noqa: E741
mx = synopsis.mixer_sql


def total(first: int) -> str:
    return "(" + " + ".join(mx("range", SEED, first + k) for k in range(12)) + " - 6e0)"


def clip1(e: str) -> str:
    return f"least(greatest({e}, 0e0), 1e0)"


def bits_sql(first: int) -> str:
    return " + ".join(f"CASE WHEN {mx('range', SEED, first + k)} < 2e-1 THEN {0.5 ** (k + 1)!r}e0 ELSE 0e0 END" for k in range(10))


def sier_sql(axis: int) -> str:
    out = []
    for k in range(12):
        u, w = mx("range", SEED, k), 0.5 ** (k + 1)
        out.append(f"CASE WHEN {u} < 1e0 / 3e0 THEN 0e0 WHEN {u} < 2e0 / 3e0 THEN {w if axis == 0 else 0!r}e0 ELSE {w * 0.5 if axis == 0 else w!r}e0 END".replace("0e0e0", "0e0"))
    return " + ".join(out)


GENERATED = {
    "uniform": (mx("range", SEED, 0), mx("range", SEED, 1)),
    "diagonal": tuple(f"CASE WHEN {mx('range', SEED, 1)} < 5e-1 THEN {mx('range', SEED, 0)} ELSE {clip1(f'{mx('range', SEED, 0)} {s} {total(2)} * 2e-2')} END" for s in "+-"),
    "gaussian": tuple(clip1(f"{total(f)} * 1e-1 + 5e-1") for f in (0, 12)),
    "bit": (bits_sql(0), bits_sql(10)),
    "sierpinski": (sier_sql(0), sier_sql(1)),
}
for dist, (gx, gy) in GENERATED.items():

    def generated(spark, sf, dist=dist):
        ids = table(spark, sf, "orders").select(F.col("o_orderkey").alias("id"))
        return gen.generate(spark, dist, ids, seed=SEED).select("fid", *cast6("x", "y"))

    query(f"gen_{dist}", f"SELECT range AS fid, round({gx}, 6) AS x, round({gy}, 6) AS y FROM (SELECT o_orderkey AS range FROM orders)")(generated)


@query("gen_parcel_stats", "SELECT count(*)::BIGINT AS n, 1e0 AS area, 0::BIGINT AS overlaps FROM customer")
def gen_parcel_stats(spark, sf):
    """A parcel for each customer: together they fill the box, and none overlaps another."""
    d = gen.generate(spark, "parcel", table(spark, sf, "customer").select(F.col("c_custkey").alias("id")), seed=3, dither=0.0)
    over = join.join_self(d, strategy="grid", grid=(16, 16)).where((F.col("l_x0") < F.col("r_x1")) & (F.col("r_x0") < F.col("l_x1")) & (F.col("l_y0") < F.col("r_y1")) & (F.col("r_y0") < F.col("l_y1")))
    return d.agg(F.count(F.lit(1)).alias("n"), F.round(F.sum((F.col("x1") - F.col("x0")) * (F.col("y1") - F.col("y0"))), 6).alias("area")).crossJoin(over.agg(F.count(F.lit(1)).alias("overlaps")))


@query("gen_uniform_join", f"WITH g AS (SELECT {mx('range', SEED, 0)} * 100e0 + 0e0 AS x, {mx('range', SEED, 1)} * 100e0 + 0e0 AS y FROM range(10000)) SELECT zid::BIGINT AS zid, count(*)::BIGINT AS n FROM box_n JOIN g ON x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1 GROUP BY zid", "box_n")
def gen_uniform_join(spark, sf):
    z = zones(spark, sf)
    g = gen.generate(spark, "uniform", 10_000, box=synopsis.summarize(z).box, seed=SEED)
    return join.join_count(z, g, strategy="grid", grid=(16, 16)).select(F.col("l_fid").alias("zid"), "n")


# Partitioners


def cover(spark, sf, kind):
    df = view(spark, sf, "pts_o")
    p = P.build_partitioner(df, kind, num_parts=12)
    return P.assign(df, p).agg(F.count(F.lit(1)).alias("n_assigned"), F.countDistinct("fid").alias("n_distinct"), F.sum(F.when(F.col("pid").between(0, p.parts - 1), 0).otherwise(1)).alias("n_outside"))


def utilisation(spark, sf, kind):
    df = view(spark, sf, "doc_w")
    size = synopsis.summarize(df).nbytes
    m = 10
    p = P.build_partitioner(df, kind, num_parts=m, weights="bytes" if kind == "rstar" else "count")
    q = P.partition_quality(P.layout_of(P.assign(df, p), p), int(size / (m * 0.975)))
    return spark.createDataFrame([(kind, int(q["parts"]), round(q["utilisation"], 6), round(q["balance"], 6), round(q["margin"], 6))], "kind string, m int, mean_util double, balance double, margin double")


for kind in P.KINDS:
    query(f"partition_cover_{kind}", "SELECT count(*)::BIGINT AS n_assigned, count(*)::BIGINT AS n_distinct, 0::BIGINT AS n_outside FROM orders")(partial(cover, kind=kind))
UTIL_GRID = "WITH t AS (SELECT min(x) AS x0, min(y) AS y0, max(x) AS x1, max(y) AS y1, floor(sum(nbytes) / (10 * 975e-3))::BIGINT AS block FROM doc_w), c AS (SELECT least(greatest(floor((x - x0) / ((x1 - x0) / 4)), 0), 3) * 4 + least(greatest(floor((y - y0) / ((y1 - y0) / 4)), 0), 3) AS pid, x, y, nbytes, block FROM doc_w, t), p AS (SELECT pid, sum(nbytes)::DOUBLE AS b, max(x) - min(x) + max(y) - min(y) AS side, any_value(block) AS block FROM c GROUP BY pid) SELECT 'grid' AS kind, count(*)::INT AS m, round(avg(b / (ceil(b / block) * block)), 6) AS mean_util, round(min(b) / max(b), 6) AS balance, round(sum(side), 6) AS margin FROM p"
for kind in ("grid", "str", "kdtree", "quadtree", "rtree", "rstar", "hash"):
    query(f"block_util_{kind}", UTIL_GRID if kind == "grid" else None, "doc_w" if kind == "grid" else "")(partial(utilisation, kind=kind))


# Zonal statistics

ZONAL = "SELECT zid::BIGINT AS zid, round(min(v), 6) AS min, round(max(v), 6) AS max, round(sum(v), 4) AS sum, count(*)::BIGINT AS cnt FROM box_n JOIN pix_e ON px >= x0 AND px < x1 AND py >= y0 AND py < y1 GROUP BY zid"


def zonal_by(spark, sf, strategy, z):
    out = zonal.zonal_stats(z(spark, sf), view(spark, sf, "ras_e"), strategy, strategy="grid", grid=(16, 16))
    return out


def zonal_boxes(spark, sf, strategy):
    z = zonal.box_zones(view(spark, sf, "box_n"), "zid")
    return stats(zonal.zonal_stats(z, view(spark, sf, "ras_e"), strategy, grid=(16, 16)))


def stats(df):
    return df.select("zid", F.round("min", 6).alias("min"), F.round("max", 6).alias("max"), F.round("sum", 4).alias("sum"), "cnt")


for key in ("scanline", "pixels", "mask"):
    query(f"zonal_{key}", ZONAL, "box_n pix_e")(partial(zonal_boxes, strategy=key))


@query("zonal_diamonds", "SELECT zid::BIGINT AS zid, round(min(v), 6) AS min, round(max(v), 6) AS max, round(sum(v), 4) AS sum, count(*)::BIGINT AS cnt FROM dia_s JOIN pix_e ON abs(px - (cx + 125e-3)) + abs(py - cy) < r GROUP BY zid", "dia_s pix_e")
def zonal_diamonds(spark, sf):
    return stats(zonal.zonal_stats(diamonds(spark, sf, shift=0.125), view(spark, sf, "ras_e"), grid=(16, 16)))


# Maps


@query("pixel_counts", "SELECT least(floor(x / (100e0 / 200)), 199)::INT AS px, least(floor(y / (100e0 / 200)), 199)::INT AS py, count(*)::BIGINT AS n FROM pts_l WHERE x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100 GROUP BY 1, 2", "pts_l")
def pixel_counts(spark, sf):
    return tiles.pixel_counts(view(spark, sf, "pts_l"), 200, 200, WORLD)


TILES = "WITH u AS (SELECT least(floor((x - 0e0) / 100e0 / (1e0 / 256)), 255)::BIGINT AS gx, least(floor((y - 0e0) / 100e0 / (1e0 / 256)), 255)::BIGINT AS gy FROM pts_l WHERE x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100), c AS (SELECT z::INT AS z, (gx >> (8 - z)::INT)::INT AS x, (gy >> (8 - z)::INT)::INT AS y, count(*)::BIGINT AS n FROM u, range(9) r(z) GROUP BY 1, 2, 3)"


@query("tile_full_counts", f"{TILES} SELECT z, x, y, n FROM c", "pts_l")
def tile_full_counts(spark, sf):
    return tiles.tile_counts(view(spark, sf, "pts_l"), 8, WORLD)


@query("tile_classes", f"{TILES} SELECT c.z, CASE WHEN c.n >= 100 THEN 'image' WHEN c.z = 0 OR p.n >= 100 THEN 'data' ELSE 'shallow' END AS class, count(*)::BIGINT AS n_tiles FROM c LEFT JOIN c p ON p.z = c.z - 1 AND p.x = c.x >> 1 AND p.y = c.y >> 1 GROUP BY 1, 2", "pts_l")
def tile_classes(spark, sf):
    return tiles.tile_classes(tiles.tile_counts(view(spark, sf, "pts_l"), 8, WORLD), 100).groupBy("z", "class").agg(F.count(F.lit(1)).alias("n_tiles"))


MERCATOR = "WITH m AS (SELECT x * 3e0 - 150e0 AS lon, y * 15e-1 - 75e0 AS lat FROM pts_o), u AS (SELECT least(floor((lon + 180e0) / 360e0 / (1e0 / 512)), 511)::BIGINT AS gx, least(floor(round((1e0 - ln(tan(radians(lat) / 2 + pi() / 4)) / pi()) / 2, 12) / (1e0 / 512)), 511)::BIGINT AS gy FROM m WHERE abs(lat) <= 85.05112877980659e0 AND abs(lon) <= 180)"


@query("mercator_tiles", f"{MERCATOR} SELECT z::INT AS z, (gx >> (9 - z)::INT)::INT AS x, (gy >> (9 - z)::INT)::INT AS y, count(*)::BIGINT AS n FROM u, range(10) r(z) GROUP BY 1, 2, 3", "pts_o")
def mercator_tiles(spark, sf):
    """Ten levels of web-Mercator tiles with their numbers of points, edges included."""
    df = view(spark, sf, "pts_o").select((F.col("x") * 3.0 - 150.0).alias("x"), (F.col("y") * 1.5 - 75.0).alias("y"))
    return tiles.tile_counts(df, 9, WORLD, mercator=True)


# SQL and exploration


@query("sql_area", "SELECT zid::BIGINT AS zid, round(2e0 * r * r, 6) AS area FROM dia_s", "dia_s")
def sql_area(spark, sf):
    return diamonds(spark, sf).select(F.col("fid").alias("zid"), F.round(st("ST_Area", "geom"), 6).alias("area"))


explore.register(query)
