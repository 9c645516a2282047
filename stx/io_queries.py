"""Queries that go through files: scans of every format, converters, layouts, streams, the selector."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from stx.fixtures import table, view
from stx.functions.sql import st
from stx.operators import dataset, join, localindex, selector
from stx.operators import partition as P
from stx.operators import range as ranges
from stx.queries import WORLD, lines, query
from stx.session import scratch
from stx.sources import formats, geojson, shapefile
from stx.streaming import stream
from stx.types import Box


@query("scan_points_count", "SELECT count(*)::BIGINT AS n, min(x) AS x_min, max(x) AS x_max, min(y) AS y_min, max(y) AS y_max FROM pts_l", "pts_l")
def scan_points_count(spark, sf):
    folder = scratch(spark, "csv")
    formats.write_csv_points(view(spark, sf, "pts_l").select("l_orderkey", "x", "y"), folder, compression="bzip2")
    back = formats.read_csv_points(spark, folder, "x", "y", schema="l_orderkey long, x double, y double")
    return back.agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("x_min"), F.max("x").alias("x_max"), F.min("y").alias("y_min"), F.max("y").alias("y_max"))


@query("scan_wkt_summary", "SELECT 'ST_Polygon' AS kind, count(*)::BIGINT AS n, count(*)::BIGINT * 4 AS points FROM box_l UNION ALL SELECT 'ST_LineString', count(*)::BIGINT, count(*)::BIGINT * 2 FROM line_o", "box_l line_o")
def scan_wkt_summary(spark, sf):
    a = view(spark, sf, "box_l").select(st("ST_MakeBox", "x0", "y0", "x1", "y1").alias("geom"))
    folder = scratch(spark, "wkt")
    formats.write_wkt(a.union(lines(spark, sf).select("geom")), folder)
    back = formats.read_wkt(spark, folder, "geom", schema="geom string")
    return back.groupBy(st("ST_GeometryType", "geom").alias("kind")).agg(F.count(F.lit(1)).alias("n"), F.sum("npts").cast("long").alias("points"))


SUMMARY = "count(*)::BIGINT AS n, sum(fid)::BIGINT AS fids, round(min({x0}), 6) AS x0, round(min({y0}), 6) AS y0, round(max({x1}), 6) AS x1, round(max({y1}), 6) AS y1"
BOXED = {"x0": "x0", "y0": "y0", "x1": "x1", "y1": "y1"}


def summary(df, fid):
    return df.agg(F.count(F.lit(1)).alias("n"), F.sum(fid.cast("long")).alias("fids"), *[F.round(f(c), 6).alias(c) for c, f in (("x0", F.min), ("y0", F.min), ("x1", F.max), ("y1", F.max))])


def pages_and_back(spark, sf):
    """Polygons with whole web pages among their properties, all pages in turn, written and cut at arbitrary bytes."""
    pages = table(spark, sf, "pages").select(F.col("page_id").alias("k"), "html")
    b = view(spark, sf, "box_p").withColumn("k", F.col("fid") % pages.count())
    df = b.join(pages, "k", "left").select("fid", st("ST_MakeBox", "x0", "y0", "x1", "y1").alias("geom"), "html")
    folder = scratch(spark, "geojson")
    geojson.write_geojson(df.repartition(2), folder)
    return geojson.read_geojson(spark, folder, split_bytes=300_000, mode="exact")


@query("geojson_roundtrip_count", f"SELECT {SUMMARY.format(**BOXED)} FROM box_p", "box_p")
def geojson_roundtrip_count(spark, sf):
    return summary(pages_and_back(spark, sf), F.col("properties")["fid"])


@query("geojson_roundtrip_pages", "SELECT p_partkey::BIGINT AS fid, length(html)::BIGINT AS n_chars, md5(html) AS digest FROM part LEFT JOIN pages ON page_id = p_partkey % (SELECT count(*) FROM pages)")
def geojson_roundtrip_pages(spark, sf):
    """The pages themselves after the round trip."""
    html = F.col("properties")["html"]
    return pages_and_back(spark, sf).select(F.col("properties")["fid"].cast("long").alias("fid"), F.char_length(html).cast("long").alias("n_chars"), F.md5(html).alias("digest"))


LINES = {"x0": "least(ax, bx)", "y0": "least(ay, b_y)", "x1": "greatest(ax, bx)", "y1": "greatest(ay, b_y)"}


@query("shapefile_roundtrip_summary", f"SELECT {SUMMARY.format(**LINES)} FROM line_o", "line_o")
def shapefile_roundtrip_summary(spark, sf):
    """Roads in one zipped Shapefile for each nation of the customers, read back in one call."""
    folder = scratch(spark, "shp")
    nations = table(spark, sf, "customer").select(F.col("c_custkey").alias("k"), F.col("c_nationkey").cast("int").alias("nation"))
    roads = lines(spark, sf).select("fid", "o_custkey", "geom").join(nations, F.col("o_custkey") == F.col("k"), "left").drop("k")
    shapefile.write_shapefile(roads.repartitionById(25, F.pmod(F.coalesce("nation", F.lit(0)), F.lit(25))), folder, zipped=True)
    return summary(shapefile.read_shapefile(spark, folder), F.col("properties")["fid"])


@query("convert_csv_shapefile_count", f"SELECT {SUMMARY.format(x0='x', y0='y', x1='x', y1='y')} FROM pts_o", "pts_o")
def convert_csv_shapefile_count(spark, sf):
    src, dst = scratch(spark, "csv"), scratch(spark, "shp")
    formats.write_csv_points(view(spark, sf, "pts_o").select("fid", "x", "y"), src)
    formats.convert(spark, src, "csv", dst, "shapefile", read={"x": "x", "y": "y", "schema": "fid long, x double, y double"})
    return summary(shapefile.read_shapefile(spark, dst), F.col("properties")["fid"])


@query("sql_area_geojson", "SELECT zid::BIGINT AS zid, round(2e0 * r * r, 6) AS area FROM dia_s", "dia_s")
def sql_area_geojson(spark, sf):
    """Areas by SQL, written as GeoJSON and read again."""
    from stx.fixtures import diamonds

    df = diamonds(spark, sf).select(F.col("fid").alias("zid"), "geom", st("ST_Area", "geom").alias("area"))
    folder = scratch(spark, "geojson")
    geojson.write_geojson(df, folder)
    return geojson.read_geojson(spark, folder, schema="zid long, area double").select("zid", F.round("area", 6).alias("area"))


@query("layout_roundtrip", "SELECT count(*)::BIGINT AS n, round(sum(x), 3) AS sx, round(sum(y), 3) AS sy FROM pts_l", "pts_l")
def layout_roundtrip(spark, sf):
    df = view(spark, sf, "pts_l")
    folder = scratch(spark, "layout")
    dataset.save_dataset(df, P.build_partitioner(df, "rstar", num_parts=12), folder)
    back, layout = dataset.open_dataset(spark, folder)
    n = sum(p.n for p in layout.parts)
    return back.agg(F.lit(n).cast("long").alias("n"), F.round(F.sum("x"), 3).alias("sx"), F.round(F.sum("y"), 3).alias("sy"))


RANGE = "SELECT l_orderkey, l_linenumber, l_partkey FROM pts_l WHERE x BETWEEN 10 AND 30 AND y BETWEEN 20 AND 40"
BOX_Q = Box.of(10, 20, 30, 40)


def saved(spark, df, kind, parts=12, **options):
    folder = scratch(spark, "layout")
    dataset.save_dataset(df, P.build_partitioner(df, kind, num_parts=parts, **options), folder)
    return folder


@query("range_dataset", RANGE, "pts_l")
def range_dataset(spark, sf):
    """A range query on saved files: those of other partitions are not opened."""
    return ranges.range_dataset(spark, saved(spark, view(spark, sf, "pts_l"), "rstar"), BOX_Q).select("l_orderkey", "l_linenumber", "l_partkey")


def range_trees(spark, sf, kind, key):
    folder = saved(spark, view(spark, sf, "pts_l"), kind, key=key)
    localindex.write_trees(spark, folder)
    return localindex.range_by_trees(spark, folder, BOX_Q).select("l_orderkey", "l_linenumber", "l_partkey")


#: A balanced layout, and a hash layout as key-partitioned stores have it, each with a stored R-tree in every partition.
query("range_index", RANGE, "pts_l")(partial(range_trees, kind="rstar", key="fid"))
query("range_index_hash", RANGE, "pts_l")(partial(range_trees, kind="hash", key="l_orderkey"))


@query("range_replicas", "SELECT fid FROM box_p WHERE x0 <= 60 AND x1 >= 5 AND y0 <= 60 AND y1 >= 5", "box_p")
def range_replicas(spark, sf):
    """Boxes copied to every cell that they meet come back once, from files and from trees alike."""
    folder = saved(spark, view(spark, sf, "box_p"), "rstar", 9)
    localindex.write_trees(spark, folder)
    q = Box.of(5, 5, 60, 60)
    a, b = (f(spark, folder, q).select("fid") for f in (ranges.range_dataset, localindex.range_by_trees))
    return a.join(b.withColumnRenamed("fid", "other"), F.col("fid") == F.col("other"), "full").select(F.when(F.col("fid") == F.col("other"), F.col("fid")).alias("fid"))


@query("range_cached", RANGE, "pts_l")
def range_cached(spark, sf):
    """The same on rows that are kept in memory as columns."""
    kept = ranges.keep(view(spark, sf, "pts_l"))
    return ranges.range_query(kept, BOX_Q).select("l_orderkey", "l_linenumber", "l_partkey")


@query("join_files", "SELECT box_p.fid AS l_fid, pts_o.fid AS r_fid FROM box_p JOIN pts_o ON x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1", "box_p pts_o")
def join_files(spark, sf):
    """Two saved datasets of different layouts: only files of partitions that meet are opened."""
    a, b = saved(spark, view(spark, sf, "box_p"), "rstar", 9), saved(spark, view(spark, sf, "pts_o"), "str", 9)
    return join.join_datasets(spark, a, b).select("l_fid", "r_fid")


@query("stream_hist", "SELECT strftime(date_trunc('day', t), '%Y-%m-%d') AS day, least(floor(x / 5e0), 19)::INT AS cx, least(floor(y / 5e0), 19)::INT AS cy, count(*)::BIGINT AS w FROM pts_e WHERE x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100 GROUP BY 1, 2, 3", "pts_e")
def stream_hist(spark, sf):
    points = stream.event_stream(spark, sf)
    out = stream.run_now(stream.stream_histogram(points, (20, 20), WORLD), scratch(spark, "stream"))
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "cx", "cy", "w")


@query("stream_trajectories", "WITH s AS (SELECT user_id, sqrt((x - lag(x) OVER w) * (x - lag(x) OVER w) + (y - lag(y) OVER w) * (y - lag(y) OVER w)) AS d FROM pts_e WINDOW w AS (PARTITION BY user_id ORDER BY t, fid)) SELECT user_id, count(*)::BIGINT AS n, round(coalesce(sum(d), 0), 4) AS length FROM s GROUP BY 1", "pts_e")
def stream_trajectories(spark, sf):
    """Path lengths by user from a stateful operator, with the number of points."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    out = stream.run_now(stream.stream_trajectories(stream.event_stream(spark, sf)), scratch(spark, "stream"), "update")
    return out.groupBy("user_id").agg(F.max("n").alias("n"), F.round(F.max_by("length", "n"), 4).alias("length"))


@query("selector_eval")
def selector_eval(spark, sf):
    """Accuracy and regret of the learned choice, saved and loaded again, beside its baselines, on held-out generated
    sets: other seeds, and a size that training has not seen."""
    train = selector.training_rows(spark, selector.default_sets((1000, 3000), (1,)), "margin", 12)
    test = selector.training_rows(spark, selector.default_sets((2000,), (9,))[::2], "margin", 12)
    folder = scratch(spark, "selector")
    selector.save_selector(selector.train_selector(spark, train, "margin"), folder)
    s = selector.load_selector(folder)
    return spark.createDataFrame([(m, a, r) for m, (a, r) in selector.evaluate(test, s).items()], "model string, accuracy double, regret double")
