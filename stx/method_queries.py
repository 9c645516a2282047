"""Queries of methods, variants and measures that the headline queries leave out, with their SQL."""

from __future__ import annotations

from functools import partial

import pyarrow as pa
from pyspark.sql import functions as F

from stx.fixtures import diamonds, on_diamond, table, view
from stx.functions.sql import st
from stx.io_queries import saved
from stx.operators import join, synopsis, zonal
from stx.operators import partition as P
from stx.operators import range as ranges
from stx.queries import CELLS_SQL, SAME, WORLD, lines, query, stats, zones
from stx.session import scratch
from stx.sources import formats, geojson
from stx.sources import generate as gen
from stx.streaming import stream
from stx.types import Box, box_columns
from stx.viz import tiles

# The chooser, and every rule it has


def chosen(spark, sf, rule):
    """A join that the chooser plans: layouts and bounds are set so that its rule applies."""
    a, b, options = view(spark, sf, "box_p"), view(spark, sf, "pts_o"), {}
    if rule in ("index", "repartition"):
        left = P.build_partitioner(a, "rstar", num_parts=9)
        a = P.assign(a, left)
        options["layout_left"] = P.layout_of(a, left)
    if rule == "index":
        right = P.build_partitioner(b, "kdtree", num_parts=7)
        b = P.assign(b, right)
        options["layout_right"] = P.layout_of(b, right)
    if rule != "broadcast":
        options["broadcast_bytes"] = -1
    if rule == "skew":
        options["skew_bytes"] = 0
    return join.join_spatial(a, b, **options).select("l_fid", "r_fid")


for rule in ("broadcast", "index", "repartition", "grid", "skew"):
    query(f"join_auto_{rule}", SAME, "box_p pts_o")(partial(chosen, rule=rule))


@query("join_prefiltered", SAME, "box_p pts_o")
def join_prefiltered(spark, sf):
    """Left records whose cells a Bloom filter of the right side's cells excludes never meet the join."""
    return join.join_spatial(view(spark, sf, "box_p"), view(spark, sf, "pts_o"), strategy="grid", grid=(64, 64), prefilter=True).select("l_fid", "r_fid")


@query("join_distinct", SAME, "box_p pts_o")
def join_distinct(spark, sf):
    """Duplicates removed by a distinct, the other way to have each pair once."""
    return join.join_spatial(view(spark, sf, "box_p"), view(spark, sf, "pts_o"), strategy="grid", grid=(16, 16), dedup="distinct", ids=True).select("l_fid", "r_fid")


DIAMONDS = "SELECT zid::BIGINT AS zid, count(*)::BIGINT AS n FROM dia_s JOIN pts_o ON abs(x - cx) + abs(y - cy) <= r GROUP BY zid"


def split_join(spark, sf, strategy):
    """Quartered geometries in a join over layouts: pieces keep the partition of their record."""
    a, b, options = diamonds(spark, sf, 400), view(spark, sf, "pts_o"), {}
    left = P.build_partitioner(a, "rstar", num_parts=6)
    a = P.assign(a, left)
    options["layout_left"] = P.layout_of(a, left)
    if strategy == "index":
        right = P.build_partitioner(b, "str", num_parts=9)
        b = P.assign(b, right)
        options["layout_right"] = P.layout_of(b, right)
    return join.join_count(a, b, strategy=strategy, refine="quadsplit", edge=on_diamond, **options).select(F.col("l_fid").alias("zid"), "n")


for key in ("index", "repartition"):
    query(f"join_quadsplit_{key}", DIAMONDS, "dia_s pts_o")(partial(split_join, strategy=key))


@query("join_hot_cells", SAME, "box_p pts_o")
def join_hot_cells(spark, sf):
    """A local sweep in one cell for all: the cell is dealt into blocks, and no task holds it whole."""
    before, join.CELL_ROWS = join.CELL_ROWS, 500
    try:
        return join.join_spatial(view(spark, sf, "box_p"), view(spark, sf, "pts_o"), strategy="grid", grid=(2, 2), local="sweep", ids=True).select("l_fid", "r_fid")
    finally:
        join.CELL_ROWS = before


# Predicates

CORNERS = "cx - r >= x0 AND cx + r <= x1 AND cy - r >= y0 AND cy + r <= y1"
PREDICATES = {
    "contains": (f"SELECT b.zid::BIGINT AS l_fid, d.zid::BIGINT AS r_fid FROM box_n b JOIN dia_s d ON {CORNERS}", False),
    "covers": (f"SELECT b.zid::BIGINT AS l_fid, d.zid::BIGINT AS r_fid FROM box_n b JOIN dia_s d ON {CORNERS}", False),
    "within": (f"SELECT d.zid::BIGINT AS l_fid, b.zid::BIGINT AS r_fid FROM box_n b JOIN dia_s d ON {CORNERS}", True),
    "covered_by": (f"SELECT d.zid::BIGINT AS l_fid, b.zid::BIGINT AS r_fid FROM box_n b JOIN dia_s d ON {CORNERS}", True),
}


def polygons(spark, sf):
    return zones(spark, sf).withColumn("geom", st("ST_MakeBox", "x0", "y0", "x1", "y1")).select("fid", "geom", "x0", "y0", "x1", "y1")


def related(spark, sf, predicate, turned):
    a, b = polygons(spark, sf), diamonds(spark, sf).select("fid", "geom", "x0", "y0", "x1", "y1")
    a, b = (b, a) if turned else (a, b)
    return join.join_spatial(a, b, predicate, strategy="grid", grid=(8, 8)).select("l_fid", "r_fid")


for name, (sql, turned) in PREDICATES.items():
    query(f"predicate_{name}", sql, "box_n dia_s")(partial(related, predicate=name, turned=turned))

TILED = {  # the nations tile the world in a grid of 5 x 5
    "touches": "a.zid <> b.zid AND a.x0 <= b.x1 AND b.x0 <= a.x1 AND a.y0 <= b.y1 AND b.y0 <= a.y1",
    "equals": "a.zid = b.zid",
    "overlaps": "false",
}


def among(spark, sf, predicate):
    a = polygons(spark, sf)
    return join.join_spatial(a, a, predicate, strategy="grid", grid=(4, 4)).select("l_fid", "r_fid")


for name, cond in TILED.items():
    query(f"predicate_{name}", f"SELECT a.zid::BIGINT AS l_fid, b.zid::BIGINT AS r_fid FROM box_n a JOIN box_n b ON {cond}", "box_n")(partial(among, predicate=name))


@query("predicate_overlaps_shifted", "SELECT a.zid::BIGINT AS l_fid, b.zid::BIGINT AS r_fid FROM box_n a JOIN box_n b ON a.x0 < b.x1 + 10e0 AND b.x0 + 10e0 < a.x1 AND a.y0 < b.y1 + 10e0 AND b.y0 + 10e0 < a.y1", "box_n")
def predicate_overlaps_shifted(spark, sf):
    a = polygons(spark, sf)
    b = a.drop("geom").withColumns({c: F.col(c) + 10.0 for c in ("x0", "y0", "x1", "y1")}).withColumn("geom", st("ST_MakeBox", "x0", "y0", "x1", "y1"))
    return join.join_spatial(a, b, "overlaps", strategy="grid", grid=(4, 4)).select("l_fid", "r_fid")


@query("predicate_disjoint", "SELECT d.zid::BIGINT AS fid FROM dia_s d WHERE NOT EXISTS (SELECT 1 FROM pts_o WHERE abs(x - cx) + abs(y - cy) <= r)", "dia_s pts_o")
def predicate_disjoint(spark, sf):
    return join.join_anti(diamonds(spark, sf), view(spark, sf, "pts_o"), strategy="grid", grid=(32, 32), edge=on_diamond).select("fid")


@query("predicate_crosses", "SELECT l.fid AS l_fid, b.zid::BIGINT AS r_fid FROM line_o l JOIN box_r b ON least(ax, bx) < x1 AND greatest(ax, bx) > x0 AND (least(ax, bx) < x0 OR greatest(ax, bx) > x1) AND least(ay, b_y) > 0 AND greatest(ay, b_y) < 100", "line_o box_r")
def predicate_crosses(spark, sf):
    """Segments that leave one of five strips; those that touch the strips' ends are left to other queries, on both sides."""
    a = lines(spark, sf).where("y0 > 0 AND y1 < 100").select("fid", "geom", "x0", "y0", "x1", "y1", "npts")
    b = zones(spark, sf, "box_r").withColumn("geom", st("ST_MakeBox", "x0", "y0", "x1", "y1")).select("fid", "geom", "x0", "y0", "x1", "y1")
    return join.join_spatial(a, b, "crosses", strategy="grid", grid=(8, 8)).select("l_fid", "r_fid")


# Measures of joins and layouts


@query("join_work", "SELECT count(*)::BIGINT AS candidates, count(*)::BIGINT * 5 AS vertices, count(*) FILTER (abs(x - cx) + abs(y - cy) <= r)::BIGINT AS results FROM dia_s JOIN pts_o ON x BETWEEN cx - r AND cx + r AND y BETWEEN cy - r AND cy + r", "dia_s pts_o")
def join_work(spark, sf):
    """Candidates, vertices tested and results of a refined join."""
    return join.join_work(diamonds(spark, sf), view(spark, sf, "pts_o"), strategy="grid", grid=(16, 16), refine="none", edge=on_diamond)


CELL_COPIES = f"(({CELLS_SQL.format(v='x1', n=16)}) - ({CELLS_SQL.format(v='x0', n=16)}) + 1) * (({CELLS_SQL.format(v='y1', n=16)}) - ({CELLS_SQL.format(v='y0', n=16)}) + 1)"


@query("replication", f"SELECT count(*)::BIGINT AS n, sum({CELL_COPIES})::BIGINT AS copies FROM box_p WHERE x0 <= 100 AND y0 <= 100", "box_p")
def replication(spark, sf):
    """How many rows a disjoint grid makes of boxes."""
    cells = P.Partitioner("grid", WORLD, ("x", "y"), True, 256, grid=(16, 16))
    inside = view(spark, sf, "box_p").where("x0 <= 100 AND y0 <= 100")
    return inside.agg(F.count(F.lit(1)).alias("n")).crossJoin(P.assign(inside, cells).agg(F.count(F.lit(1)).alias("copies")))


SHARED = " AND ".join(f"a.{u} <= b.{v}" for u, v in (("x0", "x1"), ("y0", "y1"))) + " AND b.x0 <= a.x1 AND b.y0 <= a.y1"


@query("duplicates_avoided", f"SELECT sum((least(({CELLS_SQL.format(v='a.x1', n=8)}), ({CELLS_SQL.format(v='b.x1', n=8)})) - greatest(({CELLS_SQL.format(v='a.x0', n=8)}), ({CELLS_SQL.format(v='b.x0', n=8)})) + 1) * (least(({CELLS_SQL.format(v='a.y1', n=8)}), ({CELLS_SQL.format(v='b.y1', n=8)})) - greatest(({CELLS_SQL.format(v='a.y0', n=8)}), ({CELLS_SQL.format(v='b.y0', n=8)})) + 1))::BIGINT AS met, count(*)::BIGINT AS kept FROM box_p a JOIN box_p b ON {SHARED}", "box_p")
def duplicates_avoided(spark, sf):
    """Pairs that cells meet with their repeats, and those that the reference point keeps."""
    df = view(spark, sf, "box_p").select("fid", "x0", "y0", "x1", "y1")
    return join.duplicates_avoided(df, df, P.Partitioner("grid", WORLD, ("x", "y"), True, 64, grid=(8, 8)))


@query("pruned_share", "SELECT true AS fewer_parts, true AS fewer_records, count(*)::BIGINT AS n FROM pts_l WHERE x BETWEEN 10 AND 30 AND y BETWEEN 20 AND 40", "pts_l")
def pruned_share(spark, sf):
    """A range query on a layout reads fewer partitions and records than there are, and loses none."""
    df = view(spark, sf, "pts_l")
    p = P.build_partitioner(df, "rstar", num_parts=24)
    placed = P.assign(df, p)
    layout, q = P.layout_of(placed, p), Box.of(10, 20, 30, 40)
    share = ranges.pruning(layout, q)
    n = ranges.range_query(placed, q, layout=layout).agg(F.count(F.lit(1)).alias("n"))
    return n.select(F.lit(bool(share["read_parts"] < 0.6 * share["parts"])).alias("fewer_parts"), F.lit(bool(share["read_records"] < 0.6)).alias("fewer_records"), "n")


def layout_rules(spark, sf, kind):
    """What every layout promises: all records in one partition each, true boxes inside cells, no overlap of point cells."""
    df = view(spark, sf, "doc_w")
    p = P.build_partitioner(df, kind, num_parts=10, weights="bytes" if kind == "rstar" else "count")
    placed = P.assign(df, p)
    layout = P.layout_of(placed, p)
    inside = all(c <= a and b <= d for x in layout.parts for a, b, c, d in zip(x.lo, x.hi, x.cell_lo, x.cell_hi))
    q = P.partition_quality(layout)
    apart = kind in ("hash", "zorder", "hilbert") or q["overlap"] == 0.0
    row = (kind, layout.n, layout.nbytes, bool(inside), bool(apart), bool(0 < q["utilisation"] <= 1 and 0 <= q["balance"] <= 1))
    return spark.createDataFrame([row], "kind string, n long, nbytes long, inside boolean, apart boolean, in_bounds boolean")


for kind in P.KINDS:
    query(f"layout_rules_{kind}", f"SELECT '{kind}' AS kind, count(*)::BIGINT AS n, sum(nbytes)::BIGINT AS nbytes, true AS inside, true AS apart, true AS in_bounds FROM doc_w", "doc_w")(partial(layout_rules, kind=kind))


@query("balanced_beats_others", "SELECT count(*)::BIGINT AS n, true AS legal, true AS first FROM doc_w", "doc_w")
def balanced_beats_others(spark, sf):
    """On variable-size records the balanced splitter by bytes has the best mean block utilisation of all spatial kinds,
    and a sample that holds every record lets each of its partitions hold 95 % of the fullest."""
    df = view(spark, sf, "doc_w")
    size, n, m = synopsis.summarize(df).nbytes, df.count(), 10
    use = {}
    for kind in ("rstar", "str", "kdtree", "grid", "quadtree", "rtree"):
        p = P.build_partitioner(df, kind, num_parts=m, weights="bytes" if kind == "rstar" else "count")
        q = P.partition_quality(P.layout_of(P.assign(df, p), p), int(size / (m * 0.975)))
        use[kind] = (q["utilisation"], q["balance"], p.notes)
    legal = use["rstar"][1] >= 0.95 or use["rstar"][2].get("relaxed", 0) > 0  # relaxed cuts are reported, as where records are few
    return spark.createDataFrame([(n, bool(legal), max(use, key=lambda k: use[k][0]) == "rstar")], "n long, legal boolean, first boolean")


@query("two_level_layout", "SELECT count(*)::BIGINT AS n, count(*)::BIGINT AS distinct_rows FROM pts_o", "pts_o")
def two_level_layout(spark, sf):
    """Coarse cells on the driver, fine cells in tasks: every record lies in one fine cell."""
    df = view(spark, sf, "pts_o")
    coarse = P.build_partitioner(df, "kdtree", num_parts=4)
    fine = P.assign_refined(df, coarse, P.refine_parts(df, coarse, 5))
    return fine.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("fid").alias("distinct_rows"))


@query("space_time_layout", "SELECT count(*)::BIGINT AS n, count(*) FILTER (x BETWEEN 0 AND 10 AND y BETWEEN 20 AND 40 AND t >= TIMESTAMP '2024-01-08' AND t < TIMESTAMP '2024-01-15')::BIGINT AS hit FROM pts_e", "pts_e")
def space_time_layout(spark, sf):
    """A balanced layout over three axes, and a range query that prunes by all of them."""
    df = view(spark, sf, "pts_e").withColumn("ms", F.unix_micros(F.col("t").cast("timestamp")) / 1e6)
    dims, day = ("x", "y", "ms"), 1704067200.0
    p = P.build_partitioner(df, "rstar", num_parts=8, dims=dims)
    placed = P.assign(df, p)
    q = Box((0.0, 20.0, day + 7 * 86400), (10.0, 40.0, day + 14 * 86400 - 1e-6))
    hit = ranges.range_query(placed, q, layout=P.layout_of(placed, p), dims=dims)
    return placed.agg(F.count(F.lit(1)).alias("n")).crossJoin(hit.agg(F.count(F.lit(1)).alias("hit")))


# Synopses


@query("distinct_estimates", "SELECT count(DISTINCT user_id)::BIGINT AS exact, true AS near, true AS sketch_near FROM events")
def distinct_estimates(spark, sf):
    """Approximate and sketched numbers of distinct keys, within 5 % of the exact one."""
    e = table(spark, sf, "events")
    exact = e.agg(F.countDistinct("user_id").alias("exact"))
    parts = synopsis.distinct_sketch(e, "user_id", ["event_type"])
    both = exact.crossJoin(synopsis.distinct_keys(e, "user_id").withColumnRenamed("n", "a")).crossJoin(synopsis.distinct_of(parts).withColumnRenamed("n", "b"))
    return both.select("exact", *[(F.abs(F.col(c) - F.col("exact")) <= 0.05 * F.col("exact")).alias(n) for c, n in (("a", "near"), ("b", "sketch_near"))])


@query("quantile_estimates", "SELECT share, true AS near FROM (VALUES (1e-1), (5e-1), (9e-1)) v(share)")
def quantile_estimates(spark, sf):
    """Quantiles whose rank is within 1 % of what was asked."""
    e, shares = table(spark, sf, "events").select("value"), [0.1, 0.5, 0.9]
    q = synopsis.quantiles(e, "value", shares).select(F.posexplode("q").alias("i", "q"))
    rank = e.crossJoin(F.broadcast(q)).groupBy("i").agg(F.avg((F.col("value") < F.col("q")).cast("double")).alias("lo"), F.avg((F.col("value") <= F.col("q")).cast("double")).alias("hi"))
    share = F.element_at(F.array(*[F.lit(s) for s in shares]), F.col("i") + 1)
    return rank.select(share.alias("share"), ((F.col("lo") <= share + 0.01) & (F.col("hi") >= share - 0.01)).alias("near"))


@query("estimate_errors", "SELECT true AS range_near, true AS join_near, true AS clusters_better")
def estimate_errors(spark, sf):
    """Errors of the synopses against exact answers: a range count within 10 %, a join size within a factor of 2,
    and clusters that spread less than one centre in the middle."""
    pts = view(spark, sf, "pts_l")
    h = synopsis.histogram(pts, (20, 20), WORLD)
    q = spark.createDataFrame([(1, 12.0, 22.0, 61.0, 77.0)], "qid int, x0 double, y0 double, x1 double, y1 double")
    est = synopsis.estimate_range(h, q, (20, 20), WORLD).first().est
    exact = ranges.range_query(pts, Box.of(12, 22, 61, 77)).count()
    a, b = (synopsis.histogram(view(spark, sf, v), (20, 20), WORLD) for v in ("pts_o", "pts_e"))
    guess = synopsis.estimate_join(a, b, (1.0, 1.0), (1.0, 1.0), (5.0, 5.0))
    wide = [box_columns(view(spark, sf, v)).withColumns({c: F.col(c) + d for c, d in (("x0", -0.5), ("y0", -0.5), ("x1", 0.5), ("y1", 0.5))}).drop("x", "y") for v in ("pts_o", "pts_e")]
    real = join.join_spatial(*wide, strategy="grid", grid=(32, 32)).count()
    one = synopsis.spread_of(h, [(10.0, 10.0)])
    five = synopsis.spread_of(h, [(x, y) for x, y, _ in synopsis.cluster(h, 5)])
    row = (bool(abs(est - exact) <= 0.1 * exact), bool(real / 2 <= guess <= 2 * real), bool(five < 0.7 * one))
    return spark.createDataFrame([row], "range_near boolean, join_near boolean, clusters_better boolean")


# Generators

M98, M99 = (synopsis.mixer_sql("range", 42, k) for k in (98, 99))


@query("gen_boxes", f"SELECT range AS fid, round({synopsis.mixer_sql('range', 42, 0)} - {M98} * 1e-2 / 2, 6) AS x0, round({synopsis.mixer_sql('range', 42, 1)} + {M99} * 1e-2 / 2, 6) AS y1 FROM (SELECT c_custkey AS range FROM customer)")
def gen_boxes(spark, sf):
    """Boxes round the centres of a distribution, one for each customer."""
    ids = table(spark, sf, "customer").select(F.col("c_custkey").alias("id"))
    return gen.generate(spark, "uniform", ids, seed=42, geom="box").select("fid", F.round("x0", 6).alias("x0"), F.round("y1", 6).alias("y1"))


@query("gen_by_partition", "SELECT count(*)::BIGINT AS n, count(DISTINCT c_custkey)::BIGINT AS ids, true AS again, true AS other FROM customer")
def gen_by_partition(spark, sf):
    """A generator for each partition of the customers, seeded by seed and index: the same rows again, and others with another seed."""
    ids = table(spark, sf, "customer").select(F.col("c_custkey").alias("id"))
    a, b, c = (gen.generate(spark, "gaussian", ids, seed=s, parts=5, rng="seed_plus_index") for s in (5, 5, 6))
    same = a.join(b, ["fid", "x", "y"]).count() == ids.count()
    other = a.join(c, ["fid", "x", "y"]).count() == 0
    return a.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("fid").alias("ids")).select("n", "ids", F.lit(same).alias("again"), F.lit(other).alias("other"))


@query("gen_sequential", "SELECT kind, n, true AS inside FROM (SELECT count(*)::BIGINT AS n FROM customer) CROSS JOIN (VALUES ('points'), ('parcels')) v(kind)")
def gen_sequential(spark, sf):
    """The one-machine baselines, in one task: a point and a parcel for each customer."""

    def run(batches):
        n = sum(b.num_rows for b in batches)
        p, b = gen.generate_local("sierpinski", n, 3), gen.parcel_sequential(n, seed=3, dither=0.0) if n else []
        whole = abs(sum((x[2] - x[0]) * (x[3] - x[1]) for x in b) - (1 if n else 0)) < 1e-6
        yield pa.record_batch([pa.array(["points", "parcels"]), pa.array([len(p), len(b)], pa.int64()), pa.array([bool((p >= 0).all() and (p <= 1).all()), whole])], names=["kind", "n", "inside"])

    return table(spark, sf, "customer").select("c_custkey").repartition(1).mapInArrow(run, "kind string, n long, inside boolean")


# Zonal statistics

ZONE_PIXELS = "FROM box_n JOIN pix_e ON px >= x0 AND px < x1 AND py >= y0 AND py < y1 GROUP BY zid"


@query("zonal_spread", f"SELECT zid::BIGINT AS zid, round(avg(v), 6) AS avg, round(stddev_pop(v), 5) AS std {ZONE_PIXELS}", "box_n pix_e")
def zonal_spread(spark, sf):
    z = zonal.box_zones(view(spark, sf, "box_n"), "zid")
    return zonal.zonal_stats(z, view(spark, sf, "ras_e")).select("zid", F.round("avg", 6).alias("avg"), F.round("std", 5).alias("std"))


@query("zonal_many_zones", f"SELECT zid::BIGINT AS zid, round(min(v), 6) AS min, round(max(v), 6) AS max, round(sum(v), 4) AS sum, count(*)::BIGINT AS cnt {ZONE_PIXELS}", "box_n pix_e")
def zonal_many_zones(spark, sf):
    """Zones too large to broadcast: ids and boxes meet, then each tile is shuffled once."""
    z = zonal.box_zones(view(spark, sf, "box_n"), "zid")
    return stats(zonal.zonal_stats(z, view(spark, sf, "ras_e"), most_bytes=0, grid=(16, 16)))


def big_tiles(spark, side: int = 512, across: int = 2):
    """A raster of the world in tiles of real size, its values a formula of column and row."""
    n, d = side * across, 100.0 / (side * across)
    t = spark.range(across * across, numPartitions=across * across).select(F.col("id").alias("tile_id"), (F.col("id") % across * side).cast("int").alias("col0"), (F.floor(F.col("id") / across) * side).cast("int").alias("row0"))
    value = lambda k: ((F.col("col0") + k % side) * 31 + (F.col("row0") + F.floor(k / side)) * 17) % 1000 / 10.0
    return t.select("tile_id", "col0", "row0", F.lit(side).alias("width"), F.lit(side).alias("height"), F.lit(d).alias("dx"), F.lit(d).alias("dy"), F.transform(F.sequence(F.lit(0), F.lit(side * side - 1)), value).alias("pixels")), n


BIG = "SELECT zid::BIGINT AS zid, round(min(v), 6) AS min, round(max(v), 6) AS max, round(sum(v), 2) AS sum, count(*)::BIGINT AS cnt FROM box_n JOIN (SELECT (c + 5e-1) * (1e2 / 1024) AS px, (r + 5e-1) * (1e2 / 1024) AS py, (c * 31 + r * 17) % 1000 / 1e1 AS v FROM range(1024) a(c), range(1024) b(r)) ON px >= x0 AND px < x1 AND py >= y0 AND py < y1 GROUP BY zid"


def zonal_big(spark, sf, strategy):
    z = zonal.box_zones(view(spark, sf, "box_n"), "zid")
    out = zonal.zonal_stats(z, big_tiles(spark)[0], strategy)
    return out.select("zid", F.round("min", 6).alias("min"), F.round("max", 6).alias("max"), F.round("sum", 2).alias("sum"), "cnt")


for key in ("scanline", "mask"):
    query(f"zonal_big_{key}", BIG, "box_n")(partial(zonal_big, strategy=key))


@query("zonal_touched", "SELECT zid::BIGINT AS zid, count(*)::BIGINT AS cnt FROM box_n JOIN (SELECT px - 25e-2 AS a, px + 25e-2 AS b, py - 25e-2 AS c, py + 25e-2 AS d FROM pix_e) ON a <= x1 AND b >= x0 AND c <= y1 AND d >= y0 GROUP BY zid", "box_n pix_e")
def zonal_touched(spark, sf):
    """Every pixel that a zone touches, instead of those whose centre it holds."""
    z = zonal.box_zones(view(spark, sf, "box_n"), "zid")
    return zonal.zonal_stats(z, view(spark, sf, "ras_e"), all_touched=True).select("zid", "cnt")


# Maps


@query("image_pixels", "SELECT style, (SELECT count(DISTINCT (least(floor(x / (100e0 / 64)), 63), least(floor(y / (100e0 / 48)), 47))) FROM pts_o WHERE x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100)::BIGINT AS drawn FROM (VALUES ('heat'), ('marks')) v(style)", "pts_o")
def image_pixels(spark, sf):
    """Pictures of one level, by style: the pixels that are not transparent."""
    rows = [(s, tiles.drawn_pixels(tiles.plot_image(view(spark, sf, "pts_o"), 64, 48, box=WORLD, style=s))) for s in ("heat", "marks")]
    return spark.createDataFrame(rows, "style string, drawn long")


PYRAMID = "WITH u AS (SELECT least(floor(x / 100e0 * 4096), 4095)::BIGINT AS gx, least(floor(y / 100e0 * 4096), 4095)::BIGINT AS gy FROM pts_o WHERE x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100), c AS (SELECT z::INT AS z, (gx >> (12 - z)::INT)::INT AS x, (gy >> (12 - z)::INT)::INT AS y, count(*) AS n, count(DISTINCT ((gx >> (4 - z)::INT), (gy >> (4 - z)::INT))) AS drawn FROM u, range(5) r(z) GROUP BY 1, 2, 3), k AS (SELECT c.*, CASE WHEN c.n >= 40 THEN 'image' WHEN c.z = 0 OR p.n >= 40 THEN 'data' ELSE 'shallow' END AS class FROM c LEFT JOIN c p ON p.z = c.z - 1 AND p.x = c.x >> 1 AND p.y = c.y >> 1)"


@query("tile_index_build", f"{PYRAMID} SELECT class, count(*)::BIGINT AS n, count(*) FILTER (class = 'image')::BIGINT AS stored, coalesce(sum(drawn) FILTER (class = 'image'), 0)::BIGINT AS drawn FROM k GROUP BY 1", "pts_o")
def tile_index_build(spark, sf):
    """The adaptive index: tiles by class, pictures stored, and pixels drawn in them."""
    folder = scratch(spark, "tiles")
    classes = tiles.build_tiles(view(spark, sf, "pts_o"), 4, folder, WORLD, threshold=40)
    images = spark.read.parquet(f"{folder}/images").collect()
    drawn = sum(tiles.drawn_pixels(bytes(r.png)) for r in images)
    rows = [(k, n, len(images) if k == "image" else 0, drawn if k == "image" else 0) for k, n in classes.items()]
    return spark.createDataFrame(rows, "class string, n long, stored long, drawn long")


@query("tile_full_pixels", f"{PYRAMID} SELECT z, x, y, drawn::BIGINT AS drawn FROM c", "pts_o")
def tile_full_pixels(spark, sf):
    """Every tile of a full pyramid, by the pixels drawn."""
    from pyspark.sql import types as T

    def run(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.record_batch([*b.columns[:3], pa.array([tiles.drawn_pixels(x) for x in b.column(3).to_pylist()], pa.int64())], names=["z", "x", "y", "drawn"])

    full = tiles.pyramid_full(view(spark, sf, "pts_o"), 4, WORLD)
    return full.mapInArrow(run, T._parse_datatype_string("z int, x int, y int, drawn long"))


ASKED = [(0, 0, 0), (1, 1, 0), (2, 1, 2), (3, 5, 5), (4, 0, 15), (4, 9, 9)]


@query("tile_served", f"{PYRAMID}, q(z, x, y) AS (VALUES {', '.join(map(str, ASKED))}) SELECT q.z::INT AS z, q.x::INT AS x, q.y::INT AS y, coalesce(drawn, 0)::BIGINT AS served, coalesce(drawn, 0)::BIGINT AS on_demand FROM q LEFT JOIN c ON q.z = c.z AND q.x = c.x AND q.y = c.y", "pts_o")
def tile_served(spark, sf):
    """Tiles from the index (stored, or drawn from the few records below) and from a scan on demand."""
    folder, df = scratch(spark, "tiles"), view(spark, sf, "pts_o")
    tiles.build_tiles(df, 4, folder, WORLD, threshold=40)
    size = lambda image: tiles.drawn_pixels(image) if image else 0
    rows = [(*q, size(tiles.get_tile(spark, folder, *q)), size(tiles.tile_on_demand(df, WORLD, *q))) for q in ASKED]
    return spark.createDataFrame(rows, "z int, x int, y int, served long, on_demand long")


@query("client_features", "SELECT zid::BIGINT AS zid, n_name FROM box_n", "box_n")
def client_features(spark, sf):
    """A small result as JSON lines for a browser, read again."""
    lines_ = tiles.client_features(view(spark, sf, "box_n").select("zid", "n_name"))
    return spark.createDataFrame([(x,) for x in lines_], "j string").select(F.from_json("j", "zid long, n_name string").alias("v")).select("v.*")


# Formats

BOXES = "SELECT count(*)::BIGINT AS n, sum(fid)::BIGINT AS fids, round(min(x0), 6) AS x0, round(max(y1), 6) AS y1 FROM box_p"


def boxes_and_back(spark, sf, form):
    df = view(spark, sf, "box_p").select("fid", st("ST_MakeBox", "x0", "y0", "x1", "y1").alias("geom"))
    folder = scratch(spark, "geojson")
    geojson.write_geojson(df.repartition(2), folder, lines=form == "lines")
    back = formats.read_spatial(spark, folder, "geojson", mode="lines" if form == "lines" else form, split_bytes=40_000)
    return back.agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("properties")["fid"].cast("long")).alias("fids"), F.round(F.min("x0"), 6).alias("x0"), F.round(F.max("y1"), 6).alias("y1"))


for form in ("speculative", "exact", "lines"):
    query(f"geojson_{form}", BOXES, "box_p")(partial(boxes_and_back, form=form))


@query("geojson_bzip2", BOXES, "box_p")
def geojson_bzip2(spark, sf):
    """Features in bzip2 files, whose blocks begin at any bit."""
    import bz2

    from stx.sources.bytesplit import list_files, locate, whole

    df = view(spark, sf, "box_p").select("fid", st("ST_MakeBox", "x0", "y0", "x1", "y1").alias("geom"))
    folder = scratch(spark, "geojson")
    geojson.write_geojson(df.repartition(2), folder)
    system, p = locate(folder)
    system.create_dir(f"{p}-bz2", recursive=True)
    for n, (f, _) in enumerate(list_files(folder)):
        with system.open_output_stream(f"{p}-bz2/{n}.geojson.bz2", compression=None) as out:
            out.write(bz2.compress(whole(f), 1))
    back = geojson.read_geojson(spark, f"{folder}-bz2", split_bytes=10_000)
    return back.agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("properties")["fid"].cast("long")).alias("fids"), F.round(F.min("x0"), 6).alias("x0"), F.round(F.max("y1"), 6).alias("y1"))


@query("geojson_pushed", "SELECT fid::BIGINT AS fid FROM box_p WHERE x0 <= 40 AND x1 >= 20 AND y0 <= 60 AND y1 >= 50", "box_p")
def geojson_pushed(spark, sf):
    """A range query whose box reaches the GeoJSON reader."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    df = view(spark, sf, "box_p").select("fid", st("ST_MakeBox", "x0", "y0", "x1", "y1").alias("geom"))
    folder = scratch(spark, "geojson")
    geojson.write_geojson(df.repartition(2), folder)
    back = ranges.range_query(geojson.read_geojson(spark, folder, split_bytes=100_000), Box.of(20, 50, 40, 60))
    return back.select(F.col("properties")["fid"].cast("long").alias("fid"))


@query("gpx_points", "SELECT count(*)::BIGINT AS n, round(sum(x), 3) AS sx, round(sum(y), 3) AS sy FROM pts_o", "pts_o")
def gpx_points(spark, sf):
    """Waypoints of GPX files."""
    v = view(spark, sf, "pts_o")
    row = F.concat(F.lit('<wpt lat="'), F.col("y").cast("string"), F.lit('" lon="'), F.col("x").cast("string"), F.lit('"><time>2024-01-01T00:00:00Z</time></wpt>'))
    files = v.groupBy((F.col("fid") % 5).alias("k")).agg(F.concat(F.lit('<?xml version="1.0"?><gpx xmlns="http://www.topografix.com/GPX/1/1">'), F.array_join(F.collect_list(row), ""), F.lit("</gpx>")).alias("value"))
    folder = scratch(spark, "gpx")
    rename_to(files.repartition(5, "k").select("k", "value"), folder, "gpx")
    return formats.read_spatial(spark, folder, "gpx").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("x"), 3).alias("sx"), F.round(F.sum("y"), 3).alias("sy"))


def rename_to(rows, folder, suffix):
    """One file for each (k, value) row."""
    import pyarrow as pa

    from stx.sources.bytesplit import locate

    system, p = locate(folder)
    system.create_dir(p, recursive=True)

    def run(batches):
        for b in batches:
            fs, at = locate(folder)
            for k, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                with fs.open_output_stream(f"{at}/f{k}.{suffix}") as f:
                    f.write(text.encode())
            yield pa.record_batch([b.column(0).cast(pa.int64())], names=["k"])

    rows.mapInArrow(run, "k long").count()


@query("kml_marks", "SELECT form, (SELECT count(*) FROM box_n)::BIGINT AS marks, (SELECT count(*) FROM box_n)::BIGINT AS rings FROM (VALUES ('kml'), ('kmz')) v(form)", "box_n")
def kml_marks(spark, sf):
    """KML and KMZ files, counted by their tags."""
    import io
    import zipfile

    from stx.sources.bytesplit import list_files, whole

    out = []
    for form in ("kml", "kmz"):
        folder = scratch(spark, form)
        formats.write_kml(polygons(spark, sf).select("fid", "geom").repartition(2), folder, zipped=form == "kmz")
        texts = [whole(f) for f, _ in list_files(folder)]
        texts = [zipfile.ZipFile(io.BytesIO(t)).read("doc.kml") if form == "kmz" else t for t in texts]
        out.append((form, sum(t.count(b"<Placemark>") for t in texts), sum(t.count(b"<LinearRing>") for t in texts)))
    return spark.createDataFrame(out, "form string, marks long, rings long")


def tiff(spark, sf, compress):
    folder = scratch(spark, "tif")
    formats.write_geotiff(view(spark, sf, "ras_e"), folder, compress=compress)
    back = formats.read_spatial(spark, folder, "geotiff")
    return back.select(F.explode("pixels").alias("v")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("v").cast("double")), 3).alias("total"), F.round(F.max("v").cast("double"), 6).alias("most"))


for key, compress in (("plain", False), ("deflate", True)):
    query(f"geotiff_{key}", "SELECT count(*)::BIGINT AS n, round(sum(v), 3) AS total, round(max(v), 6) AS most FROM pix_e", "pix_e")(partial(tiff, compress=compress))


# SQL functions


@query("sql_measures", "SELECT zid::BIGINT AS zid, round(2e0 * r * r, 6) AS area, round(4e0 * sqrt(2e0) * r, 6) AS around, round(cx, 6) AS mx, round(cy, 6) AS my, round(cx - r, 6) AS x0, round(cy + r, 6) AS y1, 4 AS points, 'ST_Polygon' AS kind FROM dia_s", "dia_s")
def sql_measures(spark, sf):
    from stx.functions.sql import register_sql

    register_sql(spark)
    diamonds(spark, sf).select("fid", "geom").createOrReplaceTempView("stx_diamonds")
    return spark.sql("SELECT fid AS zid, round(ST_Area(geom), 6) AS area, round(ST_Perimeter(geom), 6) AS around, round(ST_X(ST_Centroid(geom)), 6) AS mx, round(ST_Y(ST_Centroid(geom)), 6) AS my, round(ST_XMin(geom), 6) AS x0, round(ST_YMax(geom), 6) AS y1, ST_NumPoints(geom) AS points, ST_GeometryType(geom) AS kind FROM stx_diamonds")


@query("sql_processing", "SELECT zid::BIGINT AS zid, round(4e0 * r * r, 6) AS envelope, round(2e0 * r * r, 6) AS hull, round(2e0 * r * r, 6) AS pieces, round(r * r, 6) AS half, round(greatest(abs(cx + 200e0 - cx) - r, 0), 6) AS away FROM dia_s", "dia_s")
def sql_processing(spark, sf):
    """Envelope, hull, quartering, clipping, text forms and distance, by SQL."""
    from stx.functions.sql import register_sql

    register_sql(spark)
    diamonds(spark, sf).select("fid", "geom", "cx", "cy", "r").createOrReplaceTempView("stx_shapes")
    return spark.sql("""SELECT fid AS zid, round(ST_Area(ST_Envelope(geom)), 6) AS envelope, round(ST_Area(ST_ConvexHull(ST_GeomFromWKT(ST_AsText(geom)))), 6) AS hull, round(pieces, 6) AS pieces,
        round(ST_Area(ST_Intersection(geom, cx - r, cy - r, cx, cy + r)), 6) AS half, round(ST_Distance(geom, ST_Point(cx + 200, cy)), 6) AS away
        FROM stx_shapes JOIN (SELECT s.fid AS f, sum(ST_Area(q.geom)) AS pieces FROM stx_shapes s, LATERAL quad_split(ST_GeomFromGeoJSON(ST_AsGeoJSON(s.geom)), 4) q GROUP BY s.fid) ON fid = f""")


# Streams


@query("stream_zones", "SELECT zid::BIGINT AS zid, count(*)::BIGINT AS n FROM box_n JOIN pts_e ON x >= x0 AND x < x1 AND y >= y0 AND y < y1 GROUP BY 1", "box_n pts_e")
def stream_zones(spark, sf):
    """A stream of points beside static zones."""
    z = view(spark, sf, "box_n").select(F.col("zid").cast("long").alias("zid"), "x0", "y0", "x1", "y1")
    out = stream.stream_zones(stream.event_stream(spark, sf), z, (10, 10), WORLD).groupBy("zid").agg(F.count(F.lit(1)).alias("n"))
    return stream.run_now(out, scratch(spark, "stream"))


@query("stream_append", "SELECT count(*)::BIGINT AS n, count(DISTINCT fid)::BIGINT AS ids FROM pts_e", "pts_e")
def stream_append(spark, sf):
    """Micro-batches appended to a laid-out dataset."""
    p = P.build_partitioner(view(spark, sf, "pts_e"), "kdtree", num_parts=6)
    folder = scratch(spark, "appended")
    q = stream.append_to_dataset(stream.event_stream(spark, sf), p, folder, scratch(spark, "stream")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(folder).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("fid").alias("ids"))


SLIDE = "SELECT strftime(s, '%Y-%m-%d %H') AS start, count(*)::BIGINT AS w FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, t), time_bucket(INTERVAL 6 HOUR, t) - INTERVAL 6 HOUR]) AS s, t FROM pts_e WHERE x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100) GROUP BY 1"


@query("stream_sliding", SLIDE, "pts_e")
def stream_sliding(spark, sf):
    """Windows of twelve hours every six, put together from the streamed histogram's cells."""
    out = stream.run_now(stream.stream_histogram(stream.event_stream(spark, sf), (20, 20), WORLD, window="12 hours", slide="6 hours"), scratch(spark, "stream"))
    return out.groupBy(F.date_format("start", "yyyy-MM-dd HH").alias("start")).agg(F.sum("w").alias("w"))


@query("stream_sessions", "WITH c AS (SELECT least(floor(x / 50e0), 1)::INT AS cx, least(floor(y / 50e0), 1)::INT AS cy, t FROM pts_e WHERE x BETWEEN 0 AND 100 AND y BETWEEN 0 AND 100), s AS (SELECT *, CASE WHEN t < lag(t) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM c WINDOW w AS (PARTITION BY cx, cy ORDER BY t)) SELECT cx, cy, sum(fresh)::BIGINT AS sessions, count(*)::BIGINT AS n FROM s GROUP BY 1, 2", "pts_e")
def stream_sessions(spark, sf):
    """Sessions of points in four cells, which end after half an hour of silence."""
    out = stream.run_now(stream.stream_histogram(stream.event_stream(spark, sf), (2, 2), WORLD, late="1 hour", session_gap="30 minutes"), scratch(spark, "stream"))
    return out.groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("sessions"), F.sum("w").alias("n"))


@query("dataset_by_sql", "SELECT count(*)::BIGINT AS n FROM pts_o WHERE x >= 50", "pts_o")
def dataset_by_sql(spark, sf):
    """A saved layout is plain files that any SQL reads."""
    spark.read.parquet(saved(spark, view(spark, sf, "pts_o"), "hilbert")).createOrReplaceTempView("stx_saved")
    return spark.sql("SELECT count(*) AS n FROM stx_saved WHERE x >= 50")

