"""Exploratory steps around the spatial ones: as-of joins, trajectories, roll-ups, top zones, stories."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stx.fixtures import table, view


def asof_join(left: DataFrame, right: DataFrame, by_left: str, by_right: str, t_left: str, t_right: str, value: str) -> DataFrame:
    """Each left row with the last right value at or before its time, by key: one union, one window.

    Rows of a key sort by time, right before left at equal times; the window carries the last value,
    the largest where right rows share a time.
    """
    a = left.select(F.col(by_left).alias("__k"), F.col(t_left).alias("__t"), F.lit(1).alias("__side"), F.struct(*left.columns).alias("__row"), F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"))
    b = right.select(F.col(by_right).alias("__k"), F.col(t_right).alias("__t"), F.lit(0).alias("__side"), F.lit(None).cast(a.schema["__row"].dataType).alias("__row"), F.col(value).alias("__v"))
    w = Window.partitionBy("__k").orderBy("__t", "__side", "__v").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumn("__last", F.last(F.when(F.col("__side") == 0, F.struct("__v")), ignorenulls=True).over(w))
    return both.where("__side = 1").select("__row.*", F.col("__last.__v").alias(value))


def interval_join(left: DataFrame, right: DataFrame, t: str, start: str, end: str, width: int) -> DataFrame:
    """Rows of left (whole seconds t) within [start, end] of right rows, by bins of `width` seconds."""
    a = left.withColumn("__bin", F.floor(F.col(t) / width))
    b = right.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(end) / width))))
    return a.join(b, "__bin").where((F.col(t) >= F.col(start)) & (F.col(t) <= F.col(end))).drop("__bin")


def register(query) -> None:
    @query("asof_last_event", "SELECT o_orderkey AS fid, e.event_id FROM orders o ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events GROUP BY 1, 2) e ON o.o_custkey % 100 = e.user_id AND o.o_orderdate + INTERVAL 10500 DAY >= e.ts")
    def asof_last_event(spark, sf):
        """Every order with the last event of its user at or before its time."""
        o = table(spark, sf, "orders").select("o_orderkey", (F.col("o_custkey") % 100).alias("k"), (F.col("o_orderdate") + F.expr("INTERVAL 10500 DAY")).alias("at"))
        e = table(spark, sf, "events").select("user_id", "ts", "event_id")
        return asof_join(o, e, "k", "user_id", "at", "ts", "event_id").select(F.col("o_orderkey").alias("fid"), "event_id")

    @query("trajectory_length", "SELECT o_custkey, round(sum(sqrt((bx - ax) * (bx - ax) + (b_y - ay) * (b_y - ay))), 6) AS length, count(*)::BIGINT AS segments FROM line_o GROUP BY 1", "line_o")
    def trajectory_length(spark, sf):
        v = view(spark, sf, "line_o")
        d = F.sqrt((F.col("bx") - F.col("ax")) * (F.col("bx") - F.col("ax")) + (F.col("b_y") - F.col("ay")) * (F.col("b_y") - F.col("ay")))
        return v.groupBy("o_custkey").agg(F.round(F.sum(d), 6).alias("length"), F.count(F.lit(1)).alias("segments"))

    @query("rollup_zone_month", "SELECT n_regionkey, month(t)::INT AS month, count(*)::BIGINT AS n FROM box_n JOIN pts_o ON x >= x0 AND x < x1 AND y >= y0 AND y < y1 GROUP BY ROLLUP (n_regionkey, month(t))", "box_n pts_o")
    def rollup_zone_month(spark, sf):
        from stx.operators.join import join_spatial

        z = view(spark, sf, "box_n").withColumn("fid", F.col("zid").cast("long"))
        pairs = join_spatial(z, view(spark, sf, "pts_o"), strategy="grid", grid=(16, 16)).where("r_x < l_x1 AND r_y < l_y1")
        return pairs.rollup(F.col("l_n_regionkey").alias("n_regionkey"), F.month("r_t").alias("month")).agg(F.count(F.lit(1)).alias("n"))

    @query("topk_zones", "SELECT zid::BIGINT AS zid, n FROM (SELECT zid, count(*)::BIGINT AS n FROM box_n JOIN pts_o ON x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1 GROUP BY zid) ORDER BY n DESC, zid LIMIT 5", "box_n pts_o")
    def topk_zones(spark, sf):
        from stx.operators.join import join_count

        z = view(spark, sf, "box_n").withColumn("fid", F.col("zid").cast("long"))
        return join_count(z, view(spark, sf, "pts_o"), strategy="grid", grid=(16, 16)).select(F.col("l_fid").alias("zid"), "n").orderBy(F.desc("n"), "zid").limit(5)

    @query("explore_story", "WITH e AS (SELECT zid, n_name, event_type, count(*)::BIGINT AS n, count(DISTINCT (floor(x), floor(y)))::BIGINT AS drawn FROM box_n JOIN pts_e ON x >= x0 AND x < x1 AND y >= y0 AND y < y1 WHERE t < TIMESTAMP '2024-01-15' GROUP BY ALL), r AS (SELECT c_nationkey AS k, sum(o_totalprice) AS s FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1) SELECT n_name AS nation, event_type, n, drawn, round(s, 2) AS revenue FROM e JOIN r ON zid = k", "box_n pts_e")
    def explore_story(spark, sf):
        """Events of two weeks by the nation whose area holds them, with the pixels that they take on a map of the
        world in 100 x 100, beside that nation's revenue: filter, spatial join, ordinary joins, aggregates, map."""
        from stx.operators.join import join_spatial

        z = view(spark, sf, "box_n").withColumn("fid", F.col("zid").cast("long"))
        events = view(spark, sf, "pts_e").where("t < TIMESTAMP_NTZ '2024-01-15'").select("fid", "event_type", "x", "y")
        inside = join_spatial(z, events, strategy="broadcast").where("r_x < l_x1 AND r_y < l_y1")
        e = inside.groupBy(F.col("l_zid").alias("k"), F.col("l_n_name").alias("nation"), F.col("r_event_type").alias("event_type")).agg(F.count(F.lit(1)).alias("n"), F.countDistinct(F.floor("r_x"), F.floor("r_y")).alias("drawn"))
        c = table(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").alias("k"))
        r = table(spark, sf, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("k").agg(F.sum("o_totalprice").alias("s"))
        return e.join(r, "k").select("nation", "event_type", "n", "drawn", F.round("s", 2).alias("revenue"))

    @query("interval_orders", "SELECT a.o_orderkey AS fid, count(*)::BIGINT AS n FROM orders a JOIN events b ON epoch(b.ts) BETWEEN epoch(a.o_orderdate) + 10500 * 86400 AND epoch(a.o_orderdate) + 10500 * 86400 + 3600 GROUP BY 1")
    def interval_orders(spark, sf):
        def sec(c):
            return F.unix_seconds(F.col(c).cast("timestamp"))

        o = table(spark, sf, "orders").select("o_orderkey", (sec("o_orderdate") + 10500 * 86400).alias("a")).withColumn("b", F.col("a") + 3600)
        e = table(spark, sf, "events").select((F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).alias("t"))
        return interval_join(e, o, "t", "a", "b", 3600).groupBy(F.col("o_orderkey").alias("fid")).agg(F.count(F.lit(1)).alias("n"))
