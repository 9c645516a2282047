"""The as-of join returns the right event, for every order."""

import random
from datetime import datetime, timedelta

from pyspark.sql import functions as F

from stx.operators.explore import asof_join
from stx.queries import Q


def test_asof_join_by_brute_force(spark):
    """Also where several events share a time: the largest id."""
    r, start = random.Random(1), datetime(2024, 1, 1)
    at = lambda: start + timedelta(hours=r.randrange(40))
    left, right = [(i, r.randrange(5), at()) for i in range(200)], [(i, r.randrange(4), at()) for i in r.sample(range(1000), 300)]
    a, b = spark.createDataFrame(left, "fid long, k long, at timestamp"), spark.createDataFrame(right, "event_id long, user_id long, ts timestamp")
    for order in (F.col("event_id"), F.col("event_id").desc()):
        got = {x.fid: x.event_id for x in asof_join(a, b.orderBy(order), "k", "user_id", "at", "ts", "event_id").collect()}
        assert got == {i: max(((ts, e) for e, u, ts in right if u == k and ts <= t), default=(0, None))[1] for i, k, t in left}


def test_all_orders_meet_the_join(spark, sf):
    rows = Q["asof_last_event"](spark, sf)
    assert rows.count() == spark.read.parquet(f"{sf}/orders.parquet").count()
