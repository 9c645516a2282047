"""Lays a dataset out by the balanced partitioner, saves it, and asks for a box of it."""

import sys

from stx.operators.dataset import save_dataset
from stx.operators.partition import build_partitioner, partition_quality
from stx.operators.range import range_dataset
from stx.session import session
from stx.types import Box

if __name__ == "__main__":
    spark = session()
    points = spark.read.parquet(sys.argv[1])  # x, y and more
    layout = save_dataset(points, build_partitioner(points, "rstar", weights="count"), sys.argv[2])
    print(partition_quality(layout))
    range_dataset(spark, sys.argv[2], Box.of(10, 20, 30, 40)).show()
