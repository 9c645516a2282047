"""How many track points lie in each area."""

import sys

from pyspark.sql import functions as F

from stx.operators.join import join_count
from stx.session import session
from stx.sources.formats import read_spatial

if __name__ == "__main__":
    spark = session()
    areas = read_spatial(spark, sys.argv[1], "shapefile").withColumn("fid", F.xxhash64("geom"))
    tracks = read_spatial(spark, sys.argv[2], "gpx").withColumn("fid", F.monotonically_increasing_id())
    join_count(areas, tracks).show()
