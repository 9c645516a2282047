"""Reads a GeoJSON file of any layout; turns delimited text into Shapefiles in one stage."""

import sys

from stx.session import session
from stx.sources.formats import convert
from stx.sources.geojson import read_geojson

if __name__ == "__main__":
    spark = session()
    source, text, out = sys.argv[1:4]
    print(read_geojson(spark, source).count())
    convert(spark, text, "csv", out, "shapefile", read={"x": "x", "y": "y"})
