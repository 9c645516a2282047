"""One picture of a dataset, and an adaptive tile index of ten levels with a page to view it."""

import sys

from stx.session import session
from stx.types import Box
from stx.viz.tiles import build_tiles, plot_image, write_viewer

if __name__ == "__main__":
    spark = session()
    points = spark.read.parquet(sys.argv[1])
    plot_image(points, 2000, 2000, "points.png")
    print(build_tiles(points, 10, sys.argv[2], Box.of(-180, -90, 180, 90), mercator=True))
    write_viewer("view.html", sys.argv[2].rpartition("/")[2], 10)
