"""A small web service over a folder of datasets: tiles, data and conversion.

/tiles/{dataset}/{z}/{x}/{y}.png   a stored tile, or one drawn from the laid-out records
/data/{dataset}?box=x0,y0,x1,y1&limit=n   records as JSON lines
/convert/{dataset}?to=format        the dataset's records written beside it in another format
/view/{dataset}                     a page that shows the tiles
"""

from __future__ import annotations

import os
import re
from http.server import BaseHTTPRequestHandler, ThreadingHTTPServer
from urllib.parse import parse_qs, urlparse

from pyspark.sql import SparkSession

from stx.types import Box
from stx.viz.tiles import client_features, get_tile, write_viewer

NAME = re.compile(r"[\w.-]+")


def answer(spark: SparkSession, root: str, url: str) -> tuple[int, str, bytes]:
    """(status, content type, body) of a request."""
    parts, q = urlparse(url), parse_qs(urlparse(url).query)
    path = [p for p in parts.path.split("/") if p]
    if len(path) < 2 or not NAME.fullmatch(path[1]) or path[1].startswith("."):
        return 404, "text/plain", b"unknown"
    folder = f"{root}/{path[1]}"
    if path[0] == "tiles" and len(path) == 5 and path[4].endswith(".png"):
        z, x, y = int(path[2]), int(path[3]), int(path[4][:-4])
        image = get_tile(spark, folder, z, x, y)
        return (200, "image/png", image) if image else (204, "text/plain", b"")
    if path[0] == "data":
        from stx.operators.range import range_dataset

        limit = min(100_000, int(q.get("limit", ["1000"])[0]))
        where = f"{folder}/data" if os.path.isdir(f"{folder}/data") else folder
        if "box" in q:
            rows = range_dataset(spark, where, Box.of(*map(float, q["box"][0].split(","))), ("u", "v") if where.endswith("/data") else ("x", "y"))
        else:
            rows = spark.read.parquet(where)
        return 200, "application/x-ndjson", "\n".join(client_features(rows, limit)).encode()
    if path[0] == "convert":
        from stx.functions.sql import st
        from stx.sources.formats import WRITERS

        to = q.get("to", ["geojson"])[0]
        if to not in WRITERS:
            return 400, "text/plain", b"unknown format"
        df = spark.read.parquet(folder)
        df = df if "geom" in df.columns or to == "csv" else df.withColumn("geom", st("ST_Point", "x", "y"))
        WRITERS[to](df, f"{folder}.{to}")
        return 200, "text/plain", f"{folder}.{to}".encode()
    if path[0] == "view":
        import tempfile

        with tempfile.NamedTemporaryFile("r", suffix=".html") as f:
            write_viewer(f.name, path[1], 20)
            return 200, "text/html", f.read().encode()
    return 404, "text/plain", b"unknown"


def serve(spark: SparkSession, root: str, port: int = 8080, forever: bool = True) -> ThreadingHTTPServer:
    class Handler(BaseHTTPRequestHandler):
        def do_GET(self):  # noqa: N802
            try:
                status, kind, body = answer(spark, root, self.path)
            except (ValueError, KeyError) as e:
                status, kind, body = 400, "text/plain", str(e).encode()
            self.send_response(status)
            self.send_header("Content-Type", kind)
            self.send_header("Content-Length", str(len(body)))
            self.end_headers()
            self.wfile.write(body)

        def log_message(self, *_):
            pass

    server = ThreadingHTTPServer(("127.0.0.1", port), Handler)
    if forever:
        server.serve_forever()
    return server
