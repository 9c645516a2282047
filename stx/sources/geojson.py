"""GeoJSON of any layout, read in byte ranges.

A record belongs to the range that holds its opening brace and may run past its end. In the
speculative mode a range lexes from its first byte and absorbs what does not fit: unmatched closers,
and the tail of a string that began before. In the exact mode a first pass computes, for both states
a range can start in (inside a string or not), the state it ends in and the change of depth; composing
these gives every range its true start, so that no text can mislead it. `lines` takes one record a
line, as plain text readers do; gzip'ed files are read whole, bzip2 files in blocks.
"""

from __future__ import annotations

import itertools
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, WriterCommitMessage

from stx.functions import geometry as G
from stx.sources.bytesplit import Range, Reader, bz2_blocks, list_files, locate, ranges, whole

FEATURE = "geom binary, x0 double, y0 double, x1 double, y1 double, npts int, properties map<string,string>"
TOKENS = re.compile(rb'["\\{}\[\]]')
STEP = 1 << 20
GEOMETRIES = set(G.CODES)


def lex(chunk: bytes, in_string: bool, escaped: bool) -> tuple[bool, bool, int]:
    """State after a chunk and the change of depth, from a given state."""
    depth, at, n = 0, 0, len(chunk)
    if escaped and n:
        at, escaped = 1, False
    while at < n:
        if in_string:
            q, b = chunk.find(b'"', at), chunk.find(b"\\", at)
            if b >= 0 and (q < 0 or b < q):
                if b + 1 == n:
                    return True, True, depth
                at = b + 2
                continue
            if q < 0:
                return True, False, depth
            in_string, at = False, q + 1
        else:
            q = chunk.find(b'"', at)
            part = chunk[at : q if q >= 0 else n]
            depth += part.count(b"{") + part.count(b"[") - part.count(b"}") - part.count(b"]")
            if q < 0:
                return False, False, depth
            in_string, at = True, q + 1
    return in_string, escaped, depth


def transition(path: str, lo: int, hi: int) -> list[tuple[bool, bool, int]]:
    """For starts outside a string, inside one, and inside one after a backslash: where a range ends."""
    r, states = Reader(path), [(False, False, 0), (True, False, 0), (True, True, 0)]
    for at in range(lo, hi, STEP):
        chunk = r.at(at, min(STEP, hi - at))
        states = [(s, e, d + x[2]) for (s0, e0, d) in states for x in (lex(chunk, s0, e0),) for s, e in ((x[0], x[1]),)]
    return states


class Source:
    """Bytes from an offset on, read as they are asked for."""

    def __init__(self, feed, base: int = 0):
        self.feed, self.data, self.base, self.ended = feed, b"", base, False

    def need(self, at: int) -> bool:
        """Whether the byte at an offset is there."""
        while at >= self.base + len(self.data) and not self.ended:
            chunk = next(self.feed, b"")
            self.ended = not chunk
            self.data += chunk
        return at < self.base + len(self.data)

    def drop(self, at: int) -> None:
        cut = at - self.base
        if cut > 4 * STEP:
            self.data, self.base = self.data[cut:], at

    def find(self, pattern: re.Pattern, at: int) -> int:
        """Offset of the next match, or -1."""
        while self.need(at):
            m = pattern.search(self.data, at - self.base)
            if m:
                return self.base + m.start()
            at = self.base + len(self.data)
        return -1

    def byte(self, at: int) -> int:
        return self.data[at - self.base]

    def text(self, lo: int, hi: int) -> bytes:
        return self.data[lo - self.base : hi - self.base]


QUOTE, MARKS = re.compile(rb'["\\]'), re.compile(rb'["{}\[\]]')


def string_end(s: Source, at: int) -> int:
    """Offset after the quote that closes a string whose content starts at an offset; -1 if none does."""
    while (q := s.find(QUOTE, at)) >= 0:
        if s.byte(q) == 0x22:
            return q + 1
        at = q + 2
    return -1


def object_end(s: Source, at: int, collections: bool = False) -> int:
    """Offset after the brace that closes the object that opens at an offset; -1 if none does, or if
    `collections` is set and the object is seen to hold features, which no one reads to its end."""
    depth, i = 0, at
    while (m := s.find(MARKS, i)) >= 0:
        c = s.byte(m)
        if c == 0x22:
            i = string_end(s, m + 1)
            if i < 0 or (collections and depth == 1 and s.text(m, i) == b'"features"'):
                return -1
            continue
        depth += 1 if c in b"{[" else -1
        i = m + 1
        if not depth:
            return i
    return -1


def as_feature(d) -> dict | None:
    """The value as a feature if it is one, or a bare geometry as a feature without properties."""
    if not isinstance(d, dict):
        return None
    if d.get("type") == "Feature" and ("geometry" in d or "properties" in d):
        return d
    if d.get("type") in GEOMETRIES and ("coordinates" in d or "geometries" in d):
        return {"type": "Feature", "geometry": d, "properties": {}}
    return None


def features(s: Source, lo: int, hi: int, in_string: bool | None, depth: int | None, escaped: bool = False) -> Iterator[dict]:
    """Features whose opening brace lies in [lo, hi).

    With a known state only objects that open at the depth of records count: 2 within a collection, 0
    for bare records. Without, each object is tried: an object that is a feature is taken whole, one
    that is not is entered, as a collection is.
    """
    at = lo + escaped
    if in_string:
        at = string_end(s, at)
        if at < 0:
            return
    known = depth is not None
    while (m := s.find(MARKS, at)) >= 0 and m < hi:
        s.drop(m)
        c = s.byte(m)
        if c == 0x22:
            end = string_end(s, m + 1)
            if end < 0:
                if known:
                    return
                at = m + 1  # the quote closed a string of the range before: go on behind it
                continue
            at = end if known or plausible(s, m, end) else m + 1
            continue
        if c in b"[]}":
            depth = depth + (1 if c == 0x5B else -1) if known else None
            at = m + 1
            continue
        value = None
        if not known or depth in (0, 2):
            end = object_end(s, m, collections=depth != 2)
            value = parse_feature(s, m, end, bare=depth == 0) if end >= 0 else None
        if value is not None:
            yield value
            at = end
        else:
            depth = depth + 1 if known else None
            at = m + 1


def plausible(s: Source, lo: int, end: int) -> bool:
    """Whether a string from a guessed opening quote is followed by what may follow a string."""
    i = end
    while s.need(i) and s.byte(i) in b" \t\r\n":
        i += 1
    return not s.need(i) or s.byte(i) in b":,}]"


def parse_feature(s: Source, lo: int, end: int, bare: bool) -> dict | None:
    """The object as a feature; bare geometries count as records only outside any collection."""
    text = s.text(lo, end)
    if b'"type"' not in text and b"\\u" not in text:
        return None
    try:
        d = json.loads(text)
    except (ValueError, UnicodeDecodeError):
        return None
    return as_feature(d) if bare or d.get("type") == "Feature" else None


def row(d: dict) -> tuple:
    try:
        g = G.from_geojson(d.get("geometry"))
    except (KeyError, TypeError, ValueError, IndexError):
        g = None
    p = {k: None if v is None else v if isinstance(v, str) else json.dumps(v) for k, v in (d.get("properties") or {}).items()}
    if "id" in d and "id" not in p:
        p["id"] = str(d["id"])
    if g is None:
        return (None, None, None, None, None, 0, p)
    box = g.box() or (None,) * 4
    return (G.to_wkb(g), *box, g.npoints(), p)


COLUMNS = (("geom", pa.binary()), *((c, pa.float64()) for c in ("x0", "y0", "x1", "y1")), ("npts", pa.int32()), ("properties", pa.map_(pa.string(), pa.string())))


def record_batches(rows: Iterator[tuple], size: int = 2000) -> Iterator[pa.RecordBatch]:
    """Feature rows as Arrow batches."""
    while held := list(itertools.islice(rows, size)):
        columns = [list(c) for c in zip(*held)]
        columns[6] = [list(p.items()) for p in columns[6]]
        yield pa.record_batch([pa.array(c, kind) for c, (_, kind) in zip(columns, COLUMNS)], names=[n for n, _ in COLUMNS])


BOUNDS = {"x0": 1, "y0": 2, "x1": 3, "y1": 4}  # places of the box columns in a row


def box_tests(filters) -> list:
    """Comparisons of box columns with numbers, as tests on a row; everything else stays with Spark."""
    import operator

    kinds = {"LessThan": operator.lt, "LessThanOrEqual": operator.le, "GreaterThan": operator.gt, "GreaterThanOrEqual": operator.ge}
    out = []
    for f in filters:
        test = kinds.get(type(f).__name__)
        if test and len(f.attribute) == 1 and f.attribute[0] in BOUNDS and isinstance(f.value, (int, float)):
            out.append((BOUNDS[f.attribute[0]], test, f.value))
    return out


def passes(r: tuple, tests: list) -> bool:
    return all(r[i] is not None and test(r[i], v) for i, test, v in tests)


class GeoJsonSource(DataSource):
    @classmethod
    def name(cls):
        return "stx_geojson"

    def schema(self):
        return FEATURE

    def reader(self, schema):
        return PushedGeoJsonReader(self.options) if self.options.get("pushdown") == "true" else GeoJsonReader(self.options)

    def writer(self, schema, overwrite):
        return GeoJsonWriter(self.options, schema)


class GeoJsonReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.split = options["path"], int(options.get("split_bytes", 128 << 20))
        self.states = options.get("states")

    def partitions(self):
        """Ranges, each with its own start state: tasks get theirs alone, and the file of states stays behind."""
        parts = ranges(self.path, self.split, (".geojson", ".json", ".gz", ".bz2"))
        states = json.loads(whole(self.states)) if self.states else {}
        for r in parts:
            state = states.get(f"{r.path}@{r.lo}")
            r.in_string, r.depth, r.escaped = state or (None, None, False)
        return parts or [Range(self.path, 0, 0, 0)]

    def read(self, part):
        return record_batches(self.rows(part))

    def rows(self, part):
        if part.lo == part.hi:
            return
        if part.path.endswith(".gz"):
            data = whole(part.path)
            s, lo, hi, state, depth = Source(iter([data])), 0, len(data), False, 0
        elif part.path.endswith(".bz2"):
            yield from self.read_blocks(part)
            return
        else:
            r = Reader(part.path)
            s = Source((r.at(at, STEP) for at in range(part.lo, part.size, STEP)), part.lo)
            lo, hi = part.lo, part.hi
            state, depth = (False, 0) if not lo else (part.in_string, part.depth)
        for f in features(s, lo, hi, state, depth, part.escaped):
            yield row(f)

    def read_blocks(self, part):
        """Records whose brace lies in an owned block; the blocks after are read for a record's tail."""
        own = 0
        chunks = bz2_blocks(part.path, part.lo, part.hi)
        held = []
        for owned, text in chunks:
            if not owned:
                held.append(text)
                break
            own += len(text)
            held.append(text)
        if not own:
            return

        def feed():
            yield from held
            for _, text in chunks:
                yield text

        first = part.lo == 0
        for f in features(Source(feed()), 0, own, False if first else None, 0 if first else None):
            yield row(f)


class PushedGeoJsonReader(GeoJsonReader):
    """Drops rows outside a pushed box before they leave the task; the filters stay in the plan as well.

    Spark takes a reader of this kind only where spark.sql.python.filterPushdown.enabled is set.
    """

    def pushFilters(self, filters):  # noqa: N802
        filters = list(filters)
        self.tests = box_tests(filters)
        yield from filters

    def rows(self, part):
        tests = getattr(self, "tests", [])
        return (r for r in super().rows(part) if passes(r, tests))


class GeoJsonWriter(DataSourceWriter):
    """A valid document for each partition; files appear whole."""

    def __init__(self, options, schema):
        self.path, self.lines, self.names = options["path"], options.get("lines", "false") == "true", schema.fieldNames()

    def write(self, rows):
        from pyspark import TaskContext

        ctx = TaskContext.get()
        name = f"part-{ctx.partitionId():05d}.geojson"
        system, p = locate(self.path)
        system.create_dir(p, recursive=True)
        hidden = f"{p}/.{name}.{ctx.taskAttemptId()}"
        at = self.names.index("geom")
        with system.open_output_stream(hidden) as f:
            f.write(b"" if self.lines else b'{"type":"FeatureCollection","features":[')
            first = True
            for r in rows:
                props = {n: v for n, v in zip(self.names, r) if n != "geom"}
                if isinstance(props.get("properties"), dict):
                    props = props.pop("properties") | props
                g = None if r[at] is None else G.to_geojson(G.from_wkb(r[at]))
                text = json.dumps({"type": "Feature", "geometry": g, "properties": props}, separators=(",", ":"), default=str)
                f.write((b"" if first else b"\n" if self.lines else b",\n") + text.encode())
                first = False
            f.write(b"\n" if self.lines else b"]}\n")
        return Written(name, hidden)

    def commit(self, messages):
        system, p = locate(self.path)
        for m in messages:
            if m:
                system.move(m.hidden, f"{p}/{m.name}")

    def abort(self, messages):
        system, _ = locate(self.path)
        for m in messages:
            if m:
                system.delete_file(m.hidden)


class Written(WriterCommitMessage):
    def __init__(self, name, hidden):
        self.name, self.hidden = name, hidden


def true_states(spark: SparkSession, path: str, split: int) -> dict[str, list]:
    """Start state and depth of every range: one small row a range comes back, and they are composed in order."""
    parts = [r for r in ranges(path, split, (".geojson", ".json")) if not r.path.endswith((".gz", ".bz2"))]
    if not parts:
        return {}
    rows = spark.createDataFrame([(r.path, r.lo, r.hi) for r in parts], "path string, lo long, hi long").repartition(len(parts))

    def run(batches):
        import pandas as pd

        for b in batches:
            out = [transition(p, lo, hi) for p, lo, hi in zip(b.path, b.lo, b.hi)]
            yield pd.DataFrame({"path": b.path, "lo": b.lo, "ends": [json.dumps(x) for x in out]})

    found = {(r.path, r.lo): json.loads(r.ends) for r in rows.mapInPandas(run, "path string, lo long, ends string").collect()}
    states, now = {}, None
    for r in parts:
        if r.lo == 0:
            now = (False, False, 0)
        states[f"{r.path}@{r.lo}"] = [now[0], now[2], now[1] and now[0]]
        s, e, d = found[r.path, r.lo][0 if not now[0] else 2 if now[1] else 1]
        now = (s, e, now[2] + d)
    return states


def stored_states(spark: SparkSession, states: dict[str, list]) -> str:
    """A file of the states: with very many ranges they are too long for an option of the plan."""
    from stx.session import scratch

    folder = scratch(spark, "states")
    system, p = locate(folder)
    system.create_dir(p, recursive=True)
    with system.open_output_stream(f"{p}/states.json") as f:
        f.write(json.dumps(states).encode())
    return f"{folder}/states.json"


def read_geojson(spark: SparkSession, path: str, *, split_bytes: int = 128 << 20, mode: str = "auto", schema: str | None = None) -> DataFrame:
    """Features as rows: geom, its box, npts, and properties (a map, or columns of `schema`).

    Modes: speculative, exact, lines; auto is exact where a file has more than one range.
    """
    if mode == "lines":
        out = read_lines(spark, path)
    else:
        spark.dataSource.register(GeoJsonSource)
        reader = spark.read.format("stx_geojson").option("path", path).option("split_bytes", split_bytes)
        reader = reader.option("pushdown", spark.conf.get("spark.sql.python.filterPushdown.enabled", "false"))
        if mode in ("exact", "auto") and any(size > split_bytes for _, size in list_files(path, (".geojson", ".json"))):
            reader = reader.option("states", stored_states(spark, true_states(spark, path, split_bytes)))
        out = reader.load()
    if schema:
        typed = T._parse_datatype_string(schema)
        out = out.select("*", *[F.col("properties")[f.name].cast(f.dataType).alias(f.name) for f in typed.fields]).drop("properties")
    return out


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    """Baseline form: one record a line; Hadoop's codecs split bzip2."""
    text = spark.read.text(path).where(F.col("value").startswith("{"))

    def run(batches):
        for b in batches:
            yield from record_batches(row(f) for v in b.column(0).to_pylist() if (f := as_feature(json.loads(v.rstrip().rstrip(",")))) is not None)

    return text.mapInArrow(run, FEATURE)


def write_geojson(df: DataFrame, path: str, lines: bool = False) -> None:
    df.sparkSession.dataSource.register(GeoJsonSource)
    df.write.format("stx_geojson").option("path", path).option("lines", str(lines).lower()).mode("append").save()
