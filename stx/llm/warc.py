"""WARC archives with an index merged from sorted runs.

Each task writes its captures to gzip archives of bounded size, one member a record, and returns the
index of each archive as a run: its captures sorted by URL key and time. Runs are then merged:
splitters from a bounded sample of the runs' keys cut every run into the same key ranges, the pieces
of one range meet in one task, and a loser tree merges them, so that ranges in order hold globally
ordered capture histories. Splitters are whole (key, time, id) triples, so one URL of very many
captures is cut like any other stretch. The merged index is stored beside the archives; captures are
looked up and read back through it.

Captures of equal payloads of REVISIT_BYTES or more are stored once: the one of the largest id is a
response, the others revisit it, with the HTTP head of their own capture and no body. Which payloads
repeat comes from their digests alone, in a narrow aggregation; texts are not shuffled while that
table is small enough to broadcast.

Archives appear whole under fresh names and only those that a finished task returned are read, so a
lost or repeated task leaves no trace but an unread file.

Defined results: a null payload is empty; a null URL has an empty key; a null id is written as such,
never is what others revisit, and reads back as null; repeated rows of one id are written each;
equal keys and times go by id; an empty table writes nothing and gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from bisect import bisect_left
from collections.abc import Iterator
from datetime import datetime, timedelta, timezone
from urllib.parse import quote, urlsplit

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.llm.common import cut, join_small, map_batches
from stx.llm.files import locate, new_folder, put

REVISIT_BYTES, ARCHIVE_BYTES, RANGE_ENTRIES, SAMPLE_KEYS, TASKS, INDEX = 1000, 16 << 20, 50_000, 100_000, 20_000, "index"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
EPOCH = datetime(2024, 1, 1, tzinfo=timezone.utc)
ENTRY = "url_key string, stamp long, id long, file string, offset long, length long"


def url_key(url: str | None) -> str:
    """Host labels from the right, then path and query: captures of a site sort together."""
    parts = urlsplit(url or "") if url and "[" not in url else urlsplit("")
    host = (parts.hostname or "").removeprefix("www.")
    tail = (parts.path or "/") + (f"?{parts.query}" if parts.query else "")
    return f"{','.join(reversed(host.split('.')))}){tail.lower()}" if host else (url or "").lower()


def record(kind: str, headers: dict[str, str], block: bytes) -> bytes:
    """One gzip member."""
    head = "".join(f"{k}: {v}\r\n" for k, v in {"WARC-Type": kind, **headers, "Content-Length": str(len(block))}.items())
    squeeze = zlib.compressobj(4, zlib.DEFLATED, 31)
    return squeeze.compress(f"WARC/1.1\r\n{head}\r\n".encode() + block + b"\r\n\r\n") + squeeze.flush()


def name_of(id: int | None) -> str:
    return f"<urn:page:{'none' if id is None else id}>"


def id_of(name: str) -> int | None:
    inner = name.strip("<>").rpartition(":")[2]
    return None if inner == "none" else int(inner)


def capture(id: int | None, url: str | None, payload: bytes, stamp: int, refers_to: int | None) -> bytes:
    headers = {"WARC-Record-ID": name_of(id), "WARC-Target-URI": quote(url or "", safe=":/?#[]@!$&'()*+,;=%~"), "WARC-Date": (EPOCH + timedelta(seconds=stamp)).strftime("%Y-%m-%dT%H:%M:%SZ")}
    headers |= {"WARC-Payload-Digest": "sha1:" + base64.b32encode(hashlib.sha1(payload).digest()).decode(), "Content-Type": "application/http; msgtype=response"}
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    if refers_to is None:
        return record("response", headers, head + payload)
    return record("revisit", headers | {"WARC-Profile": PROFILE, "WARC-Refers-To": name_of(refers_to)}, head)


def parse(member: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of one record."""
    data = zlib.decompress(member, 31)
    head, _, rest = data.partition(b"\r\n\r\n")
    headers = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    return headers, rest[: int(headers["Content-Length"])]


def scan(folder: str, name: str) -> Iterator[tuple[dict[str, str], bytes]]:
    """All records of an archive in order, without an index."""
    system, path = locate(folder)
    with system.open_input_stream(f"{path}/{name}", compression=None) as f:
        data = b""
        while chunk := f.read(1 << 20) or data:
            data = data + chunk if chunk is not data else data
            while data:
                member = zlib.decompressobj(31)
                member.decompress(data)
                if not member.eof:
                    break
                used = len(data) - len(member.unused_data)
                yield parse(data[:used])
                data = data[used:]
            if chunk is data:
                break


def describe(headers: dict[str, str], block: bytes) -> tuple[int | None, int, str, str, int | None]:
    """(id, payload_bytes, payload_digest, record_type, refers_to) of a capture."""
    head, _, payload = block.partition(b"\r\n\r\n")
    if headers["WARC-Type"] == "response":
        return id_of(headers["WARC-Record-ID"]), len(payload), hashlib.sha1(payload).hexdigest(), "response", None
    size = int(re.search(rb"Content-Length: (\d+)", head)[1])
    digest = base64.b32decode(headers["WARC-Payload-Digest"].partition(":")[2]).hex()
    return id_of(headers["WARC-Record-ID"]), size, digest, "revisit", id_of(headers["WARC-Refers-To"])


class LoserTree:
    """Merges sorted lists: inner nodes keep the loser of their match, the winner passes up."""

    def __init__(self, runs: list[list]):
        self.runs, self.at, k = runs, [0] * len(runs), len(runs)
        self.losers, winners = [0] * k, [0] * k + list(range(k))
        for node in range(k - 1, 0, -1):
            a, b = winners[2 * node], winners[2 * node + 1]
            winners[node], self.losers[node] = (a, b) if self.before(a, b) else (b, a)
        self.top = winners[1] if k > 1 else 0

    def before(self, a: int, b: int) -> bool:
        if self.at[a] == len(self.runs[a]):
            return False
        return self.at[b] == len(self.runs[b]) or (self.runs[a][self.at[a]], a) < (self.runs[b][self.at[b]], b)

    def __iter__(self) -> Iterator:
        k = len(self.runs)
        while k and self.at[self.top] < len(self.runs[self.top]):
            winner = self.top
            yield self.runs[winner][self.at[winner]]
            self.at[winner] += 1
            node = (winner + k) // 2
            while node:
                if self.before(self.losers[node], winner):
                    winner, self.losers[node] = self.losers[node], winner
                node //= 2
            self.top = winner


def order(e: tuple) -> tuple:
    """Sort key of an entry: URL key, time, id with null first."""
    return (e[0], e[1], e[2] is not None, e[2] or 0)


def write_archives(pages: DataFrame, folder: str, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Writes the archives; one row each: file and its sorted run of index entries."""
    payload = F.coalesce(F.col(html), F.lit(""))
    rows = pages.select(F.col(key).cast("long").alias("id"), F.col(url).alias("url"), payload.alias("payload"), F.sha1(payload.cast("binary")).alias("digest"))
    large = rows.where(F.octet_length("payload") >= REVISIT_BYTES).groupBy("digest").agg(F.max("id").alias("keeper"), F.count(F.lit(1)).alias("n"))
    shared = cut(large.where("n > 1 AND keeper IS NOT NULL").select("digest", "keeper"))
    marked = join_small(rows, shared, ["digest"]).select("id", "url", "payload", F.when(~F.col("id").eqNullSafe(F.col("keeper")), F.col("keeper")).alias("refers_to"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        body, size, entries = [], 0, []

        def close() -> pa.RecordBatch:
            name = f"captures-{uuid.uuid4().hex}.warc.gz"
            put(folder, name, b"".join(body))
            entries.sort(key=order)
            return pa.record_batch([pa.array([name]), *(pa.array([list(c)], pa.list_(t)) for c, t in zip(zip(*entries), kinds))], names=names)

        for b in batches:
            for n in range(b.num_rows):
                id, link, text, refers_to = (b.column(i)[n].as_py() for i in range(4))
                if not body:
                    body, size, entries = [record("warcinfo", {"WARC-Record-ID": f"<urn:uuid:{uuid.uuid4()}>", "Content-Type": "application/warc-fields"}, b"format: WARC File Format 1.1\r\n")], 0, []
                    size = len(body[0])
                stamp = (id or 0) % 1_000_000_000
                member = capture(id, link, text.encode("utf-8", "surrogatepass"), stamp, refers_to)
                entries.append((url_key(link), stamp, id, size, len(member)))
                body.append(member)
                size += len(member)
                if size >= ARCHIVE_BYTES:
                    yield close()
                    body = []
        if body:
            yield close()

    kinds = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]
    names = ["file", "url_key", "stamp", "id", "offset", "length"]
    return cut(map_batches(marked, run, "file string, url_key array<string>, stamp array<long>, id array<long>, offset array<long>, length array<long>"))


def merge_index(runs: DataFrame) -> DataFrame:
    """One globally ordered index: the entries with `range` and `pos`, their place in order."""
    total, files = runs.agg(F.coalesce(F.sum(F.size("url_key")), F.lit(0)), F.count(F.lit(1))).first()
    ranges = max(1, -(-total // RANGE_ENTRIES), min(files, runs.sparkSession.sparkContext.defaultParallelism))
    each = max(1, min(64, SAMPLE_KEYS // max(1, files)))
    picks = F.transform(F.sequence(F.lit(1), F.lit(each)), lambda i: F.floor((i * F.size("url_key") - 1) / each).cast("int") + 1)
    taken = runs.select(F.explode(picks).alias("i"), "url_key", "stamp", "id").select(F.element_at("url_key", F.col("i")), F.element_at("stamp", F.col("i")), F.element_at("id", F.col("i")))
    chance = min(1.0, SAMPLE_KEYS / max(1, files * each))
    taken = taken.where(F.pmod(F.xxhash64(*taken.columns), F.lit(1_000_000)) < int(chance * 1_000_000)) if chance < 1 else taken
    sample = sorted(order(tuple(r)) for r in taken.collect())  # about SAMPLE_KEYS keys at most
    splitters = sorted({sample[len(sample) * i // ranges] for i in range(1, ranges)}) if sample else []

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for n in range(b.num_rows):
                file, *columns = (b.column(i)[n].as_py() for i in range(6))
                entries = list(zip(*columns))
                keys = [order(e) for e in entries]
                edges = [0, *(bisect_left(keys, s) for s in splitters), len(entries)]
                for r, (lo, hi) in enumerate(zip(edges, edges[1:])):
                    if lo < hi:
                        yield pa.record_batch([pa.array([r], pa.int32()), pa.array([file]), *(pa.array([c[lo:hi]], t) for c, t in zip(columns, lists))], names=cut_names)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, pieces = None, []
        for b in batches:
            for n in range(b.num_rows):
                r, file, *columns = (b.column(i)[n].as_py() for i in range(7))
                if r != now:
                    if pieces:
                        yield merged(now, pieces)
                    now, pieces = r, []
                pieces.append([(order(e), file, e[3], e[4], e[2]) for e in zip(*columns)])
        if pieces:
            yield merged(now, pieces)

    def merged(r: int, pieces: list[list]) -> pa.RecordBatch:
        rows = [(k[0], k[1], id, file, offset, length, r, pos) for pos, (k, file, offset, length, id) in enumerate(LoserTree(pieces))]
        return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), flat)], names=out)

    runs = runs.select("file", "url_key", "stamp", "id", "offset", "length")
    cut_names = ["range", *runs.columns]
    lists = [pa.list_(pa.string()), *[pa.list_(pa.int64())] * 4]
    flat = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int32(), pa.int64()]
    out = ["url_key", "stamp", "id", "file", "offset", "length", "range", "pos"]
    pieces = map_batches(runs, split, "range int, file string, url_key array<string>, stamp array<long>, id array<long>, offset array<long>, length array<long>")
    tasks = min(ranges, TASKS)  # fixed: adaptive execution would join ranges by their few bytes
    return map_batches(pieces.repartitionById(tasks, F.pmod("range", F.lit(tasks)).cast("int")).sortWithinPartitions("range", "file"), merge, f"{ENTRY}, range int, pos long")


def store_index(index: DataFrame, folder: str) -> DataFrame:
    """The index as files beside the archives, one sorted stretch of ranges each; the stored rows."""
    path = f"{folder}/{INDEX}"
    index.write.mode("overwrite").parquet(path)
    return index.sparkSession.read.schema(index.schema).parquet(path)


def captures_of(spark: SparkSession, folder: str, url: str | None) -> DataFrame:
    """The stored index's entries of one URL, in order of time; files and row groups of other keys are not read."""
    return spark.read.parquet(f"{folder}/{INDEX}").where(F.col("url_key") == url_key(url)).orderBy("range", "pos")


def read_back(index: DataFrame, folder: str, tasks: int) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to) of every capture of the index.

    `tasks` follows the number of archives, not the index's size: a few bytes of index stand for a payload.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, path = locate(folder)
        now, stream = None, None
        for b in batches:
            rows = []
            for file, offset, length in zip(*(c.to_pylist() for c in b.columns)):
                if file != now:
                    if stream:
                        stream.close()
                    now, stream = file, system.open_input_file(f"{path}/{file}")
                rows.append(describe(*parse(stream.read_at(length, offset))))
            if rows:
                yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)
        if stream:
            stream.close()

    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    places = index.select("file", "offset", "length").repartition(max(1, min(tasks, TASKS)), "file").sortWithinPartitions("file", "offset")
    return map_batches(places, run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def archive_and_read(pages: DataFrame, folder: str | None = None) -> DataFrame:
    folder = folder or new_folder(pages.sparkSession, "warc")
    runs = write_archives(pages, folder)
    return read_back(store_index(merge_index(runs), folder), folder, runs.count())


SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT page_id, octet_length(encode(html))::BIGINT AS payload_bytes, sha1(html) AS payload_digest FROM p),
k AS (SELECT *, CASE WHEN payload_bytes >= 1000 THEN max(page_id) OVER (PARTITION BY payload_digest) END AS keeper FROM d)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN keeper IS NOT NULL AND page_id IS DISTINCT FROM keeper THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN page_id IS DISTINCT FROM keeper THEN keeper END AS refers_to
FROM k
"""
