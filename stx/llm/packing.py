"""Token ids packed into rows of one length, and written as binary files.

Each task encodes its documents whole, gathers blocks of BLOCK tokens, and packs a block by best fit
decreasing: the longest segment first, each into the open row with the least room that still holds
it, found in a segment tree over capacities. Documents longer than a row are split without loss into
full rows and a rest. There is no shuffle; a block is the largest thing that a task holds, next to one
document.

A block becomes three arrays in NumPy's own format: `ids` (rows x length, padded at the end),
`lengths` (cumulative segment lengths: for each row 0, the ends of its segments; rows one after the
other, with `rows` their starts) and `resets` (places in the flattened ids where positions begin at
0 again: the start of every segment and of every padding). Names depend on the input's partition
and block alone, files appear whole, so a task that runs twice leaves the same files.

Defined results: null and empty texts have one row with length 0 and no place; repeated rows repeat;
equal lengths go by order of arrival; an empty table writes nothing; a row's other columns stay out.
"""

from __future__ import annotations

import base64
import io
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from zlib import crc32

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stx.llm.common import map_batches

from stx.llm.files import locate, new_folder, put

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"  # of the public vocabulary
LENGTH, BLOCK = 2048, 4_000_000
BATCH_BYTES = 2_000_000


@dataclass(frozen=True)
class Vocabulary:
    ranks: tuple[tuple[bytes, int], ...]
    pattern: str = PATTERN

    @property
    def pad(self) -> int:
        return max(r for _, r in self.ranks) + 1


def load(path: str = VOCABULARY) -> Vocabulary:
    with open(path, "rb") as f:
        return Vocabulary(tuple((base64.b64decode(a), int(b)) for a, b in map(bytes.split, f)))


class Encoder:
    """Ids of whole texts."""

    def __init__(self, vocabulary: Vocabulary):
        import tiktoken

        known = tiktoken.Encoding("own", pat_str=vocabulary.pattern, mergeable_ranks=dict(vocabulary.ranks), special_tokens={})
        self.encode, self.to_numpy = known.encode_ordinary, known.encode_to_numpy

    def ids(self, texts: list[str | None]) -> list[np.ndarray]:
        return [self.to_numpy(t, disallowed_special=()) if t else np.empty(0, np.uint32) for t in texts]


class Room:
    """Open rows by the room they have left; a segment tree tells the least room that holds a length."""

    def __init__(self, length: int):
        self.leaves = 1 << length.bit_length()
        self.any = [0] * (2 * self.leaves)
        self.rows: list[list[int]] = [[] for _ in range(length + 1)]

    def add(self, room: int, row: int, step: int = 1) -> None:
        self.rows[room].append(row) if step > 0 else self.rows[room].pop()
        node = room + self.leaves
        while node:
            self.any[node] += step
            node >>= 1

    def take(self, length: int) -> tuple[int, int] | None:
        """(room, row) of the tightest row that holds the length; it is open no more."""
        node = length + self.leaves
        if not self.any[node]:
            while node > 1 and (node & 1 or not self.any[node + 1]):
                node >>= 1
            if node == 1:
                return None
            node += 1
            while node < self.leaves:
                node = 2 * node if self.any[2 * node] else 2 * node + 1
        room = node - self.leaves
        row = self.rows[room][-1]
        self.add(room, row, -1)
        return room, row


def best_fit(lengths: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Row and offset of each segment of 1 to `length`, and the number of rows."""
    row, offset, room, used = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64), Room(length), 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        left, r = room.take(n) or (length, used)
        used += r == used
        row[i], offset[i] = r, length - left
        if left > n:
            room.add(left - n, r)
    return row, offset, used


def arrays(segments: list[np.ndarray], row: np.ndarray, offset: np.ndarray, rows: int, length: int, pad: int) -> dict[str, np.ndarray]:
    ids = np.full((rows, length), pad, np.uint16 if pad < 1 << 16 else np.uint32)
    sizes = np.array([len(s) for s in segments])
    for s, r, o in zip(segments, row.tolist(), offset.tolist()):
        ids[r, o : o + len(s)] = s
    order = np.lexsort((offset, row))
    ends, counts = (offset + sizes)[order], np.bincount(row, minlength=rows)
    starts = np.cumsum(counts + 1) - (counts + 1)
    lengths = np.zeros(len(segments) + rows, np.int32)
    lengths[np.arange(len(segments)) + row[order] + 1] = ends
    fill = np.bincount(row, weights=sizes, minlength=rows).astype(np.int64)
    short = np.flatnonzero(fill < length)
    resets = np.sort(np.concatenate((row * length + offset, short * length + fill[short])))
    return {"ids": ids, "lengths": lengths, "rows": starts, "resets": resets}


def positions(resets: np.ndarray, shape: tuple[int, int]) -> np.ndarray:
    """Position ids of a block, from its resets."""
    at = np.arange(shape[0] * shape[1])
    return (at - resets[np.searchsorted(resets, at, side="right") - 1]).reshape(shape)


def read_array(folder: str, name: str) -> np.ndarray:
    system, path = locate(folder)
    with system.open_input_stream(f"{path}/{name}.npy") as f:
        return np.load(io.BytesIO(f.read()))


def pack_documents(docs: DataFrame, vocabulary: Vocabulary, *, length: int = LENGTH, block: int = BLOCK, folder: str | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Writes the packed files as the rows are read, and returns the place of every segment:

    doc_id, segment, start (in the document's ids), length, file, row, offset, ids_crc32.
    """
    folder, kind = folder or new_folder(docs.sparkSession, "packed"), dict(docs.dtypes)[key]
    schema = f"doc_id {kind}, segment int, start long, length int, file string, row long, offset int, ids_crc32 long"
    names = [c.split()[0] for c in schema.split(", ")]
    run = packer(folder, vocabulary, length, block, names)
    return map_batches(docs.select(F.col(key), F.col(text)), run, schema)


def packer(folder: str, vocabulary: Vocabulary, length: int, block: int, names: list[str]) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, number = Encoder(vocabulary), TaskContext.get().partitionId(), 0
        keys, held, tokens = [], [], 0
        for b in batches:
            sizes, lo = pc.fill_null(pc.binary_length(b.column(1)), 0).to_numpy(), 0
            while lo < b.num_rows:
                hi = max(lo + 1, lo + int(np.searchsorted(np.cumsum(sizes[lo:]), BATCH_BYTES)))
                keys.append(b.column(0).slice(lo, hi - lo))
                for ids in encoder.ids(b.column(1).slice(lo, hi - lo).to_pylist()):
                    held.append(ids)
                    tokens += len(ids)
                lo = hi
                if tokens >= block:
                    yield write(keys, held, f"{part:06d}-{number:04d}")
                    keys, held, tokens, number = [], [], 0, number + 1
        if held:
            yield write(keys, held, f"{part:06d}-{number:04d}")

    def write(keys: list[pa.Array], held: list[np.ndarray], name: str) -> pa.RecordBatch:
        sizes = np.array([len(x) for x in held])
        pieces = np.maximum(1, -(-sizes // length))
        doc = np.repeat(np.arange(len(held)), pieces)
        number = np.arange(len(doc)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        start = number * length
        segments = [held[d][s : s + length] for d, s in zip(doc.tolist(), start.tolist())]
        each = np.array([len(s) for s in segments])
        real = np.flatnonzero(each)
        row, offset, rows = best_fit(each[real], length)
        if rows:
            for kind, x in arrays([segments[i] for i in real.tolist()], row, offset, rows, length, vocabulary.pad).items():
                out = io.BytesIO()
                np.save(out, x)
                put(folder, f"{name}.{kind}.npy", out.getvalue())
        place = np.full(len(doc), -1)
        place[real] = np.arange(len(real))
        none = place < 0
        at = np.where(none, 0, place)
        row, offset = (np.append(x, 0)[at if len(x) else np.zeros(len(at), int)] for x in (row, offset))
        crc = [crc32(s.astype("<i4").tobytes()) for s in segments]
        columns = [pa.concat_arrays(keys).take(pa.array(doc)), pa.array(number, pa.int32()), pa.array(start), pa.array(each, pa.int32())]
        columns += [pa.array(np.where(none, None, name)), pa.array(row, mask=none), pa.array(offset.astype(np.int32), mask=none), pa.array(crc, pa.int64())]
        return pa.record_batch(columns, names=names)

    return run
