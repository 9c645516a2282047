"""Byte ranges of files, listed by Spark and read through any file system Arrow knows, with the
decompression that a range allows: whole files for gzip and zip, single blocks for bzip2."""

from __future__ import annotations

import bz2
import gzip
from dataclasses import dataclass

import pyarrow.fs as pafs
from pyspark.sql.datasource import InputPartition

MAGIC, END = 0x314159265359, 0x177245385090


def locate(uri: str):
    if "://" not in uri and not uri.startswith("/"):
        import os

        uri = os.path.abspath(uri)
    return pafs.FileSystem.from_uri(uri)


def list_files(path: str, suffixes: tuple[str, ...] = ()) -> list[tuple[str, int]]:
    """Files of a path: one file, or all below a folder that end with one of the suffixes."""
    system, p = locate(path)
    info = system.get_file_info(p)
    prefix = path[: len(path) - len(p)] if path.endswith(p) else ""
    if info.type == pafs.FileType.File:
        return [(path, info.size)]
    if info.type == pafs.FileType.NotFound:
        raise FileNotFoundError(path)
    found = system.get_file_info(pafs.FileSelector(p, recursive=True))
    return sorted((prefix + f.path, f.size) for f in found if f.is_file and not f.base_name.startswith(("_", ".")) and (not suffixes or f.base_name.lower().endswith(suffixes)))


@dataclass
class Range(InputPartition):
    path: str
    lo: int
    hi: int
    size: int
    depth: int | None = None
    in_string: bool | None = None
    escaped: bool = False


def ranges(path: str, split: int, suffixes: tuple[str, ...] = ()) -> list[Range]:
    out = []
    for f, size in list_files(path, suffixes):
        step = size if f.endswith((".gz", ".zip", ".kmz")) else split
        out += [Range(f, lo, min(lo + step, size), size) for lo in range(0, size, max(1, step))]
    return out


class Reader:
    """Random reads of one file."""

    def __init__(self, path: str):
        system, p = locate(path)
        self.file, self.size = system.open_input_file(p), system.get_file_info(p).size

    def at(self, lo: int, n: int) -> bytes:
        return self.file.read_at(min(n, max(0, self.size - lo)), lo) if lo < self.size else b""


def whole(path: str) -> bytes:
    r = Reader(path)
    data = r.at(0, r.size)
    return gzip.decompress(data) if path.endswith(".gz") else bz2.decompress(data) if path.endswith(".bz2") else data


# bzip2 blocks, found at any bit


def find_marks(data: bytes, base: int = 0) -> list[int]:
    """Bit offsets of block marks in data."""
    out = []
    for shift in range(8):
        # the mark's bytes in the middle are whole bytes at every shift
        pattern = (MAGIC << (8 - shift)).to_bytes(7, "big") if shift else MAGIC.to_bytes(6, "big")
        inner = pattern[1:-1] if shift else pattern
        at = data.find(inner)
        while at >= 0:
            start = (at - 1) * 8 + shift if shift else at * 8
            if start >= 0 and bits(data, start, 48) == MAGIC:
                out.append(base * 8 + start)
            at = data.find(inner, at + 1)
    return sorted(out)


def bits(data: bytes, start: int, n: int) -> int:
    lo, hi = start // 8, (start + n + 7) // 8
    if hi > len(data):
        return -1
    return (int.from_bytes(data[lo:hi], "big") >> (hi * 8 - start - n)) & ((1 << n) - 1)


def one_block(data: bytes, start: int, stop: int, level: bytes) -> bytes | None:
    """The block between two bit offsets, as a stream of its own; None if it does not check."""
    crc = bits(data, start + 48, 32)
    n = stop - start
    value = (int.from_bytes(data[start // 8 : (stop + 7) // 8], "big") >> ((8 - stop % 8) % 8)) & ((1 << n) - 1)
    tail = (value << 80) | (END << 32) | crc
    pad = (8 - (n + 80) % 8) % 8
    body = (tail << pad).to_bytes((n + 80 + pad) // 8, "big")
    try:
        return bz2.decompress(b"BZh" + level + body)
    except (OSError, ValueError, EOFError):
        return None


def bz2_blocks(path: str, lo: int, hi: int, step: int = 1 << 20):
    """Decompressed blocks whose first byte lies in [lo, hi), then those after it, on demand.

    Yields (owned, bytes). A mark that occurs inside a block by chance fails the block's own check and
    is passed over.
    """
    r = Reader(path)
    level, at = r.at(3, 1), lo
    data, base, marks = b"", lo, []
    done = False

    def more() -> bool:
        nonlocal data, at
        chunk = r.at(at, step)
        if not chunk:
            return False
        fresh = max(0, len(data) - 7)
        data += chunk
        at += len(chunk)
        seen = set(marks)
        marks.extend(m for m in find_marks(data[fresh:], base + fresh) if m not in seen)
        return True

    more()
    i = 0
    while True:
        while i + 1 >= len(marks) and more():
            pass
        if i >= len(marks):
            return
        start = marks[i]
        if start // 8 >= hi and not done:
            done = True
        ends = marks[i + 1 :]
        text, used = None, None
        for k, stop in enumerate([*ends, None]):
            if stop is None:
                while more():
                    pass
                stop = end_mark(data) + base * 8 if end_mark(data) >= 0 else None
                if stop is None:
                    return
            text = one_block(data, start - base * 8, stop - base * 8, level)
            if text is not None:
                used = k + 1
                break
        if text is None:
            i += 1
            continue
        yield start // 8 < hi, text
        i += used
        if start // 8 - base > 4 * step:  # what lies behind is not needed any more
            drop = start // 8 - base
            data, base = data[drop:], base + drop


def end_mark(data: bytes) -> int:
    """Bit offset of the mark that closes a stream, in the last bytes."""
    n = len(data) * 8
    for start in range(n - 80, max(-1, n - 96), -1):
        if start >= 0 and bits(data, start, 48) == END:
            return start
    return -1

