"""Files that tasks write to and read from a shared folder, through any file system Arrow knows."""

from __future__ import annotations

import uuid

from pyarrow import fs as pafs
from pyspark.sql import SparkSession

from stx.llm.common import shared_dir


def new_folder(spark: SparkSession, kind: str, parent: str | None = None) -> str:
    """A fresh folder in the shared one, as a URI."""
    base = parent or shared_dir(spark)
    folder = f"{base.rstrip('/')}/{kind}-{uuid.uuid4().hex}"
    system, path = locate(folder)
    system.create_dir(path, recursive=True)
    return folder


def locate(uri: str):
    return pafs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("/") else uri.replace("file:", "file://", 1))


def put(folder: str, name: str, content: bytes) -> None:
    """Whole or not at all: a reader never sees part of a file, and a repeated task writes the same again."""
    system, path = locate(folder)
    hidden = f"{path}/.{name}.{uuid.uuid4().hex}"
    with system.open_output_stream(hidden) as out:
        out.write(content)
    system.move(hidden, f"{path}/{name}")


def remove(folder: str) -> None:
    """A folder of one's own that is not needed any more."""
    system, path = locate(folder)
    system.delete_dir(path)
