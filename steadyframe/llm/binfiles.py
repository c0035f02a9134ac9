"""Flat binary files in a store that executors share, by whole writes and ranged reads."""

from __future__ import annotations

import os
import uuid

import numpy as np
from pyarrow import fs


def store(uri: str) -> tuple[fs.FileSystem, str]:
    """File system and path of a URI; a plain path is local."""
    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), os.path.abspath(uri)
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return fs.FileSystem.from_uri(uri)


class Part:
    """A new file of this task attempt; a retry writes under another name, so no reader sees half a file twice."""

    def __init__(self, folder: str, task: int, kind: str) -> None:
        self.uri = f"{folder.rstrip('/')}/{kind}-{task:06d}-{uuid.uuid4().hex}.bin"
        where, path = store(self.uri)
        where.create_dir(os.path.dirname(path), recursive=True)
        self.stream = where.open_output_stream(path, buffer_size=1 << 20)
        self.size = 0

    def write(self, data: bytes | memoryview) -> None:
        self.stream.write(data)
        self.size += len(data)

    def close(self) -> None:
        self.stream.close()


def read_range(uri: str, offset: int, length: int) -> bytes:
    where, path = store(uri)
    with where.open_input_file(path) as f:
        return f.read_at(length, offset)


def fitting(ids: np.ndarray, dtype: str) -> np.ndarray:
    """Ids as ``dtype``; an id that it cannot hold is an error and never another id."""
    if len(ids) and int(ids.max()) > np.iinfo(dtype).max:
        raise ValueError(f"id {int(ids.max())} does not fit {np.dtype(dtype).name}")
    return ids.astype(dtype)
