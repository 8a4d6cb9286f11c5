"""Files in the shared folder, from Python tasks: create, and read by byte range.

Any file system that pyarrow knows by URI is served (``file://``, ``hdfs://``,
``s3://``, ``gs://``); a plain path is local.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from functools import wraps

import pyarrow as pa
from pyarrow import fs


def tidy(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """Wraps a task's function: at its end the worker gives freed memory back, since
    workers live on and several share an executor's memory."""

    @wraps(run)
    def wrapped(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim:
                trim(0)

    return wrapped


def free_name(taken: list[str], stem: str) -> str:
    """A column name that begins with ``stem`` and that no column of ``taken`` has."""
    have, name = {c.lower() for c in taken}, f"_{stem}"
    while name.lower() in have:
        name += "_"
    return name


class _Reader:
    def __init__(self, stream, size: int):
        self.stream, self.size = stream, size

    def read_at(self, offset: int, length: int) -> bytes:
        self.stream.seek(offset)
        return self.stream.read(length)

    def __enter__(self):
        return self

    def __exit__(self, *exc):
        self.stream.close()


class Store:
    def __init__(self, system: fs.FileSystem, scheme: str):
        self.system, self.scheme = system, scheme

    def _path(self, uri: str) -> str:
        return fs.FileSystem.from_uri(uri)[1]

    def create(self, uri: str):
        path = self._path(uri)
        self.system.create_dir(path.rpartition("/")[0], recursive=True)
        return self.system.open_output_stream(path)

    def reader(self, uri: str) -> _Reader:
        path = self._path(uri)
        return _Reader(self.system.open_input_file(path), self.system.get_file_info(path).size)


def open_store(uri: str) -> Store:
    system, _ = fs.FileSystem.from_uri(uri)
    return Store(system, uri.partition("://")[0])
