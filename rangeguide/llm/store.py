"""Arrays as files in the shared folder, mapped into memory by workers.

This module travels to workers, so it knows nothing of sessions.
"""

from __future__ import annotations

import os
import tempfile
import uuid
from collections import OrderedDict

import numpy as np
from pyarrow import fs as pafs

from .words import process_cache

CACHE_BYTES = 1 << 30  # of a worker process


def fresh_name(stem: str) -> str:
    return f"{stem}-{uuid.uuid4().hex[:12]}"


class Store:
    """Arrays under a folder that every executor reaches.

    A worker process keeps at most CACHE_BYTES of them open (the last one always); where the folder cannot be
    mapped, a file is copied to the worker's disk and unlinked at once, so what a worker holds on disk has the same bound.
    """

    def __init__(self, uri: str):
        self.uri = uri

    def _place(self) -> tuple[pafs.FileSystem, str]:
        return pafs.FileSystem.from_uri(self.uri)

    def write(self, name: str, array: np.ndarray) -> None:
        """Under a passing name first, so that a task run twice leaves one whole file."""
        fs, base = self._place()
        fs.create_dir(base, recursive=True)
        passing = f"{base}/.{fresh_name(name)}"
        with fs.open_output_stream(passing) as out:
            out.write(np.ascontiguousarray(array).tobytes())
        fs.move(passing, f"{base}/{name}")

    def _open(self, name: str, dtype: np.dtype) -> np.ndarray:
        fs, base = self._place()
        path = f"{base}/{name}"
        info = fs.get_file_info(path)
        if info.type == pafs.FileType.NotFound or info.size == 0:
            return np.zeros(0, dtype)
        if isinstance(fs, pafs.LocalFileSystem):
            return np.memmap(path, dtype=dtype, mode="r")
        handle, local = tempfile.mkstemp(prefix="rangeguide-store-")
        try:
            with os.fdopen(handle, "wb") as out, fs.open_input_stream(path) as source:
                while part := source.read(8 << 20):
                    out.write(part)
            return np.memmap(local, dtype=dtype, mode="r")
        finally:
            os.unlink(local)

    def read(self, name: str, dtype: np.dtype) -> np.ndarray:
        held = process_cache().setdefault("mapped", OrderedDict())
        key = (self.uri, name)
        if key in held:
            held.move_to_end(key)
        else:
            held[key] = self._open(name, dtype)
            while len(held) > 1 and sum(a.nbytes for a in held.values()) > CACHE_BYTES:
                held.popitem(last=False)
        return held[key]
