"""Files in the shared folder, written and read from inside Python tasks.

A local or mounted folder is used through the operating system, so that files
can be memory-mapped; other stores go through pyarrow's file systems.
"""

from __future__ import annotations

import os
import uuid
from urllib.parse import urlparse

import numpy as np


def local_path(uri: str) -> str | None:
    """The path of a ``file:`` URI or plain path, else None."""
    parts = urlparse(uri)
    return parts.path if parts.scheme in ("", "file") else None


class Writer:
    """Writes a file under a name of this attempt and renames it when complete: retries and twins do no harm."""

    def __init__(self, uri: str):
        self.path, attempt = local_path(uri), uuid.uuid4().hex[:8]
        if self.path is None:
            from pyarrow import fs

            self.store, self.path = fs.FileSystem.from_uri(uri)
            self.temp = f"{self.path}.{attempt}.part"
            self.store.create_dir(os.path.dirname(self.path), recursive=True)
            self.out = self.store.open_output_stream(self.temp)
        else:
            self.store, self.temp = None, f"{self.path}.{attempt}.part"
            os.makedirs(os.path.dirname(self.path), exist_ok=True)
            self.out = open(self.temp, "wb")

    def write(self, data: bytes) -> None:
        self.out.write(data)

    def close(self) -> None:
        self.out.close()
        if self.store is None:
            os.replace(self.temp, self.path)
        else:
            self.store.move(self.temp, self.path)


def mapped(uri: str, dtype: str) -> np.ndarray:
    """A flat file as an array; memory-mapped wherever the store allows it."""
    path = local_path(uri)
    if path is None:
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(uri)
        with store.open_input_file(path) as f:
            return np.frombuffer(f.read(), dtype)
    return np.memmap(path, dtype, "r") if os.path.getsize(path) else np.zeros(0, dtype)
