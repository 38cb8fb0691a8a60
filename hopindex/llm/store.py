"""Arrays in the shared folder, for what every task must see and no task can hold for the others."""

from __future__ import annotations

import os
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
import pyarrow.fs
import xxhash


class Store:
    """Arrays in the shared folder: mapped where it is a mounted path, read through Arrow where it isn't."""

    def __init__(self, uri: str):
        parsed = urlparse(uri)
        self.uri, self.path = uri, parsed.path if parsed.scheme in ("", "file") else None

    def write(self, name: str, array: np.ndarray) -> None:
        """A retried task writes the same file again; a reader never sees a part of it."""
        if self.path is None:
            fs, base = pa.fs.FileSystem.from_uri(self.uri)
            fs.create_dir(base, recursive=True)
            with fs.open_output_stream(f"{base}/{name}") as f:
                f.write(array.tobytes())
            return
        os.makedirs(self.path, exist_ok=True)
        part = f"{self.path}/.{name}.{os.getpid()}.{xxhash.xxh64_hexdigest(os.urandom(8))}"
        array.tofile(part)
        os.replace(part, f"{self.path}/{name}")

    def has(self, name: str) -> bool:
        if self.path is None:
            fs, base = pa.fs.FileSystem.from_uri(self.uri)
            return fs.get_file_info(f"{base}/{name}").type == pa.fs.FileType.File
        return os.path.exists(f"{self.path}/{name}")

    def read(self, name: str, dtype) -> np.ndarray:
        if self.path is None:
            fs, base = pa.fs.FileSystem.from_uri(self.uri)
            with fs.open_input_file(f"{base}/{name}") as f:
                return np.frombuffer(f.read(), dtype)
        path = f"{self.path}/{name}"
        return np.memmap(path, dtype, "r") if os.path.getsize(path) else np.zeros(0, dtype)
