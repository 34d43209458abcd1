"""Files that executors write to and read from the shared folder, on any file system pyarrow knows."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyarrow import fs

RETRIES = 4


def place(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri) if ":/" in uri else (fs.LocalFileSystem(), uri)


def retried(step: Callable[[], object], tries: int = RETRIES):
    """step's result; I/O errors and failed checks are tried again after a growing pause."""
    for n in range(tries):
        try:
            return step()
        except (OSError, ValueError):
            if n == tries - 1:
                raise
            time.sleep(0.05 * 4**n)


def read_range(uri: str, offset: int, size: int) -> bytes:
    system, path = place(uri)
    with system.open_input_file(path) as f:
        got = f.read_at(size, offset)
    if len(got) != size:
        raise OSError(f"{uri}: {len(got)} of {size} bytes at {offset}")
    return got


def read_all(uri: str) -> bytes:
    system, path = place(uri)
    with system.open_input_stream(path) as f:
        return f.read()


def open_new(uri: str):
    system, path = place(uri)
    system.create_dir(path.rpartition("/")[0], recursive=True)
    return system.open_output_stream(path)
