"""Whole files in the shared folder, written and read by tasks.

A file appears under its name only when it is complete, so a task that is run again
(a lost executor, speculation) leaves the same file.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Callable
from typing import BinaryIO

from pyarrow import fs


def open_store(uri: str) -> tuple[fs.FileSystem, str]:
    """The store of ``uri``; Spark writes local ones as file:/path."""
    return fs.FileSystem.from_uri("file://" + uri[5:] if uri.startswith("file:/") and not uri.startswith("file://") else uri)


def make_folder(uri: str) -> None:
    store, path = open_store(uri)
    store.create_dir(path, recursive=True)


def write_file(uri: str, fill: Callable[[BinaryIO], None]) -> None:
    store, path = open_store(uri)
    store.create_dir(os.path.dirname(path), recursive=True)
    part = f"{os.path.dirname(path)}/_{uuid.uuid4().hex}"
    with store.open_output_stream(part) as out:
        fill(out)
    if store.get_file_info(path).type != fs.FileType.NotFound:  # of an earlier attempt of this task; not every store renames onto a file
        store.delete_file(path)
    store.move(part, path)


def read_file(uri: str) -> bytes:
    store, path = open_store(uri)
    with store.open_input_stream(path) as f:
        return f.read()


def read_range(uri: str, start: int, length: int) -> bytes:
    store, path = open_store(uri)
    with store.open_input_file(path) as f:
        return f.read_at(length, start)
