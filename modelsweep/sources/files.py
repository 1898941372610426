"""Whole files in the shared folder, written and read by tasks and the driver alike."""

from __future__ import annotations

import uuid


def at(uri: str):
    """(pyarrow file system, path) of a URI."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else f"file://{uri.removeprefix('file:')}")


def put(uri: str, data: bytes) -> None:
    """Write under a name of its own, then move: a task that runs twice leaves one whole file."""
    store, path = at(uri)
    store.create_dir(path.rpartition("/")[0], recursive=True)
    part = f"{path}.{uuid.uuid4().hex}.part"
    with store.open_output_stream(part, compression=None) as out:
        out.write(data)
    store.move(part, path)


def size(uri: str) -> int:
    store, path = at(uri)
    return store.get_file_info(path).size or 0


def get(uri: str) -> bytes:
    store, path = at(uri)
    with store.open_input_stream(path, compression=None) as f:
        return f.read()
