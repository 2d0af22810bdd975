"""Reading and writing whole files of the shared folder from executors."""

from __future__ import annotations

import os
import uuid
from urllib.parse import urlsplit


def file_system(uri: str):
    """The pyarrow file system of a Spark path, and the path inside it."""
    from pyarrow import fs

    parts = urlsplit(uri)
    if parts.scheme in ("", "file"):
        return fs.LocalFileSystem(), parts.path
    return fs.FileSystem.from_uri(uri.replace("s3a://", "s3://", 1))


def put(uri: str, data: bytes) -> None:
    """Write a whole file under another name and move it into place, so that a retried task leaves one whole file."""
    store, path = file_system(uri)
    store.create_dir(os.path.dirname(path), recursive=True)
    part = f"{path}.{uuid.uuid4().hex}"
    with store.open_output_stream(part, compression=None) as out:
        out.write(data)
    store.move(part, path)


def get(uri: str, start: int = 0, size: int | None = None) -> bytes:
    """The bytes of a file, or ``size`` of them from ``start``."""
    store, path = file_system(uri)
    with store.open_input_file(path) as f:
        f.seek(start)
        return f.read() if size is None else f.read(size)


def exists(uri: str) -> bool:
    from pyarrow import fs

    store, path = file_system(uri)
    return store.get_file_info(path).type == fs.FileType.File


def delete(uri: str) -> None:
    store, path = file_system(uri)
    store.delete_file(path)
