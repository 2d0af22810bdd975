"""The pyarrow file system of a Spark path."""

from __future__ import annotations

from urllib.parse import urlsplit


def file_system(uri: str):
    """File system and inner path of a local, HDFS or object-store path."""
    from pyarrow import fs

    parts = urlsplit(uri)
    if parts.scheme in ("", "file"):
        return fs.LocalFileSystem(), parts.path
    return fs.FileSystem.from_uri(uri.replace("s3a://", "s3://", 1))
