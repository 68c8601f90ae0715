"""Binary files on the shared folder, read and written by Python workers."""

from __future__ import annotations

import re
import uuid


def filesystem(uri: str):
    """(pyarrow filesystem, path in it) of a Hadoop-style URI or plain path."""
    from pyarrow import fs

    uri = re.sub(r"^file:/+", "file:///", uri)
    if "://" not in uri:
        return fs.LocalFileSystem(), uri
    return fs.FileSystem.from_uri(uri)


def write_whole(folder: str, stem: str, chunks) -> str:
    """Write a new file under ``folder`` and return its URI.

    Each attempt of a task takes a name of its own, so that a retried or speculative task can't
    disturb a file that a committed manifest already names.
    """
    uri = f"{folder}/{stem}-{uuid.uuid4().hex}"
    system, path = filesystem(uri)
    with system.open_output_stream(path, compression=None) as out:
        for chunk in chunks:
            out.write(chunk)
    return uri


def open_input(uri: str):
    system, path = filesystem(uri)
    return system.open_input_file(path)


def read_whole(uri: str) -> bytes:
    with open_input(uri) as f:
        return f.readall()
