"""Writing and reading single files of a shared folder from executors, whatever store it is in."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyarrow import fs


def store(uri: str) -> tuple[fs.FileSystem, str]:
    """The file system and path of a URI or plain path; Hadoop's ``file:/x`` is a local path too."""
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    if "://" not in uri:
        return fs.LocalFileSystem(), uri
    return fs.FileSystem.from_uri(uri)


@contextmanager
def replacing(uri: str) -> Iterator:
    """A stream to a temporary name that takes the place of ``uri`` when the block ends well.

    A task that is retried, or runs twice, writes its own temporary file, and the last to end replaces the file by
    one of equal content; a task that dies leaves only a temporary name that no manifest lists.
    """
    where, path = store(uri)
    folder, _, name = path.rpartition("/")
    where.create_dir(folder, recursive=True)
    temporary = f"{folder}/.{name}.{uuid.uuid4().hex}"
    with where.open_output_stream(temporary, compression=None) as out:
        yield out
    where.move(temporary, path)
