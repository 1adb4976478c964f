"""Files of our own formats, in any store that pyarrow's file systems open."""

from __future__ import annotations

import uuid

from pyarrow import fs


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    """The file system of a path or URI, and the path inside it."""
    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    if uri.startswith("file:") and not uri.startswith("file://"):
        uri = "file://" + uri[5:]
    return fs.FileSystem.from_uri(uri)


def put(uri: str, data: list[bytes]) -> None:
    """Write a file under a name of its own, then move it: a retried task replaces it whole."""
    store, path = opened(uri)
    folder = path.rsplit("/", 1)[0]
    store.create_dir(folder, recursive=True)
    own = f"{folder}/.{uuid.uuid4().hex}"
    with store.open_output_stream(own) as out:
        for part in data:
            out.write(part)
    store.move(own, path)
