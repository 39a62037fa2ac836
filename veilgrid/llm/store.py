"""Raw files in the shared folder, written and read by executors: local paths directly, any other scheme through pyarrow's file systems."""

from __future__ import annotations

import os
import uuid
from contextlib import contextmanager
from urllib.parse import unquote, urlparse


def _fs(uri: str):
    import pyarrow.fs as pafs

    return pafs.FileSystem.from_uri(uri)


def local(uri: str) -> str | None:
    at = urlparse(uri)
    return unquote(at.path) if at.scheme in ("", "file") else None


@contextmanager
def writing(folder: str, suffix: str):
    """A new file (binary handle, its final uri). Each attempt of a task writes a file of its own, so a repeated task never mixes with a lost one; only
    files named in a committed manifest count. The file takes its name when it is complete."""
    name = f"{uuid.uuid4().hex}{suffix}"
    uri, path = f"{folder}/{name}", local(f"{folder}/{name}")
    if path is not None:
        os.makedirs(os.path.dirname(path), exist_ok=True)
        with open(path + ".part", "wb", buffering=1 << 20) as f:
            yield f, uri
        os.replace(path + ".part", path)
    else:
        fs, at = _fs(uri)
        fs.create_dir(at.rpartition("/")[0], recursive=True)
        with fs.open_output_stream(at, buffer_size=1 << 20) as f:
            yield f, uri


@contextmanager
def reading(uri: str):
    """A seekable binary handle."""
    path = local(uri)
    if path is not None:
        with open(path, "rb", buffering=1 << 20) as f:
            yield f
    else:
        fs, at = _fs(uri)
        with fs.open_input_file(at) as f:
            yield f
