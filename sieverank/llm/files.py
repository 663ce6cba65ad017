"""Byte files in shared storage, opened from driver and executors alike."""

from __future__ import annotations

import uuid
from contextlib import contextmanager

from pyarrow import fs


def _open(uri: str) -> tuple[fs.FileSystem, str]:
    if "://" not in uri and uri.startswith("file:/"):
        uri = "file://" + uri[len("file:") :]
    return fs.FileSystem.from_uri(uri)


@contextmanager
def committed(uri: str):
    """An output stream whose file appears under ``uri`` only when complete.

    A task that is run again, or twice at once, replaces the file by an equal one.
    """
    system, path = _open(uri)
    parent, _, name = path.rpartition("/")
    system.create_dir(parent, recursive=True)
    attempt = f"{parent}/_{name}.{uuid.uuid4().hex}"
    try:
        with system.open_output_stream(attempt, compression=None) as out:
            yield out
        system.move(attempt, path)
    except BaseException:
        if system.get_file_info(attempt).type != fs.FileType.NotFound:
            system.delete_file(attempt)
        raise


def random_access(uri: str):
    system, path = _open(uri)
    return system.open_input_file(path)


def stream(uri: str):
    system, path = _open(uri)
    return system.open_input_stream(path, compression=None)


def write_bytes(uri: str, data: bytes) -> None:
    with committed(uri) as out:
        out.write(data)


def read_bytes(uri: str) -> bytes:
    with stream(uri) as f:
        return f.read()
