"""Files in the shared folder, for tasks that write or range-read archives themselves."""

from __future__ import annotations

import uuid
from contextlib import contextmanager

from pyarrow import fs


def _at(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri else "file://" + uri.removeprefix("file:"))


@contextmanager
def writing(uri: str):
    """A binary output file that appears under its name only when complete, so that a lost task leaves nothing half."""
    store, path = _at(uri)
    store.create_dir(path.rpartition("/")[0], recursive=True)
    part = f"{path}.{uuid.uuid4().hex}.tmp"
    try:
        with store.open_output_stream(part, compression=None) as out:
            yield out
        store.move(part, path)
    except BaseException:
        if store.get_file_info(part).type != fs.FileType.NotFound:
            store.delete_file(part)
        raise


@contextmanager
def reading(uri: str):
    store, path = _at(uri)
    with store.open_input_file(path) as found:
        yield found


def remove_tree(uri: str) -> None:
    store, path = _at(uri)
    if store.get_file_info(path).type != fs.FileType.NotFound:
        store.delete_dir(path)
