"""Files on shared storage from executors: written under a name of the attempt, moved into place when complete."""

from __future__ import annotations

import contextlib
import uuid

from pyarrow import fs


def at(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


@contextlib.contextmanager
def committed(uri: str):
    """Open `uri` for writing; it appears under its name only if the block ends well. Repeats overwrite."""
    store, path = at(uri)
    folder, _, name = path.rpartition("/")
    store.create_dir(f"{folder}/_temporary", recursive=True)
    temp = f"{folder}/_temporary/{name}.{uuid.uuid4().hex}"
    try:
        with store.open_output_stream(temp) as out:
            yield out
        store.move(temp, path)
    except BaseException:
        with contextlib.suppress(Exception):
            store.delete_file(temp)
        raise


def open_read(uri: str):
    store, path = at(uri)
    return store.open_input_file(path)
