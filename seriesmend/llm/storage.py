"""Files of an operator's own format in the shared folder, written and read by workers.

A task writes under a name of its own and reports it in its output rows; a file counts only when such a
row was kept, so a task that is run again after a lost executor leaves an orphan, never a double."""

from __future__ import annotations

import pyarrow as pa
import pyarrow.fs


def place(uri: str) -> tuple[pyarrow.fs.FileSystem, str]:
    if "://" not in uri and not uri.startswith("file:"):
        return pyarrow.fs.LocalFileSystem(), uri
    return pyarrow.fs.FileSystem.from_uri(uri)


def create(uri: str):
    store, path = place(uri)
    if isinstance(store, pyarrow.fs.LocalFileSystem):
        store.create_dir(path.rpartition("/")[0], recursive=True)
    return store.open_output_stream(path, compression=None)


def opened(uri: str):
    """For random access; range reads where the store has them."""
    store, path = place(uri)
    return store.open_input_file(path)


def mapped(uri: str):
    """A memory map where the store is mounted here, so batches are views of the file; else as opened."""
    store, path = place(uri)
    return pa.memory_map(path) if isinstance(store, pyarrow.fs.LocalFileSystem) else store.open_input_file(path)
