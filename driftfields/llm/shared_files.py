"""Arrays in the folder that driver and executors share, read through memory maps.

Tasks write one .npy file per array, under a temporary name first, so that a
repeated or speculative task leaves a whole file. Readers map the file where
the folder is on a mounted file system; from other stores (reached through
pyarrow) they fetch a private copy that vanishes with its last user.
"""

from __future__ import annotations

import io
import os
import tempfile
import uuid

import numpy as np

from driftfields.llm.common import local_path


def make_folder(root: str) -> None:
    path = local_path(root)
    if path:
        os.makedirs(path, exist_ok=True)
        return
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(root)
    store.create_dir(inner, recursive=True)


def put(root: str, name: str, data: bytes) -> None:
    path = local_path(root)
    own = f"{name}.{uuid.uuid4().hex}.part"
    if path:
        with open(f"{path}/{own}", "wb") as f:
            f.write(data)
        os.replace(f"{path}/{own}", f"{path}/{name}")
        return
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(root)
    with store.open_output_stream(f"{inner}/{own}") as f:
        f.write(data)
    store.move(f"{inner}/{own}", f"{inner}/{name}")


def put_array(root: str, name: str, a: np.ndarray) -> None:
    box = io.BytesIO()
    np.save(box, a)
    put(root, f"{name}.npy", box.getvalue())


def drop_arrays(root: str, names: list[str]) -> None:
    """Delete arrays that nothing will read again."""
    import contextlib

    path = local_path(root)
    for name in names:
        with contextlib.suppress(FileNotFoundError):
            if path:
                os.remove(f"{path}/{name}.npy")
            else:
                from pyarrow import fs

                store, inner = fs.FileSystem.from_uri(root)
                store.delete_file(f"{inner}/{name}.npy")


def mapped(root: str, name: str) -> np.ndarray:
    path = local_path(root)
    if path:
        return np.load(f"{path}/{name}.npy", mmap_mode="r")
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(root)
    with store.open_input_stream(f"{inner}/{name}.npy") as f, tempfile.NamedTemporaryFile(suffix=".npy") as copy:
        copy.write(f.read())
        copy.flush()
        return np.load(copy.name, mmap_mode="r")  # the mapping outlives the name


def drop_folder(root: str) -> None:
    import shutil

    path = local_path(root)
    if path:
        shutil.rmtree(path, ignore_errors=True)
        return
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(root)
    store.delete_dir(inner)
