"""Byte streams on whatever store the shared folder names; used by tasks, so no Spark objects here."""

from __future__ import annotations

import uuid

from pyarrow import fs


def _resolve(uri: str) -> tuple[fs.FileSystem, str]:
    if uri.startswith("file:"):
        uri = "/" + uri[5:].lstrip("/")
    return fs.FileSystem.from_uri(uri)


def open_output(uri: str):
    store, path = _resolve(uri)
    store.create_dir(path.rsplit("/", 1)[0], recursive=True)
    return store.open_output_stream(path)


def open_input(uri: str):
    store, path = _resolve(uri)
    return store.open_input_stream(path)


def fresh_name(folder: str, stem: str, suffix: str) -> str:
    """A name no other attempt of a task uses: a lost or speculative attempt leaves no half-written file in use."""
    return f"{folder}/{stem}-{uuid.uuid4().hex}{suffix}"
