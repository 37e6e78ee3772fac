"""Dimension tables on the nodes' own disks: written from the master copy when missing, shared by a node's workers as mapped pages.

This is a cache of what the driver broadcasts, made again by whichever node lacks it; no result depends on a file being there.
"""

from __future__ import annotations

import contextlib
import hashlib
import os
import tempfile
import time
from pathlib import Path

import pyarrow as pa

LOCK_SECONDS = 60


def replica_key(*parts: object) -> str:
    """A name for the contents of a table: query part, dimension, snapshot, predicate, columns."""
    return hashlib.sha256(repr(parts).encode()).hexdigest()[:32]


def replica_folder() -> Path:
    return Path(tempfile.gettempdir()) / f"starpass-replicas-{os.getuid()}"


def ensure_local_replica(key: str, master: bytes, folder: Path | None = None) -> Path:
    """The node's copy of an Arrow file, written once: one worker holds the lock, others wait, an old lock is taken over."""
    folder = folder or replica_folder()
    path, lock = folder / f"{key}.arrow", folder / f"{key}.lock"
    folder.mkdir(parents=True, exist_ok=True)
    while not (path.exists() and path.stat().st_size == len(master)):
        try:
            os.close(os.open(lock, os.O_CREAT | os.O_EXCL))
        except FileExistsError:
            with contextlib.suppress(FileNotFoundError):
                if time.time() - lock.stat().st_mtime > LOCK_SECONDS:
                    lock.unlink(missing_ok=True)
            time.sleep(0.01)
            continue
        try:
            part = folder / f"{key}.{os.getpid()}.part"
            part.write_bytes(master)
            os.replace(part, path)
        finally:
            lock.unlink(missing_ok=True)
    return path


def to_arrow_file(table: pa.Table) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_file(sink, table.schema) as out:
        out.write_table(table.combine_chunks())
    return sink.getvalue().to_pybytes()


def open_mapped(path: Path) -> pa.Table:
    """The table in mapped memory: the system keeps one copy of its pages for all workers of the node."""
    return pa.ipc.open_file(pa.memory_map(str(path))).read_all()
