"""Memory of Python workers, which live on from stage to stage.

A worker keeps what its allocators hold even when nothing refers to it; on an
executor whose budget is shared with the JVM that adds up over stages.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from functools import wraps

import pyarrow as pa


def trim() -> None:
    """Give free memory back to the system, where the platform can."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def trimmed(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """A function for ``mapInArrow`` that trims when a task ends."""

    @wraps(run)
    def around(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            trim()

    return around
