"""What functions on Arrow batches leave behind in a Python worker."""

from __future__ import annotations

import functools
from collections.abc import Callable, Iterator

import pyarrow as pa


def give_back() -> None:
    """Freed memory, which the C library and Arrow keep, goes back to the machine."""
    import ctypes
    import gc

    gc.collect()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)
    pa.default_memory_pool().release_unused()


def tidied(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable:
    """Workers outlive their tasks, and the C library keeps what a task has freed; an executor's
    memory is shared with the JVM, so it is given back when the task has ended."""

    @functools.wraps(run)
    def wrapped(batches):
        yield from run(batches)
        give_back()

    return wrapped
