"""What Python workers keep between tasks."""

from __future__ import annotations

import ctypes
import gc
from functools import cache

import pyarrow as pa


@cache
def _trim():
    """``malloc_trim`` of the C library, or None where it has none."""
    try:
        return ctypes.CDLL(None).malloc_trim
    except (OSError, AttributeError, TypeError):
        return None


def hand_back() -> None:
    """Return memory that this process has freed to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if _trim():
        _trim()(0)


def tidy(run):
    """``run`` over batches; when a task ends, what it freed goes back to the system.

    Workers are used again by later tasks, of other stages too, and idle ones wait a minute or more. The C library keeps
    freed memory for its process, so without this every worker of an executor stays as large as its largest task."""

    def tidied(batches):
        try:
            yield from run(batches)
        finally:
            hand_back()

    return tidied
