"""Memory of Python workers: what a worker gives back, since Spark keeps workers between tasks and stages, and how much it is handed at once."""

from __future__ import annotations

import ctypes
import gc

import pyarrow as pa

from loopframe.core.state import BATCH_ROWS, small_batches  # noqa: F401


def give_back() -> None:
    """Release what the allocators hold but nothing uses."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
