"""What a Python worker keeps from one task to the next, and gives back.

Spark hands a worker to the tasks of all stages in turn. What one operator remembers there for its own next task
would lie beside the memory of the stages that follow.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa

#: What operators remember in this process: name -> function that forgets it.
_KEPT: dict[str, Callable[[], None]] = {}


def kept(name: str, forget: Callable[[], None]) -> None:
    _KEPT[name] = forget


def forget(but: str | None = None) -> None:
    """Drops what other operators than ``but`` remember."""
    for name, drop in _KEPT.items():
        if name != but:
            drop()


def trim() -> None:
    """Hands free memory back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def lean(run: Callable[[Iterable], Iterator], keeps: str | None = None) -> Callable[[Iterable], Iterator]:
    """``run`` of ``mapInArrow``, which begins without what other operators left and ends without free memory."""

    def task(batches):
        forget(keeps)
        yield from run(batches)
        trim()

    return task
