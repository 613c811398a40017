"""Memory of Python workers, which serve many stages one after another.

An operator that keeps something between tasks says how to let it go; the next operator on the same
worker calls ``enter`` first, so what different stages keep never adds up.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

import pyarrow as pa

_keeps: dict[str, Callable[[], None]] = {}
_now: list[str] = [""]


def keeps(name: str, release: Callable[[], None]) -> None:
    _keeps[name] = release


def enter(name: str) -> None:
    if _now[0] == name:
        return
    for other, release in _keeps.items():
        if other != name:
            release()
    _now[0] = name
    trim()


def trim() -> None:
    """Give freed memory back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library: nothing to give back by hand
