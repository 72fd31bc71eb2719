"""What Python workers keep between tasks.

Workers are reused, so whatever one operator caches for its words would stay in memory while the next one runs.  An
operator enters here with every batch; the caches of all others are emptied then, and freed memory goes back.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

import pyarrow as pa

_CACHES: dict[str, Callable[[], None]] = {}
_now: str | None = None


def holds(owner: str, clear: Callable[[], None]) -> None:
    """Register what empties the caches of ``owner``."""
    _CACHES[owner] = clear


def enter(owner: str) -> None:
    """``owner`` works from here on: all other caches are emptied."""
    global _now
    if _now != owner:
        for name, clear in _CACHES.items():
            if name != owner:
                clear()
        _now = owner
        gc.collect()
        tidy()


def tidy() -> None:
    """Give freed memory back to the system."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # other C libraries have no such call
        pass
