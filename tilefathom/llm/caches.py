"""What operators keep in a Python worker between tasks. A worker serves one operator after the other, so what another one has kept is let go."""

from __future__ import annotations

import ctypes
import gc

import pyarrow as pa

_HELD: dict[str, dict] = {}


def register(owner: str, held: dict) -> None:
    _HELD[owner] = held


def keep_only(owner: str | None) -> None:
    """Empty what others hold; if that was anything, its memory goes back to the system before the next operator takes its own."""
    others = [held for name, held in _HELD.items() if name != owner and held]
    for held in others:
        held.clear()
    if others:
        gc.collect()  # memos refer to themselves
        trim()


def trim() -> None:
    """Give freed memory back to the system: Arrow's pool, and the C heap where the library has a call for it."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        return
