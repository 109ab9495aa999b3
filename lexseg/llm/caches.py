"""Dictionaries that Python workers keep between tasks, of which only one operator's stay at a time."""

from __future__ import annotations

import ctypes
import sys

import pyarrow as pa

_kept: dict[str, dict] = {}


def kept(owner: str, cache: dict) -> dict:
    """Register a cache of one operator."""
    _kept[owner] = cache
    return cache


def only(owner: str | None) -> None:
    """Forget what other operators keep in this worker; a worker is used again by all that follow."""
    others = [cache for name, cache in _kept.items() if name != owner and cache]
    for cache in others:
        cache.clear()
    pa.default_memory_pool().release_unused()
    if others and sys.platform == "linux":
        ctypes.CDLL(None).malloc_trim(0)  # what was cleared goes back to the system
