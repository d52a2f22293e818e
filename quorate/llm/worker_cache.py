"""One operator's caches at a time in a Python worker.

Spark reuses Python workers from stage to stage, and module-level caches live as long as a worker. An operator that
starts in a worker claims it; what another operator had cached there is dropped, and the pages it lay on go back to
the system. Between tasks of the same operator nothing is lost.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

import pyarrow as pa

_owner: str | None = None
_release: Callable[[], object] | None = None


def trim() -> None:
    """Return freed memory to the system, where the C library can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def claim(owner: str, release: Callable[[], object] | None = None) -> None:
    """Make ``owner`` the only operator with caches in this process; ``release`` drops them for the next one."""
    global _owner, _release
    if owner != _owner:
        if _release:
            _release()
        if _owner is not None:
            trim()
        _owner = owner
    _release = release
