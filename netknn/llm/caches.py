"""What Python workers keep between tasks: one operator's memory at a time.

Workers are reused by later stages.  An operator that starts claims the worker, upon
which the others' caches are emptied, so that a pipeline needs no more memory than its largest stage.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

_CLEAR: dict[str, Callable[[], None]] = {}
_OWNER: list[str] = [""]


def register(name: str, clear: Callable[[], None]) -> None:
    _CLEAR[name] = clear


def claim(name: str) -> None:
    if _OWNER[0] == name:
        return
    _OWNER[0] = name
    for other, clear in _CLEAR.items():
        if other != name:
            clear()
    give_back()


def give_back() -> None:
    """Give freed memory of this Python process back to the system; an operator's learning on the driver ends with it, too."""
    gc.collect()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:  # where the C library can
        trim(0)
