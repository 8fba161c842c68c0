"""Memory of the kernels' arrays: from the heap and back to it, as fresh pages for each array would take most of the time."""

from __future__ import annotations

import ctypes


def reuse() -> None:
    """Set glibc's M_MMAP_THRESHOLD and M_TRIM_THRESHOLD of this process to 32 MB and 256 MB; elsewhere do nothing."""
    mallopt = getattr(ctypes.CDLL(None), "mallopt", None)
    if mallopt:
        mallopt(-3, 32 << 20)
        mallopt(-1, 256 << 20)
