"""Shared text rules: words are runs of bytes other than space and 0x09-0x0D; folding touches A-Z only."""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa

_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def raw(text) -> bytes:
    """UTF-8 bytes; null counts as empty. bytes.split() and bytes.lower() then follow the two rules exactly."""
    return text.encode("utf-8", "replace") if isinstance(text, str) else b""


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit values."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= _MIX1
    x ^= x >> np.uint64(27)
    x *= _MIX2
    x ^= x >> np.uint64(31)
    return x


def pandas_frames(batches):
    """Arrow batches without rows carry no work."""
    for pdf in batches:
        if len(pdf):
            yield pdf


def give_back() -> None:
    """Return freed memory to the system, where the C library can: the driver goes on after a fit."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass
