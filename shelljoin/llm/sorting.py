"""Sorted orders and distinct values of whole numbers from 0 on, by numpy's plain sort of numbers that end in their places.

Plain sorts of 64-bit numbers are several times faster than stable sorts of places, and than np.unique."""

from __future__ import annotations

import numpy as np

#: Below this many numbers nothing is gained.
FEW = 512


def order_of(x: np.ndarray) -> np.ndarray:
    """np.argsort(x, kind="stable")."""
    n = len(x)
    if n < FEW:
        return np.argsort(x, kind="stable")
    most = int(x.max())
    if most < 1 << 16:
        return np.argsort(x.astype(np.uint16), kind="stable")
    bits = np.uint64((n - 1).bit_length())
    cut = np.uint64(max(0, most.bit_length() + int(bits) - 64))
    place = (x.astype(np.uint64) >> cut) << bits | np.arange(n, dtype=np.uint64)
    place.sort()
    order = (place & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    if cut:
        found = x[order]
        if (found[1:] < found[:-1]).any():  # numbers that differ in the bits cut off only
            return np.argsort(x, kind="stable")
    return order


def distinct(x: np.ndarray) -> np.ndarray:
    """np.unique(x)."""
    x = np.sort(x)
    return x[_begins(x)]


def distinct_at(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """np.unique(x, return_index=True, return_inverse=True)."""
    order = order_of(x)
    x = x[order]
    begins = _begins(x)
    at = np.empty(len(x), np.int64)
    at[order] = np.cumsum(begins) - 1
    return x[begins], order[begins], at


def _begins(x: np.ndarray) -> np.ndarray:
    """Where a value of sorted x stands for the first time."""
    out = np.ones(len(x), bool)
    np.not_equal(x[1:], x[:-1], out=out[1:])
    return out
