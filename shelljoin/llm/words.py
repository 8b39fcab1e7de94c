"""Words of whole batches at once: places and 64-bit hashes, in numpy, from UTF-8 bytes.

A word is a run of bytes other than blank and 0x09 to 0x0D; A-Z count as a-z."""

from __future__ import annotations

import numpy as np

MIX = np.uint64(0x9E3779B97F4A7C15)
_BASE = 0xD1342543DE82EF95  # odd, so that its powers have inverses modulo 2^64
_INVERSE = pow(_BASE, -1, 1 << 64)

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IS_WORD = np.ones(256, bool)
_IS_WORD[[0x20, *range(0x09, 0x0E)]] = False
_OF_BYTE = np.random.default_rng(7).integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_OF_BYTE[65:91] = _OF_BYTE[97:123]


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads their bits."""
    x = (x ^ (x >> np.uint64(32))) * MIX
    x = (x ^ (x >> np.uint64(29))) * MIX
    return x ^ (x >> np.uint64(32))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


def find(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, text, hash) of every word of the texts data[offsets[i]:offsets[i + 1]], in order."""
    if not len(data):
        none = np.zeros(0, np.int64)
        return none, none, none, np.zeros(0, np.uint64)
    inside = _IS_WORD[data]
    starts = inside.copy()
    starts[1:] &= ~inside[:-1]
    cuts = offsets[1:-1]
    cuts = cuts[(cuts > 0) & (cuts < len(data))]
    starts[cuts] = inside[cuts]  # texts part words too
    ends = np.ones(len(data), bool)
    ends[:-1] = ~inside[1:] | starts[1:]
    start, end = np.flatnonzero(starts), np.flatnonzero(ends & inside) + 1
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_OF_BYTE[data] * _powers(_BASE, len(data)), out=total[1:])
    hashes = mixed((total[end] - total[start]) * _powers(_INVERSE, len(data))[start])
    return start, end, np.searchsorted(offsets, start, side="right") - 1, hashes


def lowered(data: np.ndarray) -> np.ndarray:
    return _LOWER[data]


def shingles(hashes: np.ndarray, text: np.ndarray, n_texts: int, width: int) -> list[np.ndarray]:
    """The sorted set of hashes of runs of `width` words of each text; all words as one if there are fewer."""
    count = np.bincount(text, minlength=n_texts)
    first = np.concatenate(([0], np.cumsum(count)))
    weight = _powers(0xA24BAED4963EE407, width)
    run = np.zeros(max(len(hashes) - width + 1, 0), np.uint64)
    for k in range(width):
        run += hashes[k : k + len(run)] * weight[k]
    run = mixed(run)
    out = []
    for i in range(n_texts):
        a, b = first[i], first[i + 1]
        if b - a >= width:
            out.append(np.unique(run[a : b - width + 1]))
        elif b > a:
            out.append(mixed(np.array([(hashes[a:b] * weight[: b - a]).sum() + np.uint64(b - a)], np.uint64)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out
