"""Variable-length and difference coding of sorted integer lists, in numpy."""

from __future__ import annotations

import numpy as np


def encode(values: np.ndarray) -> bytes:
    """Each value in groups of seven bits, low group first, the eighth bit set on all but the last group."""
    x = np.asarray(values, np.uint64)
    if not len(x):
        return b""
    n = sizes(x)
    ends = np.cumsum(n)
    at = np.arange(ends[-1]) - np.repeat(ends - n, n)
    group = (np.repeat(x, n) >> (np.uint64(7) * at.astype(np.uint64))) & np.uint64(127)
    more = at < np.repeat(n, n) - 1
    return (group.astype(np.uint8) | (more.astype(np.uint8) << 7)).tobytes()


def decode(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    if not len(raw):
        return np.zeros(0, np.uint64)
    last = np.flatnonzero(raw < 128)
    begin = np.concatenate([[0], last[:-1] + 1])
    at = np.arange(len(raw)) - np.repeat(begin, last - begin + 1)
    return np.add.reduceat((raw & 127).astype(np.uint64) << (np.uint64(7) * at.astype(np.uint64)), begin)


def sizes(values: np.ndarray) -> np.ndarray:
    """Bytes of each value."""
    x = np.asarray(values, np.uint64)
    out = np.ones(len(x), np.int64)
    for n in range(1, 9):
        out += x >= np.uint64(1 << (7 * n))
    return out


def deltas(values: np.ndarray) -> np.ndarray:
    """First value, then differences of successive ones; ``values`` ascends."""
    x = np.asarray(values, np.uint64)
    return np.diff(x, prepend=np.uint64(0))


def delta_encode(values: np.ndarray) -> bytes:
    return encode(deltas(values))


def delta_decode(data: bytes) -> np.ndarray:
    return np.cumsum(decode(data), dtype=np.uint64)
