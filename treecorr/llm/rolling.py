"""Vectorised rolling hashes over byte arrays."""

from __future__ import annotations

import functools

import numpy as np

_BASE = 0x5851F42D4C957F2D


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


@functools.lru_cache(maxsize=4)
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    out = []
    for base in (_BASE, pow(_BASE, -1, 1 << 64)):
        p = np.full(size + 1, base, np.uint64)
        p[0] = 1
        out.append(np.multiply.accumulate(p))
    return out[0], out[1]


def prefix_sums(a: np.ndarray) -> np.ndarray:
    """Prefix sums of a polynomial hash modulo 2**64."""
    size = 1 << max(10, (len(a) - 1).bit_length() if len(a) else 10)
    out = np.zeros(len(a) + 1, np.uint64)
    np.cumsum((a.astype(np.uint64) + np.uint64(1)) * _powers(size)[0][: len(a)], out=out[1:])
    return out


def span_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of the byte strings [start, end); equal strings have equal hashes wherever they lie."""
    size = 1 << max(10, (len(sums) - 2).bit_length() if len(sums) > 1 else 10)
    return mix((sums[end] - sums[start]) * _powers(size)[1][start])


def gram_hash(a: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all k-byte strings."""
    if len(a) < k:
        return np.empty(0, np.uint64)
    sums = prefix_sums(a)
    at = np.arange(len(a) - k + 1)
    return span_hash(sums, at, at + k)


def sliding_min(h: np.ndarray, w: int) -> np.ndarray:
    """Least value of every w neighbours."""
    n = len(h)
    x = np.full(-(-n // w) * w, np.iinfo(np.uint64).max, np.uint64)
    x[:n] = h
    x = x.reshape(-1, w)
    ahead = np.minimum.accumulate(x, axis=1).ravel()
    behind = np.ascontiguousarray(np.minimum.accumulate(x[:, ::-1], axis=1)[:, ::-1]).ravel()
    return np.minimum(behind[: n - w + 1], ahead[w - 1 : n])
