"""Vectorised 64-bit hashes of pieces of a byte string."""

from __future__ import annotations

import numpy as np

_rng = np.random.Generator(np.random.PCG64(20240607))
#: One random number per byte value.
TABLE64 = _rng.integers(0, 1 << 64, 256, dtype=np.uint64)
TABLE32 = _rng.integers(0, 1 << 32, 256, dtype=np.uint32)
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


def _power(kind: str, n: int) -> np.ndarray:
    have = _powers[kind]
    if len(have) < n:
        step = np.full(max(n, 2 * len(have)), _BASE if kind == "up" else _INVERSE, np.uint64)
        step[0] = 1
        have = np.multiply.accumulate(step)
        if len(have) <= 1 << 22:
            _powers[kind] = have
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit (public splitmix finaliser)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def piece_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of data[start:end] for many pieces; equal bytes have equal hashes wherever they lie."""
    n = len(data)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(TABLE64[data] * _power("up", n), out=total[1:])
    return mix((total[end] - total[start]) * _power("down", n + 1)[start] + (end - start).astype(np.uint64))


def gear(data: np.ndarray) -> np.ndarray:
    """The gear hash at every byte: each of the last 32 bytes' numbers, shifted by its distance."""
    h = TABLE32[data]
    for k in (1, 2, 4, 8, 16):
        if len(h) <= k:
            break
        nxt = h.copy()
        nxt[k:] += h[:-k] << np.uint32(k)
        h = nxt
    return h
