"""Vectorised polynomial hashes of substrings and the MinHash family, on numpy arrays."""

from __future__ import annotations

import numpy as np

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
_rng = np.random.default_rng(20240501)
_SYMBOLS = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_powers = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


def _power(which: str, n: int) -> np.ndarray:
    have = _powers[which]
    if len(have) < n:
        size = max(n, 1 << 20)
        step = np.full(size, _BASE if which == "up" else _INVERSE, np.uint64)
        step[0] = 1
        have = _powers[which] = np.cumprod(step, dtype=np.uint64)
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(31))
    x *= np.uint64(0x7FB5D329728EA185)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x81DADEF4BC2DD44D)
    x ^= x >> np.uint64(33)
    return x


def prefix_sums(data: np.ndarray) -> np.ndarray:
    """s with s[j] - s[i] = the hash of data[i:j] times base**i (mod 2**64)."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_SYMBOLS[data] * _power("up", len(data)), out=out[1:], dtype=np.uint64)
    return out


def spans(sums: np.ndarray, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
    """Mixed 64-bit hashes of data[start:stop]."""
    return mix((sums[stops] - sums[starts]) * _power("down", len(sums))[starts])


def windows(sums: np.ndarray, length: int) -> np.ndarray:
    """Mixed hashes of every stretch of that length."""
    n = len(sums) - length
    return mix((sums[length:] - sums[:n]) * _power("down", len(sums))[:n])


class MinHash:
    """``size`` 32-bit minimum hashes of a set of 64-bit values."""

    def __init__(self, size: int, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.a = rng.integers(0, 1 << 32, size, dtype=np.uint32) | np.uint32(1)
        self.b = rng.integers(0, 1 << 32, size, dtype=np.uint32)
        self.size = size

    def __call__(self, values: np.ndarray) -> np.ndarray:
        low = np.full(self.size, 0xFFFFFFFF, np.uint32)
        if len(values):
            v = (values >> np.uint64(32)).astype(np.uint32) ^ values.astype(np.uint32)
            v *= np.uint32(0x85EBCA6B)
            v ^= v >> np.uint32(13)
            for s in range(0, len(v), 1024):
                part = self.a[:, None] * v[None, s : s + 1024]
                part += self.b[:, None]
                np.minimum(low, part.min(1), out=low)
        return low
