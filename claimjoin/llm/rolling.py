"""Vectorised rolling hashes and window minima over concatenated byte buffers.

Prefix sums of ``table[byte] * base**i`` modulo 2**64 give the hash of any span
in two look-ups, so every helper here is a handful of NumPy passes.
"""

from __future__ import annotations

import numpy as np

_BASE = 0x9E3779B97F4A7C15 | 1
_MASK = (1 << 64) - 1
#: Powers kept between calls; longer buffers make theirs anew, so that a reused worker holds 16 MiB at most.
_KEPT = 1 << 20
_POW: dict[str, np.ndarray] = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


def _byte_table() -> np.ndarray:
    """A pseudo-random 64-bit value for each byte, by a fixed rule."""
    return mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the 64 output bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_TABLE = _byte_table()


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    kept = _POW
    if len(kept["up"]) < n:
        size, made = (_KEPT if n <= _KEPT else n), {}
        for key, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            full = np.full(size, base, np.uint64)
            full[0] = 1
            made[key] = np.multiply.accumulate(full, out=full)
        if n <= _KEPT:
            kept.update(made)
        kept = made
    return kept["up"][:n], kept["down"][:n]


class Spans:
    """Span hashes of one byte buffer."""

    def __init__(self, data: np.ndarray):
        self.n = len(data)
        up, self.down = _powers(self.n + 1)
        self.prefix = np.zeros(self.n + 1, np.uint64)
        np.cumsum(_TABLE[data] * up[: self.n], out=self.prefix[1:])

    def rolling(self, width: int) -> np.ndarray:
        """Raw (unmixed) hash of every window of ``width`` bytes."""
        m = self.n - width + 1
        return (self.prefix[width:] - self.prefix[:m]) * self.down[:m]

    def spans(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Raw hashes of the spans ``[start, end)``."""
        return (self.prefix[end] - self.prefix[start]) * self.down[start]


def window_min(v: np.ndarray, width: int) -> np.ndarray:
    """Minimum over each window of ``width`` values (block prefix and suffix minima)."""
    n = len(v)
    if n < width:
        return v[:0]
    rows = -(-n // width)
    padded = np.full(rows * width, np.iinfo(v.dtype).max, v.dtype)
    padded[:n] = v
    grid = padded.reshape(rows, width)
    pre = np.minimum.accumulate(grid, axis=1).ravel()
    suf = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    m = n - width + 1
    return np.minimum(suf[:m], pre[width - 1 : width - 1 + m])
