"""Vectorised 64-bit hashes of intervals of a sequence, shared by the repeat finders."""

from __future__ import annotations

import numpy as np

_ODD = np.uint64(0x9E3779B97F4A7C15)
_A, _B = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_POWERS = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection on 64-bit words in which every input bit moves every output bit."""
    x = x + _ODD
    x = (x ^ (x >> np.uint64(30))) * _A
    x = (x ^ (x >> np.uint64(27))) * _B
    return x ^ (x >> np.uint64(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS["up"]) < n:
        size = max(n, 1 << 16)
        inverse = np.uint64(pow(int(_ODD), -1, 1 << 64))
        for way, factor in (("up", _ODD), ("down", inverse)):
            steps = np.full(size, factor, np.uint64)
            steps[0] = 1
            _POWERS[way] = np.cumprod(steps)
    return _POWERS["up"][:n], _POWERS["down"][:n]


class Intervals:
    """Polynomial hashes (modulo 2**64) of any intervals of x, a uint64 sequence."""

    def __init__(self, x: np.ndarray):
        up, self.down = _powers(len(x) + 1)
        self.sums = np.zeros(len(x) + 1, np.uint64)
        np.cumsum(x * up[: len(x)], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Mixed hashes of x[start:end]."""
        return mix((self.sums[end] - self.sums[start]) * self.down[start])


def window_min(x: np.ndarray, w: int, least=np.minimum) -> np.ndarray:
    """least over each w consecutive entries; len(x) - w + 1 results."""
    span = 1
    while 2 * span <= w:
        x = least(x[: len(x) - span], x[span:])
        span *= 2
    return least(x[: len(x) - (w - span)], x[w - span :])


def chunks(sizes: list[int], most: int):
    """Slices of consecutive items of at most ``most`` in all, or one larger item."""
    a, total = 0, 0
    for i, n in enumerate(sizes):
        if i > a and total + n > most:
            yield slice(a, i)
            a, total = i, 0
        total += n
    if a < len(sizes):
        yield slice(a, len(sizes))
