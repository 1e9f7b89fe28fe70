"""Vectorised byte and word primitives shared by the text operators.

Everything here runs inside Arrow-batched Python workers on one bounded buffer.
Polynomial hashes are taken modulo 2**64 over randomised byte values and then
mixed, so a span of any length costs two gathers once the prefix sums exist.
"""

from __future__ import annotations

import numpy as np

U64 = np.uint64
_ODD = 0x9E3779B97F4A7C15
_INV = pow(_ODD, -1, 1 << 64)
_LUT = np.random.Generator(np.random.PCG64(20240229)).integers(1, 1 << 63, 256, dtype=np.uint64)
_POWERS: dict[str, np.ndarray] = {"up": np.ones(1, U64), "down": np.ones(1, U64)}

WHITE = np.zeros(256, bool)
WHITE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """First n powers of the base and of its inverse (grown on demand)."""
    if len(_POWERS["up"]) < n:
        m = max(n, 1 << 16)
        for key, base in (("up", _ODD), ("down", _INV)):
            steps = np.full(m, base, U64)
            steps[0] = 1
            _POWERS[key] = np.cumprod(steps, dtype=U64)
    return _POWERS["up"][:n], _POWERS["down"][:n]


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads entropy to all 64 bits."""
    x = x ^ (x >> U64(32))
    x = x * U64(0xD6E8FEB86659FD93)
    x ^= x >> U64(32)
    x *= U64(0xD6E8FEB86659FD93)
    x ^= x >> U64(32)
    return x


class PrefixHash:
    """Prefix polynomial hashes of a byte buffer; span hashes in O(1)."""

    def __init__(self, buf: np.ndarray):
        n = len(buf)
        up, self._down = powers(n + 1)
        self._sum = np.zeros(n + 1, U64)
        np.cumsum(_LUT[buf] * up[:n], dtype=U64, out=self._sum[1:])

    def raw(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self._sum[end] - self._sum[start]) * self._down[start]

    def span(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix(self.raw(start, end) + (end - start).astype(U64) * U64(0xA24BAED4963EE407))

    def every(self, k: int) -> np.ndarray:
        """Mixed hash of each k-byte window of the buffer, in order."""
        n = len(self._sum) - k
        if n <= 0:
            return np.zeros(0, U64)
        return mix((self._sum[k:] - self._sum[:n]) * self._down[:n] + U64(k * 0xA24BAED4963EE407 % (1 << 64)))

    def common(self, a: np.ndarray, b: np.ndarray, limit: np.ndarray) -> np.ndarray:
        """Longest common extension of suffixes a and b, up to limit, by binary search."""
        lo, hi = np.zeros(len(a), np.int64), limit.astype(np.int64).copy()
        while (lo < hi).any():
            mid = (lo + hi + 1) >> 1
            same = self.raw(a, a + mid) == self.raw(b, b + mid)
            lo, hi = np.where(same, mid, lo), np.where(same, hi, mid - 1)
        return lo


def words(buf: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each maximal run of non-blank bytes; none crosses a bound."""
    n = len(buf)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    solid = ~WHITE[buf]
    begins, ends = solid.copy(), np.zeros(n, bool)
    begins[1:] &= ~solid[:-1]
    ends[:-1] = solid[:-1] & ~solid[1:]
    ends[-1] = solid[-1]
    cuts = bounds[(bounds > 0) & (bounds < n)]
    cuts = cuts[solid[cuts] & solid[cuts - 1]]
    begins[cuts] = True
    ends[cuts - 1] = True
    return np.flatnonzero(begins), np.flatnonzero(ends) + 1


def slide(x: np.ndarray, w: int, pick) -> np.ndarray:
    """pick (np.minimum or np.maximum) over each window of w, in log2(w) passes."""
    out, span = x, 1
    while span * 2 <= w:
        out = pick(out[: len(out) - span], out[span:])
        span *= 2
    return pick(out[: len(out) - (w - span)], out[w - span :]) if w > span else out


def gather(texts: list[bytes], most: int):
    """Lists of consecutive texts as (first index, buffer, bounds), each of about `most` bytes."""
    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end]) <= most):
            size += len(texts[end])
            end += 1
        part = texts[at:end]
        bounds = np.concatenate([[0], np.cumsum([len(t) for t in part])]).astype(np.int64)
        yield at, np.frombuffer(b"".join(part), np.uint8), bounds
        at = end
