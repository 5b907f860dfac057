"""Anchors of texts: the places where sorted suffixes must be compared to find every repeat.

A window of ``length`` bytes is named by its minimizer, the leftmost ``K``-byte string of smallest hash
inside it.  Equal windows have their minimizer at the same offset, so it is enough to sort the suffixes
that start at minimizers (about one in forty) instead of all suffixes, and no repeat is lost.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from graphsieve.llm.shingles import mix
from graphsieve.llm.util import LARGE_CACHES

K = 20
_BYTE = np.random.default_rng(97).integers(1, 2**63, 256, dtype=np.int64).view(np.uint64) | np.uint64(1)
_BASE = np.uint64(0xD1342543DE82EF95)
_POS = np.uint64((1 << 24) - 1)


@lru_cache(maxsize=2)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
    return np.cumprod(np.full(n, _BASE, dtype=np.uint64)), np.cumprod(np.full(n, inverse, dtype=np.uint64))


LARGE_CACHES.append(_powers)


class Hasher:
    """Hashes of any byte range of a buffer (below 16 MB) from prefix sums."""

    def __init__(self, buf: np.ndarray):
        size = 1 << max(10, int(len(buf) + 1).bit_length())
        up, self.down = _powers(size)
        self.total = np.concatenate([[np.uint64(0)], np.cumsum(_BYTE[buf] * up[: len(buf)])])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.total[end] - self.total[start]) * self.down[start] + (end - start).astype(np.uint64))


def _window_min(v: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each ``w`` neighbours, by blockwise running minima."""
    n = len(v)
    pad = -n % w
    x = np.concatenate([v, np.full(pad, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, w)
    fwd = np.minimum.accumulate(x, axis=1).ravel()
    bwd = np.minimum.accumulate(x[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(bwd[: n - w + 1], fwd[w - 1 : n])


def find(buf: np.ndarray, sizes: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, Hasher]:
    """``(anchor, first window, last window)`` for texts of ``sizes`` bytes that stand one after another in
    ``buf``: the windows from first to last start are those that the anchor names."""
    h = Hasher(buf)
    none = np.zeros(0, np.int64)
    if len(buf) < length:
        return none, none, none, h
    at = np.arange(len(buf) - K + 1)
    value = (h.of(at, at + K) & ~_POS) | at.astype(np.uint64)
    low = _window_min(value, length - K + 1)
    ends = np.cumsum(sizes)
    valid = np.ones(len(low), bool)
    for e in ends[:-1][ends[:-1] < len(buf)].tolist():  # windows over the end of a text
        valid[max(0, e - length + 1) : e] = False
    starts = np.nonzero(valid)[0]
    if not len(starts):
        return none, none, none, h
    anchor = (low[starts] & _POS).astype(np.int64)
    new = np.concatenate([[True], (anchor[1:] != anchor[:-1]) | (starts[1:] != starts[:-1] + 1)])
    first = starts[new]
    last = np.concatenate([starts[np.nonzero(new)[0][1:] - 1], starts[-1:]])
    return anchor[new], first, last, h
