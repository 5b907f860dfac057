"""Words and word shingles of texts as 64-bit hashes, computed over whole buffers.

Words are runs of bytes other than space and the bytes 9 to 13, with A-Z in lower case.  A text's
shingles are its distinct runs of five words; with fewer words the whole sequence is one; a text
without words has none.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from graphsieve.llm.util import LARGE_CACHES

WIDTH = 5
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_GAP = np.zeros(256, dtype=bool)
_GAP[[32, 9, 10, 11, 12, 13]] = True
_BYTE = np.random.default_rng(20240607).integers(1, 2**63, 256, dtype=np.int64).view(np.uint64) | np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_STEP = np.random.default_rng(7).integers(1, 2**63, 8, dtype=np.int64).view(np.uint64) | np.uint64(1)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@lru_cache(maxsize=2)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
    up = np.cumprod(np.full(n, _BASE, dtype=np.uint64))
    down = np.cumprod(np.full(n, inverse, dtype=np.uint64))
    return up, down


LARGE_CACHES.append(_powers)


def word_hashes(raws: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and where each begins in the texts joined by line feeds."""
    buf = np.frombuffer(b"\n".join(raws) + b"\n", dtype=np.uint8)
    gap = _GAP[buf]
    inside = ~gap
    edge = np.diff(np.concatenate([[0], inside.view(np.int8), [0]]))
    starts, ends = np.nonzero(edge == 1)[0], np.nonzero(edge == -1)[0]
    if not len(starts):
        return np.zeros(0, np.uint64), starts
    size = 1 << max(10, int(len(buf)).bit_length())
    up, down = _powers(size)
    total = np.concatenate([[np.uint64(0)], np.cumsum(_BYTE[_LOWER[buf]] * up[: len(buf)])])
    h = mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))
    return h, starts


def shingle_sets(texts: list[str | None]) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text."""
    raws = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    words, begins = word_hashes(raws)
    count = np.bincount(np.searchsorted(np.cumsum([len(r) + 1 for r in raws]), begins, side="right"), minlength=len(raws))
    out, none = [], np.zeros(0, np.uint64)
    rolled = none
    if len(words) >= WIDTH:
        n = len(words) - WIDTH + 1
        rolled = np.zeros(n, np.uint64)
        for k in range(WIDTH):
            rolled += words[k : k + n] * _STEP[k]
        rolled = mix(rolled)
    at = 0
    for c in count.tolist():
        if c >= WIDTH:
            s = np.sort(rolled[at : at + c - WIDTH + 1])
            keep = np.ones(len(s), bool)
            np.not_equal(s[1:], s[:-1], out=keep[1:])
            out.append(s[keep])
        elif c:
            few = (words[at : at + c] * _STEP[:c]).sum(dtype=np.uint64, keepdims=True) + np.uint64(0x51ED27 + c)
            out.append(mix(few))
        else:
            out.append(none)
        at += c
    return out


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Common elements of two sorted sets."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return int((b[at] == a).sum())
