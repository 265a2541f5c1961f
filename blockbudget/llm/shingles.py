"""Word shingles of whole texts as sorted arrays of 64-bit hashes."""

from __future__ import annotations

import numpy as np
import xxhash

from .common import mix64

#: Words of a worker's memo before it starts anew; only speed depends on it.
MEMO = 100_000


class _WordHash(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > MEMO:
            self.clear()
        self[word] = found = xxhash.xxh64_intdigest(word)
        return found


_hashes = _WordHash()
#: Odd factors, one for each place in a shingle.
_FACTORS = mix64(np.arange(64, dtype=np.uint64), 23) | np.uint64(1)


def shingle_set(text: bytes | None, size: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the runs of ``size`` words; fewer words make one run; no words make none."""
    words = (text or b"").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(_hashes.__getitem__, words), np.uint64, len(words))
    width = min(size, len(words))
    n = len(h) - width + 1
    rolled = h[:n] * _FACTORS[0]
    for j in range(1, width):
        rolled += h[j : j + n] * _FACTORS[j % len(_FACTORS)]
    return np.unique(mix64(rolled, width))
