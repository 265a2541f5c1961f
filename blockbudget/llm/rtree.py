"""A packed R-tree over count vectors, searched by an upper bound of set overlap.

The elements of a set are hashed into GROUPS groups; the vector of group counts is the
point. Two sets share at most sum(min(x_g, y_g)) elements, and a node's box bounds that
sum for all points below it by sum(min(x_g, high_g)).
"""

from __future__ import annotations

import numpy as np

from .common import mix64

GROUPS = 256
FANOUT = 16
#: Sets beyond this size are taken to pass every bound, since their counts outgrow the packed vectors.
LARGEST = 50_000


def count_vector(elements: np.ndarray) -> np.ndarray:
    """Counts by the low bits of the elements, which are hashes."""
    return np.bincount((elements & np.uint64(GROUPS - 1)).astype(np.int64), minlength=GROUPS)


def pack_vector(counts: np.ndarray) -> bytes:
    """Four bits a group; 15 stands for any larger count as well, and is read as 'no bound'."""
    small = np.minimum(counts, 15).astype(np.uint8)
    return (small[: GROUPS // 2] | small[GROUPS // 2 :] << 4).tobytes()


def unpack(vectors) -> np.ndarray:
    v = np.frombuffer(b"".join(vectors), np.uint8).reshape(-1, GROUPS // 2)
    v = np.concatenate([v & 15, v >> 4], 1)
    v[v == 15] = 255
    return v


def overlap_bound(x: np.ndarray, y: np.ndarray, n: np.ndarray, m) -> np.ndarray:
    """Elements that two sets share at most, by their vectors and sizes."""
    least = np.minimum(n, m)
    bound = np.minimum(x, y).sum(1, dtype=np.int64)
    return np.where(np.maximum(n, m) > LARGEST, least, np.minimum(bound, least))


class CountTree:
    """Bulk-loaded: points in order of size, then of their heaviest groups, cut into runs of FANOUT."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray):
        order = np.lexsort((points.argmax(1), sizes))
        self.rows, self.points, self.sizes = order, points[order], sizes[order]
        self.levels = []
        high, least, most = self.points, self.sizes, self.sizes
        while len(high) > FANOUT:
            cut = np.arange(0, len(high), FANOUT)
            high, least, most = np.maximum.reduceat(high, cut), np.minimum.reduceat(least, cut), np.maximum.reduceat(most, cut)
            self.levels.append((high, least, most))

    def search(self, point: np.ndarray, size: int, percent: int) -> np.ndarray:
        """Row numbers of points whose bound allows ``100 * overlap >= percent * union`` with the query."""
        alive = None
        for high, least, most in [*reversed(self.levels), (self.points, self.sizes, self.sizes)]:
            i = np.arange(len(high)) if alive is None else (alive[:, None] * FANOUT + np.arange(FANOUT)).ravel()
            i = i[i < len(high)]
            # sizes first: they tell most apart for little work
            i = i[(most[i] * 100 >= percent * size) & (size * 100 >= percent * least[i])]
            bound = overlap_bound(high[i], point, most[i], size)
            alive = i[bound * (100 + percent) >= percent * (least[i] + size)]
            if not len(alive):
                return alive
        return self.rows[alive]
