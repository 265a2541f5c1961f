"""Surface cases of a cell, made from a rule instead of a printed table.

A corner is above when its value exceeds the level. On each face, crossing edges are linked two by two;
where all four cross, links run around the corners that are above, so the ones below
stay joined, whichever cell looks at the face. Links close into loops; a loop of k edges
is k - 2 triangles.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np

#: Edges as pairs of corners (corner = x + 2y + 4z) that differ in one axis.
EDGES = [(c, c | 1 << a) for a in range(3) for c in range(8) if not c >> a & 1]
_EDGE_OF = {frozenset(e): i for i, e in enumerate(EDGES)}


def _faces() -> list[list[int]]:
    out = []
    for axis in range(3):
        a, b = (1 << k for k in range(3) if k != axis)
        for side in (0, 1 << axis):
            out.append([side, side | a, side | a | b, side | b])
    return out


@lru_cache(maxsize=1)
def triangle_edges() -> list[list[tuple[int, int, int]]]:
    """For each of the 256 cases, its triangles as triples of edges."""
    table = []
    for case in range(256):
        above = [case >> c & 1 for c in range(8)]
        links: dict[int, list[int]] = {}
        for face in _faces():
            sides = [_EDGE_OF[frozenset((face[i], face[(i + 1) % 4]))] for i in range(4)]
            crossing = [i for i in range(4) if above[face[i]] != above[face[(i + 1) % 4]]]
            if len(crossing) == 2:
                pairs = [(sides[crossing[0]], sides[crossing[1]])]
            elif len(crossing) == 4:
                pairs = [(sides[i - 1], sides[i]) for i in range(4) if above[face[i]]]
            else:
                pairs = []
            for p, q in pairs:
                links.setdefault(p, []).append(q)
                links.setdefault(q, []).append(p)
        triangles, left = [], set(links)
        while left:
            loop = [min(left)]
            left.discard(loop[0])
            while (ahead := [e for e in links[loop[-1]] if e in left]):
                loop.append(ahead[0])
                left.discard(ahead[0])
            triangles += [(loop[0], loop[i], loop[i + 1]) for i in range(1, len(loop) - 1)]
        table.append(triangles)
    return table


@lru_cache(maxsize=1)
def triangle_counts() -> np.ndarray:
    return np.array([len(t) for t in triangle_edges()], np.int64)


@lru_cache(maxsize=1)
def segment_counts() -> np.ndarray:
    """Line segments of a square's 16 cases (corner = x + 2y): crossings halved."""
    out = []
    for case in range(16):
        ring = [case & 1, case >> 1 & 1, case >> 3 & 1, case >> 2 & 1]
        out.append(sum(ring[i] != ring[(i + 1) % 4] for i in range(4)) // 2)
    return np.array(out, np.int64)


def cell_cases(v: np.ndarray, dims: tuple[int, ...], level: float) -> np.ndarray:
    """(B, cells) case numbers of stacked blocks; 2-D blocks give square cases."""
    shape = v.reshape(len(v), *dims[::-1]) > level
    out = 0
    for corner in range(1 << len(dims)):
        cut = [slice(None)]
        for axis in reversed(range(len(dims))):
            cut.append(slice(1, None) if corner >> axis & 1 else slice(None, -1))
        out = out + (shape[tuple(cut)].astype(np.int64) << corner)
    return out.reshape(len(v), -1)


def triangles(v: np.ndarray, dims: tuple[int, int, int], level: float) -> np.ndarray:
    """(T, 3, 3) vertices of one block's surface in index coordinates; every vertex lies on a cell edge."""
    cases = cell_cases(v[None], dims, level)[0]
    nx, ny, nz = (d - 1 for d in dims)
    grid = v.reshape(dims[::-1]).astype(float)
    out = []
    for cell in np.flatnonzero((cases > 0) & (cases < 255)):
        base = np.array([cell % nx, cell // nx % ny, cell // (nx * ny)])

        def at(edge: int, base=base) -> list[float]:
            a, b = (base + [c & 1, c >> 1 & 1, c >> 2 & 1] for c in EDGES[edge])
            p, q = grid[tuple(a[::-1])], grid[tuple(b[::-1])]
            return list(a + (b - a) * (level - p) / (q - p))

        out += [[at(e) for e in t] for t in triangle_edges()[cases[cell]]]
    return np.array(out).reshape(-1, 3, 3)
