"""Bitmaps of parities, which bound from below by how many elements two sets differ.

A bit tells whether an odd number of elements fell on it. The bits in which two maps differ are at
most as many as the elements of one set alone, so pairs that differ in too many are no near
duplicates. Maps grow with their sets, so the bound is as sharp for long texts as for short ones.
"""

from __future__ import annotations

import numpy as np

#: Bits of the smallest map.
LEAST = 256


def parity_bits(elements: np.ndarray) -> bytes:
    """One to two bits an element, a power of two of them, by the low bits of the elements, which are hashes."""
    size = max(LEAST, 1 << (len(elements) - 1).bit_length()) if len(elements) else LEAST
    odd = np.bincount((elements & np.uint64(size - 1)).astype(np.int64), minlength=size) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def least_difference(x: bytes, y: bytes) -> int:
    """Elements, at least, that are in one of the two sets only; the longer map is folded to the shorter one's length."""
    a, b = sorted((x, y), key=len)
    long, bits = int.from_bytes(b, "little"), 8 * len(b)
    while bits > 8 * len(a):
        bits //= 2
        long = long >> bits ^ long & (1 << bits) - 1
    return (long ^ int.from_bytes(a, "little")).bit_count()
