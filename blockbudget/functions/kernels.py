"""Score kernels on a stack of equal-shaped blocks: (B, N) float arrays in, (B,) doubles out.

Values lie x fastest, then y, then z. Higher scores mean more relevant blocks. Nulls and NaNs
are replaced by the block's mean first; a block without any value scores 0.
"""

from __future__ import annotations

import zlib
from functools import lru_cache

import numpy as np


def clean(values: np.ndarray) -> np.ndarray:
    bad = ~np.isfinite(values)
    if not bad.any():
        return values
    out = values.copy()
    good = np.where(bad, 0, values)
    n = (~bad).sum(1)
    mean = good.sum(1) / np.maximum(n, 1)
    out[bad] = np.broadcast_to(mean[:, None], out.shape)[bad]
    return out


def value_range(v: np.ndarray, dims) -> np.ndarray:
    return v.max(1).astype(np.float64) - v.min(1)


def variance(v: np.ndarray, dims, ddof: int = 0) -> np.ndarray:
    """From sums of values and squares, so whole numbers give exact sums."""
    d, n = v.astype(np.float64), v.shape[1]
    return np.maximum(n * np.einsum("ij,ij->i", d, d) - d.sum(1) ** 2, 0) / (n * max(n - ddof, 1))


def deviation(v: np.ndarray, dims) -> np.ndarray:
    return np.sqrt(variance(v, dims))


@lru_cache(maxsize=64)
def lattice_weights(dims: tuple[int, ...], keep: int = 2) -> tuple[np.ndarray, np.ndarray]:
    """Indices of the kept lattice points (``keep`` an axis, ends included) and the (N, K) weights of a multilinear rebuild."""
    index, weight = np.zeros(1, np.int64), np.ones((1, 1))
    stride = 1
    for n in dims:
        k = min(keep, n)
        kept = np.unique(np.rint(np.linspace(0, n - 1, k)).astype(np.int64))
        w = np.zeros((n, len(kept)))
        for i in range(n):
            j = min(np.searchsorted(kept, i, "right") - 1, max(len(kept) - 2, 0))
            if len(kept) == 1:
                w[i, 0] = 1
                continue
            f = (i - kept[j]) / (kept[j + 1] - kept[j])
            w[i, j], w[i, j + 1] = 1 - f, f
        index = (kept[:, None] * stride + index[None, :]).ravel()
        weight = np.kron(w, weight)
        stride *= n
    return index, weight


def interpolation_error(v: np.ndarray, dims, keep: int = 2) -> np.ndarray:
    """Mean squared gap to the rebuild from a few lattice points: one product with shared weights."""
    index, weight = lattice_weights(tuple(dims), keep)
    d = v.astype(np.float64)
    gap = d - d[:, index] @ weight.T
    return (gap * gap).mean(1)


def slice_error(v: np.ndarray, dims) -> np.ndarray:
    """Bilinear error of each layer, averaged."""
    layers = v.reshape(len(v), -1, dims[0] * dims[1])
    flat = layers.reshape(-1, dims[0] * dims[1])
    return interpolation_error(flat, dims[:2]).reshape(len(v), -1).mean(1)


def _counts(bins: np.ndarray, size: int) -> np.ndarray:
    """How often each of ``size`` numbers occurs in each row; long rows one by one, short ones together."""
    if bins.shape[1] >= 4096:
        return np.stack([np.bincount(row, minlength=size) for row in bins])
    flat = bins.astype(np.int64) + np.arange(len(bins))[:, None] * size
    return np.bincount(flat.ravel(), minlength=len(bins) * size).reshape(len(bins), size)


def _entropy(counts: np.ndarray) -> np.ndarray:
    n = counts.sum(1, keepdims=True)
    p = counts / np.maximum(n, 1)
    return -(p * np.log2(np.where(p > 0, p, 1))).sum(1)


def histogram_entropy(v: np.ndarray, dims, bins: int = 256, low: float | None = None, high: float | None = None) -> np.ndarray:
    """Entropy in bits of a histogram over the variable's known range; ``low`` None takes each block's own range."""
    d = v.astype(np.float64)
    if low is None:
        lo = d.min(1, keepdims=True)
        width = np.maximum(d.max(1, keepdims=True) - lo, 1e-300)
    else:
        lo, width = low, high - low
    b = np.clip(np.floor((d - lo) / width * bins), 0, bins - 1).astype(np.int64)
    return _entropy(_counts(b, bins))


def local_entropy(v: np.ndarray, dims, radius: int, low: float, high: float, bins: int = 32, how: str = "mean") -> np.ndarray:
    """Entropy around each point within the block, then its mean or maximum; windows are cut at the block's faces."""
    shape = (*dims, *[1] * (3 - len(dims)))
    b = np.clip(np.floor((v.astype(np.float64) - low) / (high - low) * bins), 0, bins - 1).astype(np.int64).reshape(len(v), *shape[::-1])
    out = np.zeros((len(v), v.shape[1]))
    at = 0
    for z in range(shape[2]):
        for y in range(shape[1]):
            for x in range(shape[0]):
                part = b[:, max(z - radius, 0) : z + radius + 1, max(y - radius, 0) : y + radius + 1, max(x - radius, 0) : x + radius + 1].reshape(len(v), -1)
                flat = part + np.arange(len(v))[:, None] * bins
                out[:, at] = _entropy(np.bincount(flat.ravel(), minlength=len(v) * bins).reshape(len(v), bins))
                at += 1
    return out.mean(1) if how == "mean" else out.max(1)


def byte_entropy(v: np.ndarray, dims, double: bool = False, positions: tuple[int, ...] | None = None) -> np.ndarray:
    """Sum over byte positions of the entropy of the bytes found there."""
    raw = np.ascontiguousarray(v.astype("<f8" if double else "<f4", copy=False)).view(np.uint8).reshape(len(v), v.shape[1], -1)
    total = np.zeros(len(v))
    for p in range(raw.shape[2]) if positions is None else positions:
        total += _entropy(_counts(raw[:, :, p], 256))
    return total


def text_entropy(texts: list[bytes | None]) -> np.ndarray:
    """The same for texts, whose bytes have one position."""
    counts = np.stack([np.bincount(np.frombuffer(t or b"", np.uint8), minlength=256) for t in texts]) if texts else np.zeros((0, 256))
    return _entropy(counts)


def _ordered_integers(v: np.ndarray, bits: int = 32) -> np.ndarray:
    """Floats as integers in the same order, cut to their leading bits."""
    u = np.ascontiguousarray(v.astype("<f4")).view(np.uint32).astype(np.int64)
    u = np.where(u >> 31, 0xFFFFFFFF - u, u + 0x80000000)
    return u >> (32 - bits)


def predictive_coder(v: np.ndarray, dims, bits: int = 32, shaped: bool = True) -> np.ndarray:
    """Coded size over raw size when each value is foretold from its lower neighbours and the residual's length is paid."""
    u = _ordered_integers(v, bits)
    shape = (*dims, *[1] * (3 - len(dims))) if shaped else (v.shape[1], 1, 1)
    r = u.reshape(len(v), *shape[::-1])
    for axis in (1, 2, 3):  # differences along every axis in turn leave the parallelepiped residual
        if r.shape[axis] > 1:
            r = np.diff(r, axis=axis, prepend=np.take(r, [0], axis) * 0)
    magnitude = np.abs(r.reshape(len(v), -1))
    length = np.frexp(magnitude.astype(np.float64))[1]  # bits of the magnitude, 0 for 0
    return (5 + length + (magnitude > 0)).sum(1) / (32.0 * v.shape[1])  # 5 tell the length, one the sign


def _cells(d: np.ndarray, dims) -> np.ndarray:
    """(B, cells, 4, ...): the block cut into cells of 4 points along each axis longer than 1; edges repeat where it does not divide."""
    shape = [n for n in dims[::-1] if n > 1] or [1]
    g = np.pad(d.reshape(len(d), *shape), [(0, 0), *((0, -n % 4) for n in shape)], mode="edge")
    g = g.reshape(len(d), *(k for n in g.shape[1:] for k in (n // 4, 4)))
    k = len(shape)
    order = (0, *range(1, 2 * k, 2), *range(2, 2 * k + 1, 2))
    return g.transpose(order).reshape(len(d), -1, *[4] * k)


def _lifted(q: np.ndarray, axis: int) -> np.ndarray:
    a, b, c, e = (np.take(q, i, axis) for i in range(4))
    s, t = (a + e) >> 1, (b + c) >> 1
    return np.stack([(s + t) >> 1, s - t, a - e, b - c], axis)


def transform_coder(v: np.ndarray, dims, rate: int | None = 16, tolerance: float = 0.0) -> np.ndarray:
    """Coded size over raw size of cells of 4 points an axis: a common exponent, integer lifting along every axis, dropped bit planes."""
    cells = _cells(v.astype(np.float64), dims)
    inner = tuple(range(2, cells.ndim))
    top = np.abs(cells).max(inner)
    exponent = np.frexp(top)[1]
    q = np.rint(cells * np.exp2(26.0 - exponent).reshape(*top.shape, *[1] * len(inner))).astype(np.int64)
    for axis in inner:
        q = _lifted(q, axis)
    length = np.frexp(np.abs(q).astype(np.float64))[1].reshape(*top.shape, -1)
    if rate is not None:
        drop = np.full(top.shape, 32 - rate)
    else:
        drop = np.maximum(np.floor(np.log2(tolerance) - exponent + 26), 0) if tolerance else np.zeros(top.shape)
    kept = np.maximum(length - drop[..., None], 0)
    return (kept.sum((1, 2)) + 8 * kept.shape[1]) / (32.0 * v.shape[1])


def dictionary_coder(v: np.ndarray, dims, level: int = 6, transposed: bool = False) -> np.ndarray:
    raw = np.ascontiguousarray(v.astype("<f4")).view(np.uint8).reshape(len(v), -1, 4)
    raw = raw.transpose(0, 2, 1) if transposed else raw
    return np.array([len(zlib.compress(r.tobytes(), level)) for r in raw]) / (4.0 * v.shape[1])


#: The metrics the experiments compare, and all variants of the sweep.
SIX = ("value_range", "variance", "interp_mse", "hist_entropy", "byte_entropy", "predictive_coder")

REGISTRY = {
    "value_range": value_range,
    "variance": variance,
    "deviation": deviation,
    "interp_mse": interpolation_error,
    "interp_mse_3": lambda v, d: interpolation_error(v, d, 3),
    "interp_mse_slices": slice_error,
    "hist_entropy": lambda v, d, low, high: histogram_entropy(v, d, 256, low, high),
    "hist_entropy_32": lambda v, d, low, high: histogram_entropy(v, d, 32, low, high),
    "hist_entropy_1024": lambda v, d, low, high: histogram_entropy(v, d, 1024, low, high),
    "hist_entropy_auto": histogram_entropy,
    "local_entropy_1": lambda v, d, low, high: local_entropy(v, d, 1, low, high),
    "local_entropy_2": lambda v, d, low, high: local_entropy(v, d, 2, low, high),
    "byte_entropy": byte_entropy,
    "byte_entropy_64": lambda v, d: byte_entropy(v, d, True),
    "byte_entropy_high": lambda v, d: byte_entropy(v, d, False, (2, 3)),
    "predictive_coder": predictive_coder,
    "predictive_coder_24": lambda v, d: predictive_coder(v, d, 24),
    "predictive_coder_16": lambda v, d: predictive_coder(v, d, 16),
    "predictive_coder_8": lambda v, d: predictive_coder(v, d, 8),
    "predictive_coder_flat": lambda v, d: predictive_coder(v, d, 32, False),
    "transform_coder_4": lambda v, d: transform_coder(v, d, 4),
    "transform_coder_8": lambda v, d: transform_coder(v, d, 8),
    "transform_coder_16": transform_coder,
    "transform_coder_tol": lambda v, d: transform_coder(v, d, None, 1e-3),
    "dictionary_coder_1": lambda v, d: dictionary_coder(v, d, 1),
    "dictionary_coder_6": dictionary_coder,
    "dictionary_coder_9": lambda v, d: dictionary_coder(v, d, 9),
    "dictionary_coder_shuffled": lambda v, d: dictionary_coder(v, d, 6, True),
}


#: Variants that need the variable's known range: their kernels take (values, dims, low, high).
RANGED = {"hist_entropy", "hist_entropy_32", "hist_entropy_1024", "local_entropy_1", "local_entropy_2"}


def kernel_of(name: str, known: tuple[float, float] | None):
    """The kernel as a function of (values, dims); ``known`` is the range of the variable."""
    kernel = REGISTRY[name]
    if name not in RANGED:
        return kernel
    if known is None:
        raise ValueError(f"{name} needs the known range of the variable")
    return lambda v, d: kernel(v, d, float(known[0]), float(known[1]))


def register_metric(name: str, kernel, ranged: bool = False) -> None:
    """A user's own metric: a function of (values (B, N), dims) that gives B scores; ``ranged``: of (values, dims, low, high)."""
    REGISTRY[name] = kernel
    (RANGED.add if ranged else RANGED.discard)(name)
