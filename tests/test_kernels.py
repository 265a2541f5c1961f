import numpy as np
import pytest

from blockbudget.functions import cases
from blockbudget.functions.kernels import REGISTRY, histogram_entropy, interpolation_error, kernel_of, predictive_coder, register_metric, transform_coder

KNOWN = (-60, 80)

D3 = (3, 3, 3)


def block(*values):
    return np.array([values], np.float32)


def test_constant_block_scores_nothing():
    v = np.full((1, 27), 5, np.float32)
    for name in ("value_range", "variance", "interp_mse", "hist_entropy", "byte_entropy", "local_entropy_1"):
        assert kernel_of(name, KNOWN)(v, D3)[0] == 0


def test_ramp_is_rebuilt_exactly():
    z, y, x = np.meshgrid(range(3), range(3), range(3), indexing="ij")
    v = (x + 2 * y + 3 * z).reshape(1, -1).astype(np.float32)
    assert interpolation_error(v, D3)[0] == pytest.approx(0, abs=1e-12)
    assert REGISTRY["value_range"](v, D3)[0] == 12


def test_half_block():
    v = np.r_[np.zeros(32), np.ones(32)].astype(np.float32)[None]
    assert kernel_of("hist_entropy", KNOWN)(v, (4, 4, 4))[0] == pytest.approx(1)
    assert REGISTRY["variance"](v, (4, 4, 4))[0] == 0.25
    assert REGISTRY["byte_entropy"](v, (4, 4, 4))[0] == pytest.approx(2)


def test_spike():
    v = np.zeros((1, 27), np.float32)
    v[0, 13] = 27
    assert interpolation_error(v, D3)[0] == pytest.approx(27)
    assert REGISTRY["variance"](v, D3)[0] == pytest.approx(26)


def test_brute_force_interpolation():
    rng = np.random.default_rng(0)
    v = rng.normal(size=(1, 4 * 3 * 5))
    g = v.reshape(5, 3, 4)
    total = 0.0
    for z in range(5):
        for y in range(3):
            for x in range(4):
                fx, fy, fz = x / 3, y / 2, z / 4
                w = 0
                for c in range(8):
                    a, b, e = c & 1, c >> 1 & 1, c >> 2 & 1
                    w += (fx if a else 1 - fx) * (fy if b else 1 - fy) * (fz if e else 1 - fz) * g[4 * e, 2 * b, 3 * a]
                total += (g[z, y, x] - w) ** 2
    assert interpolation_error(v, (4, 3, 5))[0] == pytest.approx(total / 60)


def test_bounds_and_permutation():
    rng = np.random.default_rng(1)
    v = rng.normal(size=(6, 64)).astype(np.float32)
    assert (histogram_entropy(v, (4, 4, 4), 32, -4, 4) <= 5).all()
    p = v[:, rng.permutation(64)]
    assert np.allclose(REGISTRY["byte_entropy"](v, (4, 4, 4)), REGISTRY["byte_entropy"](p, (4, 4, 4)))
    assert not np.allclose(predictive_coder(np.sort(v, 1), (4, 4, 4)), predictive_coder(p, (4, 4, 4)))
    assert (REGISTRY["byte_entropy"](v, (4, 4, 4)) <= 24).all()


def test_scale_and_shift():
    v = np.random.default_rng(2).normal(size=(3, 27))
    assert np.allclose(REGISTRY["value_range"](3 * v + 7, D3), 3 * REGISTRY["value_range"](v, D3))
    assert np.allclose(REGISTRY["variance"](3 * v + 7, D3), 9 * REGISTRY["variance"](v, D3))


def test_sweep_has_28_variants_and_takes_users_metrics():
    assert len(REGISTRY) == 28
    register_metric("mine", lambda v, d: v.mean(1))
    assert REGISTRY.pop("mine")(block(1, 3), (2,))[0] == 2


def test_ranged_metrics_want_the_range():
    with pytest.raises(ValueError):
        kernel_of("hist_entropy", None)
    v = np.random.default_rng(5).uniform(-1, 1, (4, 64)).astype(np.float32)
    assert (kernel_of("hist_entropy", (-1, 1))(v, (4, 4, 4)) > kernel_of("hist_entropy", KNOWN)(v, (4, 4, 4))).all()


def test_predictive_coder_by_hand():
    """Each residual from the signed sum over lower neighbours, its length from Python's integers."""
    rng = np.random.default_rng(6)
    for dims in ((4, 4, 4), (5, 3, 2), (4, 4), (7,)):
        nx, ny, nz = (*dims, 1, 1)[:3]
        v = (rng.normal(size=(2, nx * ny * nz)) * 10).astype(np.float32)
        for b in range(2):
            raw = v[b].view(np.uint32).tolist()
            u = [0xFFFFFFFF - r if r >> 31 else r + 0x80000000 for r in raw]
            bits = 0
            for z in range(nz):
                for y in range(ny):
                    for x in range(nx):
                        r = 0
                        for a, c, e in np.ndindex(2, 2, 2):
                            if x >= a and y >= c and z >= e:
                                r += (-1) ** (a + c + e) * u[x - a + nx * (y - c + ny * (z - e))]
                        bits += 5 + abs(r).bit_length() + (r != 0)
            assert predictive_coder(v[b : b + 1], dims)[0] == pytest.approx(bits / (32 * len(u)))


def test_transform_coder_by_hand():
    """Cells of 4 points along every axis, lifted one axis after the other."""
    rng = np.random.default_rng(7)
    for dims in ((4, 4, 4), (5, 6), (9,), (4, 4, 1)):
        v = (rng.normal(size=(1, int(np.prod(dims)))) * 3).astype(np.float32)
        axes = [n for n in dims if n > 1]
        g, total, count = v[0].astype(float).reshape(axes[::-1]), 0, 0
        for corner in np.ndindex(*(-(-n // 4) for n in axes[::-1])):
            cell = np.array([g[tuple(min(4 * c + i, n - 1) for c, i, n in zip(corner, at, axes[::-1]))] for at in np.ndindex(*[4] * len(axes))]).reshape([4] * len(axes))
            top = abs(cell).max()
            exponent = int(np.floor(np.log2(top))) + 1
            q = {at: int(np.rint(cell[at] * 2.0 ** (26 - exponent))) for at in np.ndindex(*cell.shape)}
            for axis in range(cell.ndim):
                for line in np.ndindex(*[4] * (cell.ndim - 1)):
                    at = [(*line[:axis], i, *line[axis:]) for i in range(4)]
                    a, b, c, e = (q[k] for k in at)
                    s, t = (a + e) >> 1, (b + c) >> 1
                    q.update(zip(at, ((s + t) >> 1, s - t, a - e, b - c)))
            total += sum(max(abs(x).bit_length() - 16, 0) for x in q.values()) + 8
            count += 1
        assert transform_coder(v, dims, 16)[0] == pytest.approx(total / (32 * v.shape[1]))


def test_case_table():
    assert len(cases.triangle_edges()) == 256
    assert cases.triangle_counts()[0] == cases.triangle_counts()[255] == 0
    assert cases.triangle_counts()[1] == 1 and cases.triangle_counts()[15] == 2
    for case, tris in enumerate(cases.triangle_edges()):
        crossing = {i for i, (a, b) in enumerate(cases.EDGES) if (case >> a & 1) != (case >> b & 1)}
        assert {e for t in tris for e in t} == crossing


def test_closed_surface_has_euler_number_two():
    z, y, x = np.meshgrid(range(9), range(9), range(9), indexing="ij")
    v = 10.0 - ((x - 4) ** 2 + (y - 4) ** 2 + (z - 4) ** 2).ravel()
    t = cases.triangles(v, (9, 9, 9), 0.5)
    names = {}
    faces = [[names.setdefault(tuple(np.round(p, 9)), len(names)) for p in tri] for tri in t]
    edges = {frozenset((f[i], f[(i + 1) % 3])) for f in faces for i in range(3)}
    assert len(names) - len(edges) + len(faces) == 2
