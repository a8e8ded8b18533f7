import numpy as np
import pytest

from treeqr.functions import kernels as K

RNG = np.random.default_rng(0)


@pytest.mark.parametrize("m,n,ib", [(7, 7, 3), (5, 8, 2), (9, 4, 4), (1, 1, 1), (6, 6, 40)])
def test_tile_factor(m, n, ib):
    a = RNG.normal(size=(m, n))
    r, v, t = K.tile_factor(a, ib)
    assert np.allclose(np.tril(r, -1), 0) and np.allclose(K.tile_apply(v, t, a), r)
    assert np.allclose(K.tile_apply(v, t, r, False), a)
    assert np.allclose(np.abs(np.diag(r)), np.abs(np.diag(np.linalg.qr(a, mode="r"))))


@pytest.mark.parametrize("rows,tri", [(5, False), (6, True), (4, True), (1, False)])
def test_stacked_kernels(rows, tri):
    r = np.triu(RNG.normal(size=(6, 6)))
    b = RNG.normal(size=(rows, 6))
    b = np.triu(b) if tri else b
    top, v, t = K.stack_factor(r, b, 4, tri)
    assert np.allclose(K.canonical(top), K.canonical(np.linalg.qr(np.vstack([r, b]), mode="r")))
    x, y = K.stack_apply(v, t, top, np.zeros_like(b), False)
    assert np.allclose(x, r) and np.allclose(y, b)
    if tri:
        assert np.allclose(np.tril(v, -1), 0)


def test_zero_column_and_rotation():
    a = RNG.normal(size=(6, 3))
    a[:, 1] = 0
    r, v, t = K.tile_factor(a, 2)
    assert np.allclose(K.tile_apply(v, t, r, False), a)
    assert K.rotation(0.0, 0.0) == (1.0, 0.0, 0.0)
    c, s, x = K.rotation(3.0, 4.0)
    assert np.isclose(x, 5) and np.isclose(c * 4 - s * 3, 0)


def test_pack():
    r = np.triu(RNG.normal(size=(5, 5)))
    assert np.array_equal(K.unpack(K.pack(r), 5), r)
    assert np.array_equal(K.unpack(K.pack(r[:2]), 5)[:2], r[:2])
