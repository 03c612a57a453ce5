"""Dense kernels against NumPy and hand-checked values."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from blockinv.functions import kernels
from blockinv.sources import builders


def matrix(n, seed):
    return np.random.default_rng(seed).random((n, n)) - 0.5


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 90), st.integers(0, 999), st.sampled_from([1, 3, 16, 64]))
def test_leaf_factors_multiply_back(n, seed, panel):
    a = matrix(n, seed)
    packed, perm, worst = kernels.lu_leaf(a, panel=panel)
    low, up = kernels.unpack(packed)
    assert np.allclose(low @ up, a[perm], atol=1e-10) and np.abs(low).max() <= 1 + 1e-12 and worst > 0


def test_leaf_equals_element_formulas_without_pivoting():
    a = matrix(12, 1) + 6 * np.eye(12)
    packed, perm, _ = kernels.lu_leaf(a, pivot=False)
    for got, want in zip(kernels.unpack(packed), kernels.lu_doolittle(a)):
        assert np.allclose(got, want)
    assert (perm == np.arange(12)).all()


def test_hand_checked_values():
    a = np.array([[2.0, 1.0], [4.0, 3.0]])
    packed, perm, worst = kernels.lu_leaf(a)
    assert perm.tolist() == [1, 0] and packed.tolist() == [[4.0, 3.0], [0.5, -0.5]] and worst == 0.5
    assert np.allclose(kernels.gauss_jordan(np.array([[1.0, 2], [3, 5]])), [[-5, 2], [3, -1]])
    u, v = np.arange(1.0, 6), np.arange(5.0)
    rank1 = np.eye(5) + np.outer(u, v)
    assert np.allclose(kernels.gauss_jordan(rank1), np.eye(5) - np.outer(u, v) / (1 + v @ u))


@pytest.mark.parametrize("n", [1, 5, 33, 70])
def test_triangles_and_other_inverses(n):
    a = matrix(n, n) + np.eye(n)
    low = np.tril(a, -1) + np.eye(n)
    up = np.triu(a) + 2 * np.eye(n)
    b = matrix(n, n + 1)
    assert np.allclose(low @ kernels.solve_lower(low, b, unit=True), b)
    assert np.allclose(up @ kernels.solve_upper(up, b), b)
    cols = np.arange(0, n, 2)
    assert np.allclose(kernels.lower_inverse_columns(up.T, cols), np.linalg.inv(up.T)[:, cols])
    for modified in (True, False):
        q, r = kernels.gram_schmidt(up, modified)
        assert np.allclose(q @ r, up) and np.allclose(q.T @ q, np.eye(n), atol=1e-8)
    assert np.allclose(kernels.svd_inverse(up) @ up, np.eye(n), atol=1e-8)
    assert np.allclose(kernels.gemm(a, b.T), kernels.gemm_untransposed(a, b))


def test_no_pivot_is_reported():
    assert kernels.lu_leaf(np.zeros((3, 3)))[2] == 0
    with pytest.raises(kernels.SingularBlockError):
        kernels.gauss_jordan(np.ones((2, 2)))
    with pytest.raises(kernels.SingularBlockError):
        kernels.svd_inverse(np.diag([1.0, 0.0]))


def test_generated_matrix_is_well_conditioned():
    assert np.linalg.cond(builders.hash_array(64)) < 200 and np.abs(builders.hash_array(64)).max() <= 0.5
