"""NumPy kernels on one dense block; they run inside Arrow group functions."""

from __future__ import annotations

import numpy as np


class SingularBlockError(ArithmeticError):
    """A leaf has no usable pivot; carries where and how small it was."""

    def __init__(self, node: str, pivot: float):
        super().__init__(f"no usable pivot in block {node}: {pivot:.3g}")
        self.node, self.pivot = node, pivot


def _panel(a: np.ndarray, perm: np.ndarray, k0: int, k1: int, pivot: bool, tol: float) -> float:
    """Factorise columns [k0, k1) of ``a`` in place over all rows from k0; the smallest pivot met."""
    worst = np.inf
    for k in range(k0, k1):
        if pivot:
            p = k + int(np.argmax(np.abs(a[k:, k])))
            if p != k:
                a[[k, p]] = a[[p, k]]
                perm[[k, p]] = perm[[p, k]]
        top = abs(a[k, k])
        worst = min(worst, top)
        if top <= tol:
            return worst
        a[k + 1 :, k] /= a[k, k]
        a[k + 1 :, k + 1 : k1] -= np.outer(a[k + 1 :, k], a[k, k + 1 : k1])
    return worst


def lu_leaf(a: np.ndarray, pivot: bool = True, panel: int = 64, tol: float = 0.0) -> tuple[np.ndarray, np.ndarray, float]:
    """Packed LU of ``a`` with rows ``perm``: a[perm] = L U, L unit lower. Also the smallest pivot.

    Stops early (pivot <= tol) with whatever has been factorised; the caller decides what to do.
    """
    a = np.array(a, float)
    n = len(a)
    perm = np.arange(n)
    worst = np.inf
    for k0 in range(0, n, panel):
        k1 = min(n, k0 + panel)
        worst = min(worst, _panel(a, perm, k0, k1, pivot, tol))
        if worst <= tol:
            return a, perm, worst
        if k1 < n:
            a[k0:k1, k1:] = solve_lower(a[k0:k1, k0:k1], a[k0:k1, k1:], unit=True)
            a[k1:, k1:] -= a[k1:, k0:k1] @ a[k0:k1, k1:]
    return a, perm, worst


def lu_doolittle(a: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """L and U element by element from the product formulas, no pivoting; reference for tests."""
    n = len(a)
    lower, upper = np.eye(n), np.zeros((n, n))
    for i in range(n):
        for j in range(i, n):
            upper[i, j] = a[i, j] - lower[i, :i] @ upper[:i, j]
        for r in range(i + 1, n):
            lower[r, i] = (a[r, i] - lower[r, :i] @ upper[:i, i]) / upper[i, i]
    return lower, upper


def unpack(lu: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return np.tril(lu, -1) + np.eye(len(lu)), np.triu(lu)


def solve_lower(lower: np.ndarray, b: np.ndarray, unit: bool = False, base: int = 32) -> np.ndarray:
    """X with lower @ X = b, by halving; only the lower triangle is read."""
    n = len(lower)
    if n <= base:
        x = np.array(b, float)
        for i in range(n):
            if i:
                x[i] -= lower[i, :i] @ x[:i]
            if not unit:
                x[i] /= lower[i, i]
        return x
    h = n // 2
    top = solve_lower(lower[:h, :h], b[:h], unit, base)
    return np.vstack([top, solve_lower(lower[h:, h:], b[h:] - lower[h:, :h] @ top, unit, base)])


def solve_upper(upper: np.ndarray, b: np.ndarray, base: int = 32) -> np.ndarray:
    """X with upper @ X = b (back substitution)."""
    n = len(upper)
    if n <= base:
        x = np.array(b, float)
        for i in range(n - 1, -1, -1):
            if i + 1 < n:
                x[i] -= upper[i, i + 1 :] @ x[i + 1 :]
            x[i] /= upper[i, i]
        return x
    h = n // 2
    low = solve_upper(upper[h:, h:], b[h:], base)
    return np.vstack([solve_upper(upper[:h, :h], b[:h] - upper[:h, h:] @ low, base), low])


def lower_inverse_columns(lower: np.ndarray, columns: np.ndarray, unit: bool = False) -> np.ndarray:
    """The given columns of the inverse of a lower triangle; each is found on its own, rows above it are zero."""
    n = len(lower)
    out = np.zeros((n, len(columns)))
    order = np.argsort(columns)
    for at in order:
        j = int(columns[at])
        e = np.zeros((n - j, 1))
        e[0] = 1.0
        out[j:, at] = solve_lower(lower[j:, j:], e, unit)[:, 0]
    return out


def gauss_jordan(a: np.ndarray) -> np.ndarray:
    """Inverse by eliminating the tableau [a | I] column by column, largest pivot first."""
    n = len(a)
    t = np.hstack([np.array(a, float), np.eye(n)])
    for k in range(n):
        p = k + int(np.argmax(np.abs(t[k:, k])))
        if t[p, k] == 0:
            raise SingularBlockError(str(k), 0.0)
        t[[k, p]] = t[[p, k]]
        t[k] /= t[k, k]
        rest = np.arange(n) != k
        t[rest] -= np.outer(t[rest, k], t[k])
    return t[:, n:]


def gram_schmidt(a: np.ndarray, modified: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Q and R with orthonormal columns, one vector after another."""
    n = a.shape[1]
    q, r = np.array(a, float), np.zeros((n, n))
    for k in range(n):
        if not modified:
            r[:k, k] = q[:, :k].T @ a[:, k]
            q[:, k] = a[:, k] - q[:, :k] @ r[:k, k]
        r[k, k] = np.linalg.norm(q[:, k])
        q[:, k] /= r[k, k]
        if modified:
            r[k, k + 1 :] = q[:, k] @ q[:, k + 1 :]
            q[:, k + 1 :] -= np.outer(q[:, k], r[k, k + 1 :])
    return q, r


def svd_inverse(a: np.ndarray, tol: float = 0.0) -> np.ndarray:
    u, w, vt = np.linalg.svd(a)
    if w.min() <= tol * w.max():
        raise SingularBlockError("svd", float(w.min()))
    return (vt.T / w) @ u.T


def gemm(x: np.ndarray, y_t: np.ndarray) -> np.ndarray:
    """x @ y with y held transposed, so that both operands are walked along their rows."""
    return x @ y_t.T


def gemm_untransposed(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """x @ y one output element at a time down the columns of row-major y: the access order that transposing avoids."""
    out = np.empty((x.shape[0], y.shape[1]))
    for j in range(y.shape[1]):
        column = y[:, j]
        for i in range(x.shape[0]):
            out[i, j] = x[i] @ column
    return out
