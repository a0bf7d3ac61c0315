"""Small dense algebra of the index: everything here is k x k.

With P = L C R (rows of L on the left, columns of R on the right), M = R L and
G = R R^T, the similarity of two nodes is (1 - c) (equal + c l_i^T H l_j), where
H = C G C^T + c (C M) H (C M)^T.
"""

from __future__ import annotations

import numpy as np


def solve(core: np.ndarray, cross: np.ndarray, gram: np.ndarray, c: float, eps: float = 1e-15) -> np.ndarray:
    """H, by doubling the summed terms until what is left is under ``eps``."""
    h, a = core @ gram @ core.T, np.sqrt(c) * core @ cross
    for _ in range(64):
        h = h + a @ h @ a.T
        a = a @ a
        if np.abs(a).max(initial=0.0) ** 2 * np.abs(h).max(initial=0.0) * len(h) ** 2 < eps:
            break
    return (h + h.T) / 2


def printed_core(left: np.ndarray, values: np.ndarray, right: np.ndarray, c: float) -> np.ndarray:
    """All similarities through Kronecker squares and the inverse core, literally; for at most 60 nodes and invertible values."""
    n, k = left.shape
    if n > 60:
        raise ValueError("only for at most 60 nodes")
    pair_left, pair_right = np.kron(left, left), np.kron(right, right)
    core = np.linalg.inv(np.diag(1 / np.kron(values, values)) - c * pair_right @ pair_left)
    return ((1 - c) * (np.eye(n).ravel() + c * pair_left @ core @ (pair_right @ np.eye(n).ravel()))).reshape(n, n)


def inverse(a: np.ndarray) -> np.ndarray:
    """The inverse by elimination with row exchange, in plain array operations.

    The library's own solver was seen to wait for ever in a Spark driver at 100 x 100 with several threads; why is not known.
    """
    n = len(a)
    wide = np.concatenate([np.asarray(a, dtype=float), np.eye(n)], axis=1)
    for i in range(n):
        best = i + int(np.abs(wide[i:, i]).argmax())
        if wide[best, i] == 0.0:
            raise np.linalg.LinAlgError("Singular matrix")
        wide[[i, best]] = wide[[best, i]]
        wide[i] /= wide[i, i]
        factors = wide[:, i].copy()
        factors[i] = 0.0
        wide -= factors[:, None] * wide[i]
    return wide[:, n:]


def square_root(h: np.ndarray) -> np.ndarray:
    """T with H = T T^T, so that l^T T is an embedding whose inner products give the similarities."""
    value, vector = np.linalg.eigh(h)
    return vector * np.sqrt(np.maximum(value, 0.0))


def compress(core: np.ndarray, rank: int | None = None, tol: float = 1e-12) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Singular parts of the core, at most ``rank`` of them and none under ``tol`` of the largest."""
    u, s, v = np.linalg.svd(core)
    keep = int((s > tol * max(s.max(initial=0.0), 1e-300)).sum())
    keep = min(keep, rank or keep)
    return u[:, :keep], s[:keep], v[:keep]


def whitener(gram: np.ndarray, tol: float = 1e-12) -> np.ndarray:
    """T such that columns of X T are orthonormal where X^T X is ``gram``; directions under ``tol`` of the largest go."""
    value, vector = np.linalg.eigh((gram + gram.T) / 2)
    keep = value > tol * max(value.max(initial=0.0), 1e-300)
    return vector[:, keep] / np.sqrt(value[keep])


def spectral_error(eigenvalues: np.ndarray, k: int, c: float) -> float:
    """Nuclear-norm error of rank k for a symmetric transition: the tail of c (1 - c) x^2 / (1 - c x^2), eigenvalues by magnitude."""
    x = np.sort(np.abs(np.asarray(eigenvalues)))[::-1][k:] ** 2
    return float(c * (1 - c) * (x / (1 - c * x)).sum())


def nuclear_gap(a: np.ndarray, b: np.ndarray) -> float:
    return float(np.linalg.svd(a - b, compute_uv=False).sum())
