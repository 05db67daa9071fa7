"""Small dense systems on the driver."""

from __future__ import annotations

import numpy as np


def pinv_small(a: np.ndarray, rcond: float = 1e-12) -> tuple[np.ndarray, int]:
    """The Moore-Penrose inverse and the rank: singular values below rcond times the largest are dropped."""
    u, s, vt = np.linalg.svd(np.asarray(a, float))
    keep = s > rcond * (s[0] if len(s) else 0.0)
    inverse = (vt[: len(s)][keep].T / s[keep]) @ u[:, : len(s)][:, keep].T
    return inverse, int(keep.sum())


def solve_scaled(a: np.ndarray, b: np.ndarray, rcond: float = 1e-12) -> tuple[np.ndarray, int, np.ndarray]:
    """Solves a symmetric system after scaling its diagonal to 1; (solution, rank, inverse). A deficient
    system is solved unscaled, so that its solution is the one of least norm."""
    d = np.sqrt(np.clip(np.diag(a), 0, None))
    d = np.where(d > 0, d, 1.0)
    inverse, rank = pinv_small(a / np.outer(d, d), rcond)
    if rank < len(a):
        inverse, rank = pinv_small(a, rcond)
        return inverse @ b, rank, inverse
    inverse = inverse / np.outer(d, d)
    return inverse @ b, rank, inverse
