"""Centroid decomposition X = L R^T, truncated to k columns, and the SVD for comparison.

Each column r is the normed sum S of a maximizing sign vector of what is left of X; rows lose their part along r. All r are
orthonormal, so given R everything else is local to a row: L = X R and the approximation is X R R^T.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from .engine import Local
from .signvec import METHODS, MOST_PASSES


@dataclass
class Decomposition:
    r: np.ndarray  # m x k
    values: list[float]  # centroid values
    sums: list[np.ndarray]  # S of each component, seeds of a later run
    passes: int


def cd(engine, k: int | None = None, sign: str = "candidate", warm: list[np.ndarray] | None = None, most: int = MOST_PASSES) -> Decomposition:
    """The first ``k`` components (all by default); ends early where nothing is left."""
    r, values, sums, passes = np.zeros((engine.m, 0)), [], [], 0
    scale = None
    for j in range(engine.m if k is None else k):
        seed = warm[j] if warm is not None and j < len(warm) else None
        if seed is not None:
            seed = seed - r @ (r.T @ seed)
            if np.linalg.norm(seed) < 1e-9 * max(1.0, float(np.linalg.norm(warm[j]))):
                seed = None
        s, n = METHODS[sign](engine, r, seed, most)
        passes += n
        s = s - r @ (r.T @ s)
        size = float(np.linalg.norm(s))
        scale = scale or size
        if size <= 1e-10 * max(scale, 1e-300):
            break
        r = np.column_stack([r, s / size])
        values.append(size)
        sums.append(s)
    return Decomposition(r, values, sums, passes)


def loadings(x: np.ndarray, r: np.ndarray) -> np.ndarray:
    return x @ r


def reconstruct(x: np.ndarray, r: np.ndarray) -> np.ndarray:
    return (x @ r) @ r.T


def svd(engine, k: int) -> np.ndarray:
    """The k leading right singular vectors from the m x m Gram matrix: one pass over the rows."""
    if isinstance(engine, Local):
        gram = engine.x.T @ engine.x
    else:
        m = engine.m
        gram = engine._total(lambda x, miss, o, moved: (x.T @ x).reshape(-1), m * m).reshape(m, m)
    _, v = np.linalg.eigh(gram)
    return v[:, ::-1][:, :k]


def left(engine, r: np.ndarray) -> float:
    """The norm of what ``r`` leaves of X: by one Gram pass, |X|^2 - |X R|^2."""
    if isinstance(engine, Local):
        gram = engine.x.T @ engine.x
    else:
        m = engine.m
        gram = engine._total(lambda x, miss, o, moved: (x.T @ x).reshape(-1), m * m).reshape(m, m)
    return float(np.sqrt(max(np.trace(gram) - np.trace(r.T @ gram @ r), 0.0)))
