"""Maximizing sign vectors: signs z that make the norm of X^T z (the centroid value) large.

``exact`` tries all (n <= 20). ``one_flip`` starts from all +1 and flips, one by one, the row that gains most. The scalable
form, ``candidate``, re-signs all rows at once by S = X^T z (which never lowers the value, as it is convex in z) until
nothing changes, then flips the few rows that still gain on the driver, where S is tracked exactly, and checks again by
a pass. Both end where no single flip gains. At that point every sign is that of x_i S, so S is all the state there is.
"""

from __future__ import annotations

import numpy as np

from .engine import CANDIDATES, Local

MOST_PASSES = 50


def centroid_value(x: np.ndarray, z: np.ndarray) -> float:
    return float(np.linalg.norm(x.T @ z))


def exact(x: np.ndarray) -> np.ndarray:
    n = len(x)
    if n > 20:
        raise ValueError("exact search is for 20 rows at most")
    best, value = np.ones(n), -1.0
    for a in range(0, 1 << (n - 1), 4096):
        codes = np.arange(a, min(a + 4096, 1 << (n - 1)))
        z = np.where((codes[:, None] >> np.arange(n)) & 1, -1.0, 1.0)
        got = np.linalg.norm(z @ x, axis=1)
        k = int(got.argmax())
        if got[k] > value * (1 + 1e-12):
            best, value = z[k], got[k]
    return best


def one_flip(x: np.ndarray, z: np.ndarray | None = None, most: int | None = None) -> tuple[np.ndarray, int]:
    """Signs and the number of flips. A flip of row i changes the squared value by 4 (|x_i|^2 - z_i x_i S)."""
    z = np.ones(len(x)) if z is None else np.array(z, float)
    s, own = x.T @ z, np.einsum("ij,ij->i", x, x)
    scale = max(float(own.max(initial=0.0)), 1e-300)
    for flips in range(most or 20 * len(x) + 20):
        gain = own - z * (x @ s)
        i = int(gain.argmax())
        if gain[i] <= 1e-12 * scale:
            return z, flips
        s = s - 2 * z[i] * x[i]
        z[i] = -z[i]
    return z, flips + 1


def batch(engine, r=None, s: np.ndarray | None = None, most: int = MOST_PASSES) -> tuple[np.ndarray, int]:
    """S of a state where signing all rows by S changes no sign, and the passes it took."""
    s = engine.start(r) if s is None else s
    prior = None
    for n in range(1, most + 1):
        step = engine.score(r, s, prior)
        if prior is not None and step.changed == 0:
            return step.total, n
        prior, s = s, step.total
    return s, n


def candidate(engine, r=None, s: np.ndarray | None = None, most: int = MOST_PASSES, k: int = CANDIDATES) -> tuple[np.ndarray, int]:
    """As ``batch``, then single flips until none gains."""
    s = engine.start(r) if s is None else s
    prior, passes = None, 0
    while passes < most:
        step = engine.score(r, s, prior)
        passes += 1
        settled = prior is not None and step.changed == 0
        prior, s = s, step.total
        if not settled:
            continue
        e, z = engine.gainers(r, s, k)
        if not len(e):
            return s, passes
        own = np.einsum("ij,ij->i", e, e)
        least = 1e-12 * max(float(own.max()), 1e-300)
        gain = own - z * (e @ s)
        if gain.max() <= least:
            return s, passes
        while gain.max() > least:
            i = int(gain.argmax())
            s = s - 2 * z[i] * e[i]
            z[i] = -z[i]
            gain = own - z * (e @ s)
        prior = None
    return s, passes


def one_flip_sum(engine, r=None, s=None, most=MOST_PASSES):
    """The greedy form behind the same signature. One flip is one pass over the rows, so it is for matrices in memory."""
    if not isinstance(engine, Local):
        raise ValueError("sign='one_flip' needs the matrix in memory; 'candidate' ends at the same kind of optimum by passes")
    e = engine.left(r)
    z0 = np.where(e @ s >= 0, 1.0, -1.0) if s is not None else None
    z, flips = one_flip(e, z0)
    return e.T @ z, flips


METHODS = {"candidate": candidate, "batch": batch, "one_flip": one_flip_sum}


def optimal(x: np.ndarray, s: np.ndarray) -> bool:
    """No single flip gains at the state whose signs are those of x_i S."""
    return bool(np.all(np.einsum("ij,ij->i", x, x) - np.abs(x @ s) <= 1e-9 * max(1.0, float((x * x).sum(1).max()))))


def local(x) -> Local:
    return Local(x, np.zeros(np.shape(x), bool))
