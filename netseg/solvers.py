"""Sparse precision matrices: static and time-varying graphical lasso, in batches.

Every iteration works on a stack of matrices at once (one batched symmetric
eigendecomposition), so thousands of small problems cost one NumPy call.  With
the likelihood of n observations, n (log det T - tr(S T)), and a penalty lam on
each off-diagonal entry, the dual threshold of an entry is lam / n.
"""

from __future__ import annotations

import warnings
from dataclasses import dataclass

import numpy as np


def soft(x: np.ndarray, by) -> np.ndarray:
    return np.sign(x) * np.maximum(np.abs(x) - by, 0)


def _soft_off_diagonal(x: np.ndarray, by: np.ndarray) -> np.ndarray:
    out = soft(x, by)
    i = np.arange(x.shape[-1])
    out[..., i, i] = x[..., i, i]
    return out


def _likelihood_step(s: np.ndarray, target: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """argmin tr(S T) - log det T + weight / 2 ||T - target||^2; positive definite by construction."""
    w = np.asarray(weight).reshape(-1, 1)
    d, q = np.linalg.eigh(w[..., None] * target - s)
    e = (d + np.sqrt(d * d + 4 * w)) / (2 * w)
    return np.einsum("mij,mj,mkj->mik", q, e, q)


def _positive(sparse: np.ndarray, dense: np.ndarray) -> np.ndarray:
    """The sparse copies, or the dense iterate where a copy is not positive definite."""
    bad = np.linalg.eigvalsh(sparse)[:, 0] <= 1e-10
    out = sparse.copy()
    out[bad] = dense[bad]
    return out


def closed_form_2d(s: np.ndarray, threshold: np.ndarray) -> np.ndarray:
    """Exact solution for two variables: shrink the covariance, then invert."""
    w = s.copy()
    w[:, 0, 1] = w[:, 1, 0] = soft(s[:, 0, 1], threshold)
    det = w[:, 0, 0] * w[:, 1, 1] - w[:, 0, 1] ** 2
    out = np.empty_like(w)
    out[:, 0, 0], out[:, 1, 1] = w[:, 1, 1] / det, w[:, 0, 0] / det
    out[:, 0, 1] = out[:, 1, 0] = -w[:, 0, 1] / det
    return out


def glasso(s: np.ndarray, n: np.ndarray, lam: float, *, scaling: str = "total", abs_tol: float = 1e-5, rel_tol: float = 1e-4, max_iter: int = 1000, warm: np.ndarray | None = None, toeplitz: int = 0) -> np.ndarray:
    """Graphical lasso for a stack of covariances s (m, p, p) from n (m,) observations.

    ``toeplitz``: if positive, matrices consist of so many equal-sized blocks a
    side and entries at one block offset are averaged before they shrink.
    """
    s = np.asarray(s, dtype=np.float64)
    m, p, _ = s.shape
    n = np.maximum(np.asarray(n, dtype=np.float64), 1.0)
    threshold = np.full(m, float(lam)) if scaling == "per_sample" else lam / n
    if p == 1:
        return 1 / np.maximum(s, 1e-12)
    if p == 2 and not toeplitz:
        floored = s.copy()
        floored[:, [0, 1], [0, 1]] = np.maximum(floored[:, [0, 1], [0, 1]], 1e-9)
        return closed_form_2d(floored, threshold)
    scale = np.maximum(np.einsum("mii->m", s) / p, 1e-12)
    s = s / scale[:, None, None]  # unit variances on average: one step size suits all
    cut = (threshold / scale)[:, None, None]
    rho = np.ones(m)
    z = np.broadcast_to(np.eye(p), s.shape).copy() if warm is None else warm * scale[:, None, None]
    u = np.zeros_like(s)
    live = np.arange(m)
    theta = z.copy()
    for _ in range(max_iter):
        r = rho[live][:, None, None]
        t = _likelihood_step(s[live], z[live] - u[live], rho[live])
        mixed = 1.6 * t - 0.6 * z[live]
        new = mixed + u[live]
        if toeplitz:
            new = _block_averaged(new, toeplitz)
        new = _soft_off_diagonal(new, cut[live] / r)
        dual = np.sqrt(((new - z[live]) ** 2).sum((1, 2))) * rho[live]
        u[live] += mixed - new
        z[live], theta[live] = new, t
        primal = np.sqrt(((t - new) ** 2).sum((1, 2)))
        size = np.sqrt(np.maximum((t**2).sum((1, 2)), (new**2).sum((1, 2))))
        done = (primal <= abs_tol * p + rel_tol * size) & (dual <= abs_tol * p + rel_tol * rho[live] * np.sqrt((u[live] ** 2).sum((1, 2))))
        grow, shrink = primal > 10 * dual, dual > 10 * primal
        factor = np.where(grow, 2.0, np.where(shrink, 0.5, 1.0))
        rho[live] *= factor
        u[live] /= factor[:, None, None]
        live = live[~done]
        if not len(live):
            break
    return _positive(z, theta) / scale[:, None, None]


def _block_averaged(x: np.ndarray, blocks: int) -> np.ndarray:
    m, size, _ = x.shape
    p = size // blocks
    b = x.reshape(m, blocks, p, blocks, p).transpose(0, 1, 3, 2, 4)
    out = np.empty_like(b)
    for k in range(blocks):
        rows = np.arange(blocks - k)
        upper = b[:, rows, rows + k].mean(axis=1)
        if k == 0:
            upper = (upper + upper.transpose(0, 2, 1)) / 2
        else:
            upper = (upper + b[:, rows + k, rows].mean(axis=1).transpose(0, 2, 1)) / 2
        out[:, rows, rows + k] = upper[:, None]
        out[:, rows + k, rows] = upper.transpose(0, 2, 1)[:, None]
    return out.transpose(0, 1, 3, 2, 4).reshape(m, size, size)


def _ball(v: np.ndarray, radius) -> np.ndarray:
    """Columns of v (..., p, p) projected on the l1 ball."""
    a = np.sort(np.abs(v), axis=-2)[..., ::-1, :]
    sums = np.cumsum(a, axis=-2) - radius
    k = np.arange(1, v.shape[-2] + 1)[:, None]
    count = np.maximum((a - sums / k > 0).sum(axis=-2, keepdims=True), 1)
    level = np.take_along_axis(sums, count - 1, axis=-2) / count
    inside = np.abs(v).sum(axis=-2, keepdims=True) <= radius
    return np.where(inside, v, soft(v, np.maximum(level, 0)))


def prox_change(x: np.ndarray, kappa, psi: str) -> np.ndarray:
    """argmin psi(d) * kappa + 1/2 ||d - x||^2 for the change between neighbours.

    l1: few entries change; l2: all edges of few nodes change; laplacian: smooth
    drift; linf: a block of edges changes together; node: one node rewires.
    """
    if psi == "l1":
        return soft(x, kappa)
    if psi == "laplacian":
        return x / (1 + 2 * kappa)
    if psi == "l2":
        norm = np.sqrt((x**2).sum(axis=-2, keepdims=True))
        return np.maximum(1 - kappa / np.maximum(norm, 1e-300), 0) * x
    if psi == "linf":
        return x - _ball(x, kappa)
    if psi == "node":  # min over v of sum ||column||, x = v + v'
        v, w, u = x / 2, x / 2, np.zeros_like(x)
        for _ in range(60):
            a = w - u
            v = _node_fit(a, x)
            norm = np.sqrt(((v + u) ** 2).sum(axis=-2, keepdims=True))
            w = np.maximum(1 - kappa / np.maximum(norm, 1e-300), 0) * (v + u)
            u = u + v - w
        return w + w.swapaxes(-1, -2)
    raise ValueError(f"unknown change penalty {psi!r}")


def _node_fit(a: np.ndarray, x: np.ndarray) -> np.ndarray:
    """argmin 1/2 ||v + v' - x||^2 + 1/2 ||v - a||^2: the symmetric part moves two fifths of the way."""
    return a + 2 * (x - a - a.swapaxes(-1, -2)) / 5


class NotConverged(UserWarning):
    """A solver stopped at its limit of iterations."""


@dataclass(frozen=True)
class Chain:
    """The networks along a chain and how the solver ended: iterations, and the residuals against what they may be."""

    theta: np.ndarray
    iterations: int
    primal: float
    dual: float
    converged: bool


def components_of(s: np.ndarray, threshold: float) -> np.ndarray:
    """The block of each variable: variables are in one if a path of entries above the threshold joins them."""
    near = np.abs(s) > threshold
    np.fill_diagonal(near, True)
    label = np.arange(len(s))
    while True:
        low = np.where(near, label[None, :], len(s)).min(axis=1)
        low = low[low]
        if np.array_equal(low, label):
            return label
        label = low


def screened_glasso(s: np.ndarray, n: float, lam: float, *, scaling: str = "total", **limits) -> tuple[np.ndarray, np.ndarray]:
    """(network, block of each variable) of one covariance, solved block by block.

    Variables that no entry above the threshold joins are independent in the
    solution, so blocks are solved apart, with the same result as the whole: a
    block of one is the inverse of its variance, blocks of one size are solved
    as one stack.
    """
    s = np.asarray(s, dtype=np.float64)
    label = components_of(s, lam if scaling == "per_sample" else lam / max(n, 1.0))
    out = np.zeros_like(s)
    sizes: dict[int, list[np.ndarray]] = {}
    for block in np.unique(label):
        members = np.flatnonzero(label == block)
        sizes.setdefault(len(members), []).append(members)
    for blocks in sizes.values():
        stack = np.stack([s[np.ix_(b, b)] for b in blocks])
        for b, theta in zip(blocks, glasso(stack, np.full(len(blocks), float(n)), lam, scaling=scaling, **limits)):
            out[np.ix_(b, b)] = theta
    return out, label


def tv_chain(s: np.ndarray, n: np.ndarray, lam: float, beta: float, psi: str = "l1", *, scaling: str = "total", abs_tol: float = 1e-4, rel_tol: float = 1e-3, max_iter: int = 300, rho: float = 1.0) -> Chain:
    """Graphical lasso along a chain of m segments, with beta * psi on the change between neighbours.

    Copies of each matrix meet in consensus: one for sparsity, one for either
    neighbour.  beta = 0 gives m separate problems.  The chain is solved in
    units of its mean variance, so data in other units give the same networks
    in these units, and the step size follows the residuals.  With ``per_sample``
    lam is multiplied by the observations of a segment, beta by the mean of its pair.
    """
    s, n = np.asarray(s, dtype=np.float64), np.maximum(np.asarray(n, dtype=np.float64), 1.0)
    m, p, _ = s.shape
    if m == 1 or beta == 0 or p == 1:
        return Chain(glasso(s, n, lam, scaling=scaling, abs_tol=abs_tol, rel_tol=rel_tol, max_iter=max_iter), 0, 0.0, 0.0, True)
    z0 = glasso(s, n, lam, scaling=scaling, abs_tol=1e-2, rel_tol=1e-2, max_iter=50)
    unit = max(float(np.einsum("mii->m", s).mean()) / p, 1e-12)
    s, z0 = s / unit, z0 * unit
    each, between = (lam * n, beta * (n[:-1] + n[1:]) / 2) if scaling == "per_sample" else (np.full(m, float(lam)), np.full(m - 1, float(beta)))
    each, between = each[:, None, None] / unit, between[:, None, None] / unit ** (2 if psi == "laplacian" else 1)
    r = rho * float(np.median(n)) / 4
    u0 = np.zeros_like(s)
    left, right = z0[:-1].copy(), z0[1:].copy()  # copies for each pair of neighbours
    ul, ur = np.zeros_like(left), np.zeros_like(right)
    copies = np.full(m, 3.0)
    copies[[0, -1]] = 2.0
    theta, gap, change, done, count = z0, np.inf, np.inf, False, 0
    for count in range(1, max_iter + 1):
        target = z0 - u0
        target[:-1] += left - ul
        target[1:] += right - ur
        target /= copies[:, None, None]
        theta = _likelihood_step(s, (target + target.swapaxes(1, 2)) / 2, r * copies / n)
        new0 = _soft_off_diagonal(theta + u0, each / r)
        a, b = theta[:-1] + ul, theta[1:] + ur
        d = prox_change(b - a, 2 * between / r, psi)
        new_left, new_right = (a + b - d) / 2, (a + b + d) / 2
        change = r * np.sqrt(((new0 - z0) ** 2).sum() + ((new_left - left) ** 2).sum() + ((new_right - right) ** 2).sum())
        z0, left, right = new0, new_left, new_right
        e0, el, er = theta - z0, theta[:-1] - left, theta[1:] - right
        u0 += e0
        ul += el
        ur += er
        gap = np.sqrt((e0**2).sum() + (el**2).sum() + (er**2).sum())
        size = np.sqrt(3 * max((theta**2).sum(), (z0**2).sum()))
        scale = np.sqrt((u0**2).sum() + (ul**2).sum() + (ur**2).sum()) * r
        floor = abs_tol * p * np.sqrt(3 * m)
        done = gap <= floor + rel_tol * size and change <= floor + rel_tol * scale
        if done:
            break
        if count % 10 == 0:  # relative residuals decide, so that no unit matters
            primal, dual = gap / max(size, 1e-300), change / max(scale, 1e-300)
            factor = 2.0 if primal > 5 * dual else 0.5 if dual > 5 * primal else 1.0
            r *= factor
            u0, ul, ur = u0 / factor, ul / factor, ur / factor
    return Chain(_positive(z0, theta) / unit, count, float(gap), float(change), bool(done))


def tv_glasso(s: np.ndarray, n: np.ndarray, lam: float, beta: float, psi: str = "l1", **limits) -> np.ndarray:
    """The networks of ``tv_chain``; warns where it stopped at its limit."""
    found = tv_chain(s, n, lam, beta, psi, **limits)
    if not found.converged:
        warnings.warn(f"the chain stopped after {found.iterations} iterations with residuals {found.primal:.2g} and {found.dual:.2g}", NotConverged, stacklevel=2)
    return found.theta
