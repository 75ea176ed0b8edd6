"""Clusters of segments by hard EM, with the number of clusters chosen by description length (NumPy side)."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from . import mdl
from .config import NetsegConfig
from .solvers import glasso


@dataclass(frozen=True)
class Clustering:
    labels: np.ndarray
    theta: np.ndarray
    sizes: np.ndarray
    model_cost: float
    data_cost: float
    objective: list[float]

    @property
    def cost(self) -> float:
        return self.model_cost + self.data_cost


def scores(n: np.ndarray, sxx: np.ndarray, theta: np.ndarray) -> np.ndarray:
    """Log-likelihood of each segment (rows) under each cluster (columns)."""
    logdet = np.linalg.slogdet(theta)[1]
    return n[:, None] * logdet - np.einsum("mij,kij->mk", sxx, theta)


def _refit(n: np.ndarray, sxx: np.ndarray, labels: np.ndarray, k: int, cfg: NetsegConfig) -> tuple[np.ndarray, np.ndarray]:
    size, total = np.zeros(k), np.zeros((k, *sxx.shape[1:]))
    np.add.at(size, labels, n)
    np.add.at(total, labels, sxx)
    s = total / np.maximum(size, 1)[:, None, None]
    return glasso(s, size, cfg.lam, scaling=cfg.lambda_scaling, abs_tol=cfg.abs_tol, rel_tol=cfg.rel_tol), size


def initialise(n: np.ndarray, sxx: np.ndarray, k: int, cfg: NetsegConfig, rng: np.random.Generator | None) -> np.ndarray:
    """k starting networks by farthest-first on likelihood regret; with ``rng`` the choices are random in proportion to it."""
    own = glasso(sxx / np.maximum(n, 1)[:, None, None], n, cfg.lam, scaling=cfg.lambda_scaling, abs_tol=1e-3, rel_tol=1e-2, max_iter=100)
    best = mdl.log_likelihood(n, sxx / np.maximum(n, 1)[:, None, None], own)
    first = int(np.argmax(n)) if rng is None else int(rng.choice(len(n), p=n / n.sum()))
    chosen = [first]
    regret = np.maximum(best - scores(n, sxx, own[[first]])[:, 0], 0)
    while len(chosen) < k:
        weight = regret.copy()
        weight[chosen] = 0
        if weight.sum() <= 0:
            weight = np.where(np.isin(np.arange(len(n)), chosen), 0, n)
        nxt = int(np.argmax(weight)) if rng is None else int(rng.choice(len(n), p=weight / weight.sum()))
        chosen.append(nxt)
        regret = np.minimum(regret, np.maximum(best - scores(n, sxx, own[[nxt]])[:, 0], 0))
    return own[chosen]


def _run(n: np.ndarray, sxx: np.ndarray, theta: np.ndarray, cfg: NetsegConfig) -> Clustering | None:
    k = len(theta)
    labels, objective, reseeded = None, [], False
    for _ in range(cfg.em_max_iter):
        by = scores(n, sxx, theta)
        new = np.argmax(by, axis=1)
        empty = np.setdiff1d(np.arange(k), new)
        if len(empty):
            if reseeded or len(n) < k:
                return None
            worst = np.argsort((by.max(axis=1) / n), kind="stable")[: len(empty)]
            new[worst], reseeded = empty, True
        if labels is not None and np.array_equal(new, labels):
            break
        labels = new
        theta, size = _refit(n, sxx, labels, k, cfg)
        if (size == 0).any():
            return None
        off = np.abs(theta).sum((1, 2)) - np.abs(np.einsum("kii->ki", theta)).sum(1)
        lam = cfg.lam * (size if cfg.lambda_scaling == "per_sample" else np.ones(k))
        objective.append(float(-scores(n, sxx, theta)[np.arange(len(n)), labels].sum() + (lam * off).sum()))
    ll = np.bincount(labels, scores(n, sxx, theta)[np.arange(len(n)), labels], minlength=k)
    model, data = mdl.total_cost(theta, size, ll, cfg)
    return Clustering(labels, theta, size, model, data, objective)


def fit_k(n: np.ndarray, sxx: np.ndarray, k: int, cfg: NetsegConfig) -> Clustering | None:
    """The cheapest of several starts at a fixed number of clusters; None if k can't be filled."""
    if k > len(n):
        return None
    found = []
    for i in range(cfg.n_init if k > 1 else 1):
        rng = np.random.default_rng((cfg.seed, k, i)) if i else None
        if (run := _run(n, sxx, initialise(n, sxx, k, cfg, rng), cfg)) is not None:
            found.append(run)
    return min(found, key=lambda c: c.cost) if found else None


def select_k(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> tuple[Clustering, list[tuple[int, float, float]]]:
    """Raises k until the total cost has risen ``patience`` times in a row; returns the best seen and all costs."""
    n, sxx = np.asarray(n, dtype=np.float64), np.asarray(sxx, dtype=np.float64)
    best, tried, rises = None, [], 0
    for k in range(1, min(cfg.k_max, len(n)) + 1):
        now = fit_k(n, sxx, k, cfg)
        if now is None:
            break
        tried.append((k, now.model_cost, now.data_cost))
        if best is None or now.cost < best.cost - 1e-9:
            best, rises = now, 0
        else:
            rises += 1
            if rises >= cfg.patience:
                break
    return best, tried
