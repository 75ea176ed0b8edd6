"""The methods compared with, reimplemented from published descriptions (NumPy side).

They label single observations of one series x (T, p).
"""

from __future__ import annotations

import numpy as np

from . import cuts, em, mdl
from .config import NetsegConfig
from .solvers import glasso


def _moments(x: np.ndarray, every: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    seg = np.arange(len(x)) // every
    starts = np.flatnonzero(np.append(True, np.diff(seg) > 0))
    return np.diff(np.append(starts, len(x))).astype(float), np.add.reduceat(np.einsum("ti,tj->tij", x, x), starts, axis=0), starts


def clusterer(x: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    n, sxx, _ = _moments(x, cfg.init_interval)
    first, _ = cuts.search(n, sxx, cfg) if cfg.cut_search else (np.arange(len(n)), 0)
    size = np.add.reduceat(n, first)
    best, _ = em.select_k(size, np.add.reduceat(sxx, first, axis=0), cfg)
    return np.repeat(best.labels, size.astype(int))


def no_cut_search(x: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    """The ablation: clusters straight from the initial segments."""
    from dataclasses import replace

    return clusterer(x, replace(cfg, cut_search=False))


def single_cluster(x: np.ndarray) -> np.ndarray:
    return np.zeros(len(x), dtype=np.int64)


def static_network(x: np.ndarray, lam: float) -> np.ndarray:
    """One graphical lasso over all observations."""
    return glasso((x.T @ x / len(x))[None], np.array([len(x)]), lam)[0]


def tv_change_points(x: np.ndarray, cfg: NetsegConfig, deviations: float = 2.0) -> list[int]:
    """Changes only: initial segments whose network moves more than so many standard deviations above the mean move."""
    n, sxx, starts = _moments(x, cfg.init_interval)
    move = cuts.change_scores(n, sxx, cfg)[1:]
    if not len(move):
        return []
    return (starts[1:][move > move.mean() + deviations * move.std()]).tolist()


def switch_path(score: np.ndarray, penalty: float) -> np.ndarray:
    """Labels of least total score (T, k) plus a penalty for each switch, by dynamic programming."""
    t, k = score.shape
    back = np.zeros((t, k), dtype=np.int64)
    cost = score[0].copy()
    own = np.arange(k)
    for i in range(1, t):
        best = int(np.argmin(cost))
        jump = cost[best] + penalty < cost
        back[i] = np.where(jump, best, own)
        cost = np.where(jump, cost[best] + penalty, cost) + score[i]
    path = np.empty(t, dtype=np.int64)
    path[-1] = int(np.argmin(cost))
    for i in range(t - 1, 0, -1):
        path[i - 1] = back[i, path[i]]
    return path


def _start_labels(x: np.ndarray, k: int, rng: np.random.Generator, span: int = 25) -> np.ndarray:
    """Windows of the series grouped by k-means on their second moments."""
    n, sxx, _ = _moments(x, span)
    f = (sxx / n[:, None, None]).reshape(len(n), -1)
    centre = f[rng.choice(len(f), min(k, len(f)), replace=False)]
    for _ in range(25):
        label = ((f[:, None] - centre[None]) ** 2).sum(-1).argmin(1)
        centre = np.array([f[label == c].mean(0) if (label == c).any() else f[rng.integers(len(f))] for c in range(len(centre))])
    return np.repeat(label, n.astype(int))


def toeplitz_mrf(x: np.ndarray, k: int, window: int = 3, lam: float = 4.0, switch_penalty: float = 20.0, max_iter: int = 20, seed: int = 42) -> np.ndarray:
    """Clusters of stacked windows with block-Toeplitz precisions and a price on every switch."""
    rng = np.random.default_rng(seed)
    padded = np.concatenate([np.repeat(x[:1], window - 1, axis=0), x])
    y = np.concatenate([padded[window - 1 - w : len(padded) - w] for w in range(window)], axis=1)
    label = _start_labels(x, k, rng)
    for _ in range(max_iter):
        theta = []
        for c in range(k):
            own = y[label == c]
            if len(own) < 2 * y.shape[1]:  # reseed from the loosest stretch
                at = int(rng.integers(max(1, len(y) - 50)))
                own = y[at : at + 50]
            theta.append(glasso((own.T @ own / len(own))[None], np.array([len(own)]), lam, toeplitz=window, max_iter=200)[0])
        theta = np.array(theta)
        score = np.einsum("ti,kij,tj->tk", y, theta, y) - np.linalg.slogdet(theta)[1]
        new = switch_path(score, switch_penalty)
        if np.array_equal(new, label):
            break
        label = new
    return label


def _forward_backward(logb: np.ndarray, start: np.ndarray, trans: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """(responsibilities, expected transitions, log-likelihood), scaled at every step."""
    t, k = logb.shape
    top = logb.max(axis=1)
    b = np.exp(logb - top[:, None])
    alpha, beta, scale = np.empty((t, k)), np.ones((t, k)), np.empty(t)
    a = start * b[0]
    for i in range(t):
        if i:
            a = (alpha[i - 1] @ trans) * b[i]
        scale[i] = max(a.sum(), 1e-300)
        alpha[i] = a / scale[i]
    for i in range(t - 2, -1, -1):
        beta[i] = trans @ (b[i + 1] * beta[i + 1]) / scale[i + 1]
    gamma = alpha * beta
    gamma /= gamma.sum(axis=1, keepdims=True)
    xi = trans * (alpha[:-1].T @ (b[1:] * beta[1:] / scale[1:, None]))
    return gamma, xi, float(np.log(scale).sum() + top.sum())


def viterbi(logb: np.ndarray, start: np.ndarray, trans: np.ndarray) -> np.ndarray:
    logt = np.log(trans + 1e-300)
    cost, back = np.log(start + 1e-300) + logb[0], np.zeros(logb.shape, dtype=np.int64)
    for i in range(1, len(logb)):
        step = cost[:, None] + logt
        back[i] = step.argmax(0)
        cost = step.max(0) + logb[i]
    path = np.empty(len(logb), dtype=np.int64)
    path[-1] = cost.argmax()
    for i in range(len(logb) - 1, 0, -1):
        path[i - 1] = back[i, path[i]]
    return path


def hmm_gaussian(x: np.ndarray, k: int, lam: float = 4.0, max_iter: int = 40, tol: float = 1e-3, seed: int = 42, free_mean: bool = False) -> np.ndarray:
    """Hidden Markov model with sparse Gaussian precisions; labels by the most likely path."""
    t, p = x.shape
    rng = np.random.default_rng(seed)
    gamma = np.eye(k)[np.minimum(_start_labels(x, k, rng), k - 1)] * 0.9 + 0.1 / k
    start, trans = np.full(k, 1 / k), np.full((k, k), 0.05 / max(k - 1, 1))
    np.fill_diagonal(trans, 0.95 if k > 1 else 1.0)
    before = -np.inf
    for _ in range(max_iter):
        n = gamma.sum(0)
        mean = (gamma.T @ x) / n[:, None] if free_mean else np.zeros((k, p))
        s = np.einsum("tk,tki,tkj->kij", gamma, x[:, None] - mean, x[:, None] - mean) / n[:, None, None]
        theta = glasso(s, n, lam, max_iter=200)
        y = x[:, None] - mean
        logb = 0.5 * (np.linalg.slogdet(theta)[1] - np.einsum("tki,kij,tkj->tk", y, theta, y) - p * np.log(2 * np.pi))
        gamma, xi, ll = _forward_backward(logb, start, trans)
        start = gamma[0] + 1e-6
        start /= start.sum()
        trans = xi + 1e-6
        trans /= trans.sum(1, keepdims=True)
        if ll - before < tol * abs(ll) * 1e-2:
            break
        before = ll
    return viterbi(logb, start, trans)


class _Regime:
    """A small hidden Markov model with diagonal Gaussian emissions."""

    def __init__(self, x: np.ndarray, states: int, rng: np.random.Generator):
        self.k = states
        label = rng.integers(states, size=len(x)) if states > 1 else np.zeros(len(x), dtype=int)
        self.gamma = np.eye(states)[label] * 0.8 + 0.2 / states
        self.start, self.trans = np.full(states, 1 / states), np.full((states, states), 1 / states)
        self.fit(x)

    def emissions(self, x: np.ndarray) -> np.ndarray:
        return -0.5 * (((x[:, None] - self.mean) ** 2 / self.var).sum(-1) + np.log(2 * np.pi * self.var).sum(-1))

    def fit(self, x: np.ndarray, rounds: int = 6) -> None:
        gamma = self.gamma if len(self.gamma) == len(x) else None
        for _ in range(rounds):
            if gamma is None:
                gamma = _forward_backward(self.emissions(x), self.start, self.trans)[0]
            n = gamma.sum(0) + 1e-9
            self.mean = (gamma.T @ x) / n[:, None]
            self.var = np.maximum(np.einsum("tk,tki->ki", gamma, (x[:, None] - self.mean) ** 2) / n[:, None], 1e-6)
            gamma, xi, self.ll = _forward_backward(self.emissions(x), self.start, self.trans)
            self.start = (gamma[0] + 1e-6) / (gamma[0] + 1e-6).sum()
            self.trans = (xi + 1e-6) / (xi + 1e-6).sum(1, keepdims=True)
        self.gamma = gamma

    def bits(self, cfg: NetsegConfig) -> float:
        p = self.mean.shape[1]
        return mdl.log_star(self.k) + cfg.float_bits * (self.k + self.k**2 + 2 * self.k * p) - self.ll / np.log(2)


def _best_regime(x: np.ndarray, cfg: NetsegConfig, rng: np.random.Generator, most: int) -> _Regime:
    best = _Regime(x, 1, rng)
    for k in range(2, most + 1):
        new = _Regime(x, k, rng)
        if new.bits(cfg) >= best.bits(cfg):
            break
        best = new
    return best


def multilevel_hmm(x: np.ndarray, max_states: int = 3, seed: int = 42, cfg: NetsegConfig | None = None) -> np.ndarray:
    """Regimes of small hidden Markov models, split in two while that shortens the description."""
    cfg = cfg or NetsegConfig()
    rng = np.random.default_rng(seed)
    label, stack, made = np.zeros(len(x), dtype=np.int64), [0], 1
    while stack:
        own = stack.pop()
        at = np.flatnonzero(label == own)
        if len(at) < 40:
            continue
        y = x[at]
        whole = _best_regime(y, cfg, rng, max_states)
        side = np.zeros(len(y), dtype=np.int64)
        half = int(rng.integers(len(y) // 4, 3 * len(y) // 4))
        side[half:] = 1
        parts: list[_Regime] = []
        for _ in range(4):
            if min(np.bincount(side, minlength=2)) < 20:
                parts = []
                break
            parts = [_best_regime(y[side == s], cfg, rng, max_states) for s in (0, 1)]
            score = np.stack([-np.logaddexp.reduce(r.emissions(y) + np.log(r.start + 1e-12), axis=1) for r in parts], axis=1)
            new = switch_path(score, 10.0)
            if np.array_equal(new, side):
                break
            side = new
        if not parts or min(np.bincount(side, minlength=2)) < 20:
            continue
        segments = 1 + int(np.count_nonzero(np.diff(side)))
        lengths = np.diff(np.concatenate([[0], np.flatnonzero(np.diff(side)) + 1, [len(side)]]))
        split = sum(r.bits(cfg) for r in parts) + mdl.log_star(segments) + segments * np.log2(made + 1) + sum(mdl.log_star(int(n)) for n in lengths)
        if split < whole.bits(cfg) + mdl.log_star(1) + mdl.log_star(len(y)):
            label[at[side == 1]] = made
            stack += [own, made]
            made += 1
    return label
