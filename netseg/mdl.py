"""Description length: bits for the models plus the cost of the data under them (NumPy side)."""

from __future__ import annotations

import math

import numpy as np

from .config import NetsegConfig

LOG_STAR_CONSTANT = math.log2(2.865064)


def log_star(n: float, constant: bool = True) -> float:
    """Universal code length of a positive integer: the sum of its positive iterated logs.  0 counts as 1."""
    total, x = (LOG_STAR_CONSTANT if constant else 0.0), float(max(n, 1))
    while x > 1:
        x = math.log2(x)
        if x > 0:
            total += x
    return total


def non_zeros(theta: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    """Non-zero entries of each matrix: of both triangles and the diagonal, or of the upper triangle with it."""
    hit = np.abs(theta) > cfg.nnz_tol
    full = hit.sum((1, 2))
    diagonal = np.einsum("mii->m", hit.astype(np.int64))
    return full if cfg.nnz_mode == "full" else (full + diagonal) // 2


def parameter_cost(theta: np.ndarray, n: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    """Bits of each model: its size, its mean, its non-zero entries."""
    p = theta.shape[-1]
    nnz = non_zeros(theta, cfg)
    c = cfg.log_star_constant
    own = np.array([log_star(a, c) + log_star(b, c) for a, b in zip(n, nnz)])
    return own + nnz * (2 * math.log2(p) + cfg.float_bits) + (p * cfg.float_bits if cfg.mean_term else 0.0)


def log_likelihood(n: np.ndarray, s: np.ndarray, theta: np.ndarray) -> np.ndarray:
    """n (log det T - tr(S T)) of each segment under its own matrix."""
    sign, logdet = np.linalg.slogdet(theta)
    trace = np.einsum("mij,mji->m", s, theta)
    return np.where(sign > 0, n * (logdet - trace), -np.inf)


def data_cost(n: np.ndarray, ll: np.ndarray, p: int, cfg: NetsegConfig) -> np.ndarray:
    if cfg.data_unit == "neg_ll":
        return -ll
    return (-ll + n * p * math.log(2 * math.pi)) / (2 * math.log(2))


def total_cost(theta: np.ndarray, n: np.ndarray, ll: np.ndarray, cfg: NetsegConfig) -> tuple[float, float]:
    """(model cost, data cost) of k models that hold n observations each and explain them with likelihood ll."""
    model = log_star(len(n), cfg.log_star_constant) + float(parameter_cost(theta, n, cfg).sum())
    return model, float(data_cost(n, ll, theta.shape[-1], cfg).sum())
