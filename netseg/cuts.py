"""Cut search: merge short segments bottom-up while the description length falls.

Works on moments only: a segment is (n, sum of outer products), and those of a
merged segment are sums.  A round estimates the networks of three chains (all
segments, pairs from the first, pairs from the second), prices every window of
three neighbours, and scans once.
"""

from __future__ import annotations

import numpy as np

from . import mdl
from .config import NetsegConfig
from .solvers import tv_glasso


def _networks(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    s = sxx / np.maximum(n, 1)[:, None, None]
    beta = cfg.beta if cfg.solver == "tv" else 0.0
    return tv_glasso(s, n, cfg.lam, beta, cfg.psi, scaling=cfg.lambda_scaling, abs_tol=cfg.abs_tol, rel_tol=cfg.rel_tol, max_iter=cfg.max_admm, rho=cfg.rho)


def _own_costs(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    """Description length of each segment as a cluster of its own, without the share of the number of clusters."""
    theta = _networks(n, sxx, cfg)
    ll = mdl.log_likelihood(n, sxx / np.maximum(n, 1)[:, None, None], theta)
    return mdl.parameter_cost(theta, n, cfg) + mdl.data_cost(n, ll, theta.shape[-1], cfg)


def pair_costs(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    """Cost of merging segments i and i + 1, from the chain that holds this pair."""
    out = np.zeros(len(n) - 1)
    for begin in (0, 1):
        first = np.arange(begin, len(n) - 1, 2)
        if not len(first):
            continue
        head, tail = np.arange(begin), np.arange(first[-1] + 2, len(n))
        chain_n = np.concatenate([n[head], n[first] + n[first + 1], n[tail]])
        chain_s = np.concatenate([sxx[head], sxx[first] + sxx[first + 1], sxx[tail]])
        out[first] = _own_costs(chain_n, chain_s, cfg)[begin : begin + len(first)]
    return out


def scan(single: np.ndarray, pair: np.ndarray, cfg: NetsegConfig) -> list[int]:
    """First segment of each new one.  A window of three is left alone, or its left or right pair merges.

    After Solo the next window starts one segment on, after Left behind the
    pair, after Right behind all three.  Ties go to Solo, then Left.
    """
    m = len(single)
    three, two, one = (mdl.log_star(k, cfg.log_star_constant) for k in (3, 2, 1))
    starts, i = [], 0
    while i < m:
        starts.append(i)
        if m - i >= 3:
            costs = {"solo": three + single[i : i + 3].sum(), "left": two + pair[i] + single[i + 2], "right": two + single[i] + pair[i + 1]}
            best = min((c for c in ("solo", "left", "right") if c in cfg.allow), key=lambda c: (round(costs[c], 9), ("solo", "left", "right").index(c)))
            if best == "right":
                starts.append(i + 1)
            i += {"solo": 1, "left": 2, "right": 3}[best]
        elif m - i == 2 and len(cfg.allow) > 1 and one + pair[i] < two + single[i : i + 2].sum() - 1e-9:
            i += 2
        else:
            i += 1
    return starts


def merge_round(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> list[int]:
    return scan(_own_costs(n, sxx, cfg), pair_costs(n, sxx, cfg), cfg)


def search(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> tuple[np.ndarray, int]:
    """(first initial segment of each final segment, rounds): merges until the cuts are stable."""
    n, sxx = np.asarray(n, dtype=np.float64), np.asarray(sxx, dtype=np.float64)
    first, rounds = np.arange(len(n)), 0
    while len(n) > 1 and rounds < cfg.max_rounds:
        starts = merge_round(n, sxx, cfg)
        rounds += 1
        if len(starts) == len(n):
            break
        n, sxx, first = np.add.reduceat(n, starts), np.add.reduceat(sxx, starts, axis=0), first[starts]
    return first, rounds


def search_blocked(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> tuple[np.ndarray, int]:
    """Search inside blocks of ``block_segments``, which move by half a block each time, until neither position merges anything."""
    first, rounds, still, shift = np.arange(len(n)), 0, 0, 0
    while still < 2:
        sums = (np.add.reduceat(n, first), np.add.reduceat(sxx, first, axis=0))
        borders = np.unique(np.clip(np.arange(-shift, len(first) + cfg.block_segments, cfg.block_segments), 0, len(first)))
        kept = []
        for a, b in zip(borders, borders[1:]):
            own, r = search(sums[0][a:b], sums[1][a:b], cfg)
            kept.append(first[a:b][own])
            rounds += r
        merged = np.concatenate(kept) if kept else first
        if len(borders) <= 2 and not shift:
            return merged, rounds  # one block: the search itself ended
        still = still + 1 if len(merged) == len(first) else 0
        first, shift = merged, cfg.block_segments // 2 - shift
    return first, rounds


def change_scores(n: np.ndarray, sxx: np.ndarray, cfg: NetsegConfig) -> np.ndarray:
    """Frobenius distance of each segment's network from its predecessor's; 0 for the first."""
    theta = _networks(np.asarray(n, dtype=np.float64), np.asarray(sxx, dtype=np.float64), cfg)
    return np.concatenate([[0.0], np.sqrt(((theta[1:] - theta[:-1]) ** 2).sum((1, 2)))])

