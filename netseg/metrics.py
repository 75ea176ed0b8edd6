"""Accuracy: matching clusters with classes, macro-F1, accuracy, edge recovery, cut recovery."""

from __future__ import annotations

import numpy as np


def confusion(truth: np.ndarray, found: np.ndarray) -> np.ndarray:
    _, a = np.unique(truth, return_inverse=True)
    _, b = np.unique(found, return_inverse=True)
    out = np.zeros((a.max() + 1, b.max() + 1), dtype=np.int64)
    np.add.at(out, (a, b), 1)
    return out


def matched(table: np.ndarray) -> dict[int, int]:
    """Class to cluster, one to one, with the largest agreement (dynamic programme over sets of classes); ties take the first."""
    classes, clusters = table.shape
    best: dict[int, tuple[int, dict[int, int]]] = {0: (0, {})}
    for c in range(clusters):
        new = dict(best)
        for used, (score, pairs) in best.items():
            for k in range(classes):
                if not used >> k & 1:
                    to = used | 1 << k
                    value = score + int(table[k, c])
                    if to not in new or value > new[to][0]:
                        new[to] = (value, {**pairs, k: c})
        best = new
    return max(best.values(), key=lambda x: x[0])[1]


def macro_f1(truth: np.ndarray, found: np.ndarray) -> float:
    """Unweighted mean over classes; a class without a cluster has 0, surplus clusters match nothing."""
    table = confusion(truth, found)
    pairs = matched(table)
    total = 0.0
    for k in range(len(table)):
        if k in pairs:
            hit = table[k, pairs[k]]
            total += 2 * hit / (table[k].sum() + table[:, pairs[k]].sum())
    return total / len(table)


def accuracy(truth: np.ndarray, found: np.ndarray) -> float:
    table = confusion(truth, found)
    return sum(int(table[k, c]) for k, c in matched(table).items()) / max(int(table.sum()), 1)


def edge_f1(theta: np.ndarray, found: np.ndarray, tol: float = 1e-8) -> float:
    """F1 of the off-diagonal support."""
    i, j = np.triu_indices(theta.shape[0], 1)
    a, b = np.abs(theta[i, j]) > tol, np.abs(found[i, j]) > tol
    return 1.0 if not a.any() and not b.any() else 2 * int((a & b).sum()) / max(int(a.sum() + b.sum()), 1)


def cut_scores(true_cuts: list[int], found: list[int], tolerance: int) -> tuple[float, float]:
    """(precision, recall) of cuts within a tolerance."""
    near = lambda x, others: any(abs(x - y) <= tolerance for y in others)
    precise = sum(near(x, true_cuts) for x in found) / len(found) if found else 1.0
    recall = sum(near(x, found) for x in true_cuts) / len(true_cuts) if true_cuts else 1.0
    return precise, recall
