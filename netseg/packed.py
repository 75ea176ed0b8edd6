"""Symmetric matrices as packed upper triangles, row by row, in NumPy."""

from __future__ import annotations

import numpy as np


def width(p: int) -> int:
    return p * (p + 1) // 2


def dims_of(packed_width: int) -> int:
    return int((np.sqrt(8 * packed_width + 1) - 1) / 2)


def pack(a: np.ndarray) -> np.ndarray:
    i, j = np.triu_indices(a.shape[-1])
    return a[..., i, j]


def unpack(v: np.ndarray) -> np.ndarray:
    v = np.asarray(v, dtype=np.float64)
    p = dims_of(v.shape[-1])
    i, j = np.triu_indices(p)
    out = np.zeros((*v.shape[:-1], p, p))
    out[..., i, j] = v
    out[..., j, i] = v
    return out
