"""Column expressions on packed matrices and code lengths; all stay in generated code."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..config import NetsegConfig
from ..mdl import LOG_STAR_CONSTANT


def pairs(p: int) -> list[tuple[int, int]]:
    """Index pairs of a packed upper triangle, in order."""
    return [(i, j) for i in range(p) for j in range(i, p)]


def outer_products(x: str, p: int) -> list[Column]:
    """The packed outer product of an array column, as p (p + 1) / 2 columns."""
    return [F.col(x)[i] * F.col(x)[j] for i, j in pairs(p)]


def log_star(n: Column, constant: bool = True) -> Column:
    """Code length of a positive integer; five logs are enough for a BIGINT."""
    x = F.greatest(n.cast("double"), F.lit(1.0))
    total = F.lit(LOG_STAR_CONSTANT if constant else 0.0)
    for _ in range(5):
        x = F.when(x > 1, F.log2(x)).otherwise(F.lit(0.0))
        total = total + F.greatest(x, F.lit(0.0))
    return total


def soft_threshold(x: Column, by: Column) -> Column:
    return F.signum(x) * F.greatest(F.abs(x) - by, F.lit(0.0))


def packed_trace(a: str, b: str, p: int) -> Column:
    """Trace of the product of two packed matrices: off-diagonal products count twice."""
    weights = F.array(*[F.lit(1.0 if i == j else 2.0) for i, j in pairs(p)])
    terms = F.zip_with(F.zip_with(F.col(a), F.col(b), lambda x, y: x * y), weights, lambda x, w: x * w)
    return F.aggregate(terms, F.lit(0.0), lambda s, x: s + x)


def log_likelihood(n: Column, sxx: str, theta: str, logdet: Column, p: int) -> Column:
    """n log det T - tr(sxx T): sxx is the sum of outer products."""
    return n * logdet - packed_trace(sxx, theta, p)


def network_2d(n: Column, s11: Column, s12: Column, s22: Column, lam: float, floor: float = 1e-9) -> dict[str, Column]:
    """Graphical lasso of two variables in closed form, from sums of products: t11, t12, t22, logdet, nnz, ll.

    Variances are at least ``floor``, so a column of zeros has a network too.
    """
    a, b = F.greatest(s11 / n, F.lit(floor)), F.greatest(s22 / n, F.lit(floor))
    w = soft_threshold(s12 / n, F.lit(float(lam)) / n)
    det = a * b - w * w
    t11, t22, t12 = b / det, a / det, -w / det
    logdet = -F.ln(det)
    ll = n * logdet - (s11 * t11 + s22 * t22 + 2 * s12 * t12)
    return {"t11": t11, "t12": t12, "t22": t22, "logdet": logdet, "nnz": F.when(w != 0, 4).otherwise(2), "ll": ll}


def parameter_bits(n: Column, nnz: Column, p: int, cfg: NetsegConfig) -> Column:
    """Bits of one model with n observations and nnz non-zero entries."""
    return log_star(n, cfg.log_star_constant) + log_star(nnz, cfg.log_star_constant) + nnz * F.lit(2 * math.log2(p) + cfg.float_bits) + F.lit(p * cfg.float_bits if cfg.mean_term else 0.0)
