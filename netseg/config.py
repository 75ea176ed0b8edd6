"""Settings of the clusterer."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class NetsegConfig:
    """All knobs of segmentation and clustering.

    ``lam`` and ``beta`` are in the units of the total likelihood (``total``)
    or are multiplied by the number of observations (``per_sample``).  ``mode``
    is ``exact`` (a series is searched as a whole) or ``blocked``.
    """

    init_interval: int = 5
    lam: float = 4.0
    beta: float = 4.0
    psi: str = "l1"
    lambda_scaling: str = "total"
    rho: float = 1.0
    abs_tol: float = 1e-4
    rel_tol: float = 1e-3
    max_admm: int = 300
    float_bits: float = 32.0
    nnz_mode: str = "full"
    mean_term: bool = True
    log_star_constant: bool = True
    data_unit: str = "neg_ll"
    nnz_tol: float = 1e-8
    solver: str = "tv"
    allow: tuple[str, ...] = ("solo", "left", "right")
    cut_search: bool = True
    max_rounds: int = 1000
    k_max: int = 20
    patience: int = 1
    n_init: int = 5
    seed: int = 42
    em_max_iter: int = 50
    mode: str = "exact"
    block_segments: int = 4096

    @classmethod
    def printed(cls, **changes) -> NetsegConfig:
        """The cost as stated: 32-bit floats, all non-zero entries, a charged mean."""
        return replace(cls(), **changes)

    @classmethod
    def calibrated(cls, **changes) -> NetsegConfig:
        """Cheaper parameters in the cost, chosen on seeds that no experiment scores."""
        return replace(cls(float_bits=2.0, nnz_mode="upper", mean_term=False), **changes)
