import numpy as np
import pytest

from netseg import baselines, metrics
from netseg.config import NetsegConfig


def separated(seed=0):
    rng = np.random.default_rng(seed)
    a = np.linalg.cholesky(np.array([[1, 0.95, 0], [0.95, 1, 0], [0, 0, 1.0]]))
    b = np.linalg.cholesky(np.array([[1, -0.95, 0], [-0.95, 1, 0], [0, 0, 1.0]]))
    truth = np.repeat([1, 2, 1], 120)
    z = rng.normal(size=(360, 3))
    return np.where((truth == 1)[:, None], z @ a.T, z @ b.T), truth


@pytest.mark.parametrize("method", ["clusterer", "hmm_gaussian", "toeplitz_mrf"])
def test_a_clear_structure_is_found(method):
    from netseg.workloads import label_series

    x, truth = separated()
    found = label_series(x, truth, method, NetsegConfig.calibrated())
    assert metrics.macro_f1(truth, found) > 0.9


def test_the_network_blind_method_finds_one_regime():
    x, _ = separated()
    assert len(np.unique(baselines.multilevel_hmm(x))) == 1


def test_it_finds_changes_of_variance():
    rng = np.random.default_rng(1)
    truth = np.repeat([1, 2], 200)
    x = rng.normal(size=(400, 3)) * np.where(truth == 1, 0.2, 6.0)[:, None]
    assert metrics.macro_f1(truth, baselines.multilevel_hmm(x)) > 0.9


def test_switch_path_is_optimal():
    from itertools import product

    rng = np.random.default_rng(2)
    s = rng.normal(size=(7, 2))
    path = baselines.switch_path(s, 0.6)
    cost = lambda p: sum(s[i, c] for i, c in enumerate(p)) + 0.6 * sum(a != b for a, b in zip(p, p[1:]))
    assert cost(path) == pytest.approx(min(cost(p) for p in product(range(2), repeat=7)))


def test_changes_and_static_network():
    x, _ = separated()
    cuts = baselines.tv_change_points(x, NetsegConfig.calibrated(init_interval=20, beta=1.0))
    assert any(abs(c - t) <= 20 for c in cuts for t in (120, 240))
    assert abs(baselines.static_network(x, 4.0)[0, 2]) < 0.2
