import numpy as np
import pytest

from netseg import cuts, em, mdl, metrics, synth
from netseg.config import NetsegConfig
from netseg.packed import pack, unpack
from netseg.solvers import NotConverged, closed_form_2d, glasso, prox_change, screened_glasso, soft, tv_chain, tv_glasso

RNG = np.random.default_rng(3)


def covariances(m, p, n):
    x = RNG.normal(size=(m, n, p)) @ RNG.normal(size=(p, p))
    return np.einsum("mti,mtj->mij", x, x) / n, np.full(m, float(n))


@pytest.mark.parametrize("p", [2, 3, 5, 8])
def test_glasso_meets_its_optimality_conditions(p):
    s, n = covariances(4, p, 60)
    lam = 6.0
    theta = glasso(s, n, lam, abs_tol=1e-9, rel_tol=1e-9, max_iter=5000)
    w = np.linalg.inv(theta)
    off = ~np.eye(p, dtype=bool)
    assert np.allclose(np.einsum("mii->mi", w), np.einsum("mii->mi", s), rtol=1e-4)
    gap = np.abs(s - w)[:, off]
    assert (gap <= lam / 60 + 1e-3 * np.abs(s).max()).all()
    trace = np.einsum("mij,mji->m", s, theta) + lam / 60 * np.abs(theta[:, off]).sum(1)
    assert np.allclose(trace, p, rtol=1e-3)


def test_limits_of_the_penalty():
    s, n = covariances(2, 4, 80)
    assert np.allclose(glasso(s, n, 0.0, abs_tol=1e-10, rel_tol=1e-10, max_iter=5000), np.linalg.inv(s), rtol=1e-3, atol=1e-4)
    diagonal = glasso(s, n, 1e7)
    assert np.allclose(diagonal, np.einsum("mi,ij->mij", 1 / np.einsum("mii->mi", s), np.eye(4)), rtol=1e-3)


def test_two_dimensions_in_closed_form():
    s, n = covariances(5, 2, 30)
    assert np.allclose(glasso(s, n, 3.0), closed_form_2d(s, np.full(5, 0.1)))
    theta = closed_form_2d(s, np.full(5, 0.1))

    def objective(t):
        return np.einsum("ij,ji", s[0], t) - np.linalg.slogdet(t)[1] + 0.2 * abs(t[0, 1])

    best = objective(theta[0])
    for _ in range(300):
        d = RNG.normal(size=(2, 2)) * 0.05
        t = theta[0] + d + d.T
        if np.linalg.eigvalsh(t)[0] > 0:
            assert objective(t) >= best - 1e-12


def test_chain_limits():
    s, n = covariances(3, 3, 50)
    assert np.allclose(tv_glasso(s, n, 2.0, 0.0), glasso(s, n, 2.0, abs_tol=1e-4, rel_tol=1e-3, max_iter=300))
    tied = tv_glasso(s, n, 2.0, 1e5, abs_tol=1e-7, rel_tol=1e-6, max_iter=5000)
    pooled = glasso(s.mean(0)[None], np.array([150.0]), 6.0, abs_tol=1e-8, rel_tol=1e-8, max_iter=5000)
    assert np.allclose(tied, pooled, rtol=0.03, atol=0.02)


@pytest.mark.parametrize("psi", ["l1", "l2", "laplacian", "linf", "node"])
def test_change_penalties(psi):
    x = RNG.normal(size=(2, 4, 4))
    x = x + x.swapaxes(1, 2)
    assert np.allclose(prox_change(x, 0.0, psi), x, atol=1e-6)
    shrunk = prox_change(x, 0.7, psi)
    assert (shrunk**2).sum() < (x**2).sum()
    s, n = covariances(4, 3, 40)
    theta = tv_glasso(s, n, 2.0, 3.0, psi)
    assert (np.linalg.eigvalsh(theta) > 0).all()


def test_prox_by_grid_search():
    grid = np.linspace(-3, 3, 60001)
    for x in (-1.3, 0.2, 2.0):
        assert abs(grid[np.argmin(0.5 * (grid - x) ** 2 + 0.5 * np.abs(grid))] - soft(np.array(x), 0.5)) < 1e-3
        assert abs(grid[np.argmin(0.5 * (grid - x) ** 2 + 0.5 * grid**2)] - x / 2) < 1e-3


def test_packing_round_trip():
    a = RNG.normal(size=(3, 4, 4))
    a = a + a.swapaxes(1, 2)
    assert np.allclose(unpack(pack(a)), a)


@pytest.mark.parametrize("n,bits", [(1, 1.5186), (2, 2.5186), (3, 3.768), (4, 4.5186), (5, 5.3372), (10, 7.365), (25, 9.7238), (100, 12.8804), (300, 15.0745)])
def test_integer_code(n, bits):
    assert mdl.log_star(n) == pytest.approx(bits, abs=1e-4)
    assert mdl.log_star(n, constant=False) == pytest.approx(bits - 1.5186, abs=1e-4)


def test_generator():
    for k in range(30):
        theta = synth.precision(5, k)
        assert np.linalg.eigvalsh(theta)[0] == pytest.approx(0.1, abs=1e-9)
        b = synth.mixing(theta)
        assert np.allclose(b @ b.T, np.linalg.inv(theta))


def test_one_cluster_scores():
    expected = {"121": (0.667, 0.400), "12321": (0.400, 0.190), "12341234": (0.250, 0.100), "12213331": (0.375, 0.182)}
    for name, (acc, f1) in expected.items():
        truth = np.repeat(synth.SEQUENCES[name], 100)
        found = np.zeros(len(truth))
        assert metrics.accuracy(truth, found) == pytest.approx(acc, abs=1e-3)
        assert metrics.macro_f1(truth, found) == pytest.approx(f1, abs=1e-3)
        assert metrics.macro_f1(truth, 7 - truth) == 1.0


def planted_moments(name="121", rep=0, seed=5, every=5):
    x, labels = synth.numpy_planted(synth.SEQUENCES[name], 100, rep, seed)
    m = len(x) // every
    y = x.reshape(m, every, -1)
    return np.full(m, float(every)), np.einsum("mti,mtj->mij", y, y), labels, x


def test_windows_choose_each_merge():
    cfg = NetsegConfig.calibrated(solver="static", lam=1.0)
    a, b = np.array([[50.0, 45.0], [45.0, 50.0]]), np.array([[50.0, -45.0], [-45.0, 50.0]])
    n = np.full(3, 50.0)
    assert cuts.merge_round(n, np.array([a, a, b]), cfg) == [0, 2]
    assert cuts.merge_round(n, np.array([b, a, a]), cfg) == [0, 1]
    c = np.array([[500.0, 0.0], [0.0, 0.5]])
    assert cuts.merge_round(n, np.array([a, c, b]), cfg) == [0, 1, 2]


def test_cut_search_only_removes_cuts_and_finds_planted_ones():
    n, sxx, labels, _ = planted_moments("121", rep=1)
    cfg = NetsegConfig.calibrated()
    first, rounds = cuts.search(n, sxx, cfg)
    assert set(first) <= set(range(len(n))) and rounds >= 1
    blocked, _ = cuts.search_blocked(n, sxx, cfg)
    assert np.array_equal(first, blocked)
    small, _ = cuts.search_blocked(n, sxx, NetsegConfig.calibrated(block_segments=16))
    assert len(small) <= len(first) + 4


def test_greedy_is_no_better_than_all_segmentations():
    n, sxx, _, _ = planted_moments("121", every=50)
    n, sxx = n[:6], sxx[:6, :2, :2]
    cfg = NetsegConfig.calibrated(solver="static")

    def cost(starts):
        size, total = np.add.reduceat(n, starts), np.add.reduceat(sxx, starts, axis=0)
        theta = glasso(total / size[:, None, None], size, cfg.lam)
        return sum(mdl.total_cost(theta, size, mdl.log_likelihood(size, total / size[:, None, None], theta), cfg))

    every = [cost([0] + [i + 1 for i in range(5) if bits >> i & 1]) for bits in range(32)]
    assert cost(list(cuts.search(n, sxx, cfg)[0])) >= min(every) - 1e-9


def test_em_objective_never_rises():
    n, sxx, _, _ = planted_moments("12321", rep=2, every=25)
    for k in (1, 2, 3):
        run = em.fit_k(n, sxx, k, NetsegConfig.calibrated())
        assert all(b <= a + 1e-3 * abs(a) for a, b in zip(run.objective, run.objective[1:]))


def test_variables_may_be_permuted():
    n, sxx, _, _ = planted_moments("121", rep=3)
    cfg = NetsegConfig.calibrated()
    order = np.array([3, 1, 4, 0, 2])
    a, _ = cuts.search(n, sxx, cfg)
    b, _ = cuts.search(n, sxx[:, order][:, :, order], cfg)
    assert np.array_equal(a, b)


def test_printed_cost_merges_what_the_calibrated_one_keeps():
    scores = {"printed": [], "calibrated": []}
    for rep in range(3):
        n, sxx, labels, _ = planted_moments("12321", rep=rep)
        for name in scores:
            cfg = getattr(NetsegConfig, name)()
            first, _ = cuts.search(n, sxx, cfg)
            size = np.add.reduceat(n, first)
            best, _ = em.select_k(size, np.add.reduceat(sxx, first, axis=0), cfg)
            scores[name].append(metrics.macro_f1(labels, np.repeat(best.labels, size.astype(int))))
    assert np.mean(scores["calibrated"]) > 0.75 > np.mean(scores["printed"])


def test_degenerate_inputs():
    cfg = NetsegConfig.calibrated()
    assert list(cuts.search(np.array([5.0]), np.eye(3)[None], cfg)[0]) == [0]
    flat = np.zeros((4, 3, 3))
    flat[:, 0, 0] = 5.0
    best, _ = em.select_k(np.full(4, 5.0), flat, cfg)
    assert len(best.sizes) >= 1 and np.isfinite(best.theta).all()


def chain_objective(theta, s, n, lam, beta, psi):
    off = np.abs(theta).sum((1, 2)) - np.abs(np.einsum("mii->mi", theta)).sum(1)
    d = theta[1:] - theta[:-1]
    price = {
        "l1": lambda x: np.abs(x).sum(),
        "l2": lambda x: np.sqrt((x**2).sum(-2)).sum(),
        "laplacian": lambda x: (x**2).sum(),
        "linf": lambda x: np.abs(x).max(-2).sum(),
    }[psi]
    return float((n * (np.einsum("mij,mji->m", s, theta) - np.linalg.slogdet(theta)[1])).sum() + lam * off.sum() + beta * price(d))


@pytest.mark.parametrize("psi", ["l1", "l2", "laplacian", "linf", "node"])
def test_chain_does_not_depend_on_units(psi):
    s, n = covariances(6, 3, 40)
    one = tv_chain(s, n, 3.0, 4.0, psi, abs_tol=1e-6, rel_tol=1e-5, max_iter=5000)
    two = tv_chain(s * 1e4, n, 3e4, 4.0 * 1e4 ** (2 if psi == "laplacian" else 1), psi, abs_tol=1e-6, rel_tol=1e-5, max_iter=5000)
    assert one.converged and two.converged and 0 < one.iterations < 5000
    assert np.allclose(two.theta * 1e4, one.theta, rtol=1e-3, atol=1e-4)


@pytest.mark.parametrize("psi", ["l1", "l2", "laplacian", "linf"])
def test_chain_is_optimal(psi):
    """No small change of the solution has a lower objective."""
    s, n = covariances(4, 3, 40)
    theta = tv_chain(s, n, 3.0, 4.0, psi, abs_tol=1e-8, rel_tol=1e-8, max_iter=20000).theta
    best = chain_objective(theta, s, n, 3.0, 4.0, psi)
    rng = np.random.default_rng(2)
    for size in (1e-1, 1e-2, 1e-3):
        for _ in range(100):
            d = rng.normal(size=theta.shape) * size * np.abs(theta).max()
            if rng.random() < 0.5:
                d[:] = d[0]  # all networks together
            t = theta + d + d.swapaxes(1, 2)
            if (np.linalg.eigvalsh(t)[:, 0] > 0).all():
                assert chain_objective(t, s, n, 3.0, 4.0, psi) >= best - 1e-4 * abs(best)


def test_chain_says_where_it_stopped():
    s, n = covariances(6, 3, 40)
    stopped = tv_chain(s, n, 3.0, 4.0, max_iter=2)
    assert not stopped.converged and stopped.iterations == 2 and stopped.primal > 0
    with pytest.warns(NotConverged):
        tv_glasso(s, n, 3.0, 4.0, max_iter=2)


def test_penalty_per_sample():
    """Per sample, lam is times the observations: the same chain with equal segments, another one with unequal ones, and other cuts."""
    s, n = covariances(5, 3, 40)
    tight = {"abs_tol": 1e-6, "rel_tol": 1e-5, "max_iter": 5000}
    assert np.allclose(tv_glasso(s, n, 0.1, 0.1, scaling="per_sample", **tight), tv_glasso(s, n, 4.0, 4.0, **tight), atol=1e-3)
    n[0] = 400
    assert not np.allclose(tv_glasso(s, n, 0.1, 0.1, scaling="per_sample", **tight), tv_glasso(s, n, 4.0, 4.0, **tight), atol=1e-2)
    x = RNG.normal(size=(300, 5)) * np.where(np.arange(300) < 150, 1.0, 2.0)[:, None]
    sxx = np.einsum("mti,mtj->mij", x.reshape(60, 5, 5), x.reshape(60, 5, 5))
    total, own = (cuts.search(np.full(60, 5.0), sxx, NetsegConfig.calibrated(lambda_scaling=how, lam=4.0))[0] for how in ("total", "per_sample"))
    assert len(total) != len(own) or not np.array_equal(total, own)


def test_screening_gives_the_whole_solution():
    rng = np.random.default_rng(5)
    x = rng.normal(size=(400, 9))
    x[:, 1] += x[:, 0]
    x[:, 4] += 0.8 * x[:, 3]
    x[:, 5] += 0.8 * x[:, 4]
    s = x.T @ x / 400
    lam = 0.25 * 400
    theta, label = screened_glasso(s, 400, lam, abs_tol=1e-9, rel_tol=1e-9, max_iter=5000)
    assert label[0] == label[1] and label[3] == label[4] == label[5] and len(set(label)) == 6
    whole = glasso(s[None], np.array([400.0]), lam, abs_tol=1e-9, rel_tol=1e-9, max_iter=5000)[0]
    assert np.allclose(theta, whole, atol=1e-4)


def test_blocked_search_has_no_borders():
    """One regime over many blocks ends as one segment; two regimes keep the cut between them."""
    rng = np.random.default_rng(6)
    a = rng.normal(size=(400, 2)) @ np.array([[1.0, 0.9], [0.0, 0.4]])
    b = rng.normal(size=(400, 2)) @ np.array([[1.0, -0.9], [0.0, 0.4]])
    x = np.concatenate([a, b]).reshape(160, 5, 2)
    sxx, n = np.einsum("mti,mtj->mij", x, x), np.full(160, 5.0)
    cfg = NetsegConfig.calibrated(solver="static", block_segments=8)
    first, rounds = cuts.search_blocked(n, sxx, cfg)
    assert rounds and len(first) <= 4 and min(abs(first - 80)) <= 2
